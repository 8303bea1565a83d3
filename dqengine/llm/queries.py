"""Queries of the corpus operators, each over its whole table, and their DuckDB counterparts."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import importable

def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return importable(spark).read.parquet(f"{sf_dir}/{name}.parquet")


#: Words kept by a worker that has nothing else to hold.
WORDS_ALONE = 2_400_000


def text_crc(text: str = "text"):
    return F.crc32(F.coalesce(F.col(text), F.lit("")).cast("binary"))


def vocabulary(name: str) -> str:
    from dqengine import _tokenizer_assets

    return str(_tokenizer_assets.path(name))


def op1_hash_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import sharding

    docs = table(spark, sf_dir, "documents").select(
        "doc_id",
        (F.octet_length(F.coalesce("text", F.lit(""))) + 1).cast("long").alias("size"),
        text_crc().alias("text_crc32"),
    )
    placed = sharding.shard_rows(docs, sharding.spread(16), sharding.spread(17))
    return sharding.with_slots(placed.withColumn("law", F.lit("key")), ["doc_id", "text_crc32", "size"]).select(
        "doc_id", "size", "text_crc32", "law", "shard", "slot", "grown_shard"
    )


def op2_host_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import host_rules

    return host_rules.judge(table(spark, sf_dir, "documents")).select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept",
        "source", "rule_failed", "host_docs", "host_failed", F.round("host_rate", 6).alias("host_rate"),
    )


def op3_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import language_id

    docs = table(spark, sf_dir, "documents")
    model = language_id.train(docs, ~language_id.not_learned())
    found = language_id.predict(docs, model)
    return found.select("doc_id", language_id.not_learned().alias("held_out"), "lang_pred", "score", "accepted", "entropy")


def op4_forest_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import secret_scan

    return secret_scan.findings(table(spark, sf_dir, "documents").select("doc_id", "source", "text")).select(
        "doc_id", "ordinal", "word", F.length("candidate").alias("n_chars"), F.sha2("candidate", 256).alias("candidate_sha256"),
        F.round("score", 6).alias("score"), "is_secret",
    )


def op5_seekable_frames(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import token_files

    docs = token_files.token_files(table(spark, sf_dir, "documents"), vocabulary("byte_bpe_50k.json"), 2, words=WORDS_ALONE)
    return docs.select("doc_id", "start", "n_tokens", F.crc32("ids").alias("ids_crc32"))


def op6_sum_of_squares(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import packing

    pieces = packing.pack(table(spark, sf_dir, "documents"), vocabulary("byte_bpe_50k.json"), 1024, 0, words=WORDS_ALONE)
    return pieces.select("doc_id", "start", "length", F.crc32("ids").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset")


def op7_license_automaton(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import licenses

    return licenses.scan_licenses(table(spark, sf_dir, "documents")).select(
        "doc_id", "n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score", "permissive"
    )


def op8_kd_trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import kd_search

    vectors = table(spark, sf_dir, "embeddings")
    return kd_search.top_k(vectors, vectors.filter(F.col("vec_id") % 100 == 0)).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


def op9_bpe_transducer(spark: SparkSession, sf_dir: str) -> DataFrame:
    from dqengine import _tokenizer_assets

    from . import bpe_transducer

    coded = bpe_transducer.encode_decode(table(spark, sf_dir, "documents"), vocabulary("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)
    return coded.select("doc_id", "n_tokens", F.sha2("ids", 256).alias("ids_sha256"), F.sha2("decoded", 256).alias("decoded_sha256"))


def op10_order_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import order_minhash

    return order_minhash.near_duplicates(table(spark, sf_dir, "documents"))


QUERIES = {
    "op1_hash_tree": op1_hash_tree,
    "op2_host_rules": op2_host_rules,
    "op3_language_id": op3_language_id,
    "op4_forest_secrets": op4_forest_secrets,
    "op5_seekable_frames": op5_seekable_frames,
    "op6_sum_of_squares": op6_sum_of_squares,
    "op7_license_automaton": op7_license_automaton,
    "op8_kd_trees": op8_kd_trees,
    "op9_bpe_transducer": op9_bpe_transducer,
    "op10_order_minhash": op10_order_minhash,
}
from .oracles import ORACLES  # noqa: E402,F401
