"""Duplicate detection: equal rows, keys that should be unique, and similar records inside blocks."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.similarity import euclidean, jaccard, matches, metric, record_text, words
from .edit_pairs import near_in_blocks
from .lineage import scratch, settled
from .pairs import cells, pairs_in_blocks
from .vector_pairs import near_in_cells
from .word_pairs import alike_in_cells


def exact_duplicates(df: DataFrame, cols: list[str]) -> DataFrame:
    """Different values of ``cols`` that stand more than once, with n_rows."""
    return df.groupBy(*cols).agg(F.count(F.lit(1)).alias("n_rows")).filter("n_rows > 1")


def exact_by_digest(df: DataFrame, text: str, rec: str) -> DataFrame:
    """(digest, n_rows, first_id) of long values that stand more than once; the digest travels, not the text."""
    return df.groupBy(F.md5(F.col(text)).alias("digest")).agg(F.count(F.lit(1)).alias("n_rows"), F.min(rec).alias("first_id")).filter("n_rows > 1")


def key_duplicates(df: DataFrame, keys: list[str]) -> DataFrame:
    return exact_duplicates(df, keys)


def dedup(blocks: DataFrame, rec: str, attrs: list[str], metric_name: str = "lev", theta: float = 0.8, strict: bool = True, cap: int = 2000, skew: bool = True, guard: Column | None = None, once: bool = False) -> DataFrame:
    """(id_a, id_b, score) of similar records that share a block; each pair once.

    The joined attributes are made once a record; only id, key and that text travel.  ``once``: ids are unique and each stands
    under one key, so that no pair is found twice.
    """
    slim = blocks.select(rec, "block_key", record_text(attrs).alias("_t"))
    if skew and guard is None and metric_name.lower() in ("lev", "levenshtein", "ld"):
        found = near_in_blocks(slim, rec, None, "_t", theta, strict).toDF("id_a", "id_b", "score")
        return found if once else found.distinct()
    a, b = F.col("a._t"), F.col("b._t")
    condition = matches(metric_name, a, b, theta, strict)
    if guard is not None:
        condition = condition & guard
    found = pairs_in_blocks(slim, rec, condition, [F.col(f"a.{rec}").alias("id_a"), F.col(f"b.{rec}").alias("id_b"), metric(metric_name)(a, b).alias("score")], cap, skew)
    return found.distinct()


def dedup_words(blocks: DataFrame, rec: str, text: str, theta: float, cap: int = 2000, few: int = 8) -> DataFrame:
    """As ``dedup`` by Jaccard of word sets.  Blocks of over ``few`` rows are compared by cells.

    Sets are made once a record that shares a block, and kept as lines of words, which take a third of an array's bytes.
    """
    spark = blocks.sparkSession
    slim = blocks.select(rec, "block_key", F.col(text).alias("_t")).filter("_t is not null")
    sizes = slim.groupBy("block_key").agg(F.count(F.lit(1)).alias("_n")).filter("_n > 1")
    path = scratch(spark, "word-sets")
    slim.join(sizes, "block_key").select(rec, "block_key", "_n", F.array_join(words(F.col("_t")), "\n").alias("_w")).write.parquet(path)
    kept = spark.read.parquet(path)
    sets = kept.filter(F.col("_n") <= few).withColumn("_w", F.array_remove(F.split("_w", "\n"), ""))
    a, b = F.col("a._w"), F.col("b._w")
    # sets of very different size cannot be similar
    alike = (F.least(F.size(a), F.size(b)) >= theta * F.greatest(F.size(a), F.size(b))) & (jaccard(a, b) > theta)
    small = pairs_in_blocks(sets, rec, alike, [F.col(f"a.{rec}").alias("id_a"), F.col(f"b.{rec}").alias("id_b"), jaccard(a, b).alias("score")], cap)
    large = alike_in_cells(cells(kept.filter(F.col("_n") > few).withColumnRenamed(rec, "_item"), "_item", cap), theta)
    return small.unionAll(large.toDF("id_a", "id_b", "score")).distinct()


def dedup_vectors(blocks: DataFrame, rec: str, vector: str, within: float, cap: int = 1000, once: bool = False) -> DataFrame:
    """(id_a, id_b, dist) of vectors nearer than ``within`` that share a block.

    ``once``: each vector stands under one key, so that no pair is found twice.
    """
    # settled: keys may be dear, and are read for the sizes of blocks and for the cells
    slim = settled(blocks.select(F.col(rec).alias("_item"), "block_key", F.col(vector).alias("_v")).filter("_v is not null").distinct())
    found = near_in_cells(cells(slim, "_item", cap), within).toDF("id_a", "id_b", "dist")
    return found if once else found.distinct()


def nearest_vectors(df: DataFrame, vector: str, centers: list[list[float]]) -> DataFrame:
    """``df`` blocked by the nearest center vector (ties: the first)."""
    every = F.array(*[F.array(*[F.lit(float(x)) for x in c]) for c in centers])
    far = F.transform(every, lambda c, i: F.struct(euclidean(F.col(vector), c).alias("d"), i.alias("i")))
    return df.withColumn("block_key", F.array_min(far)["i"].cast("string"))
