"""A corpus cleaned in five stages, each over all that the one before kept, with Parquet between them.

quality rules -> language -> near duplicates -> secrets -> packing.  All but the last return the columns of
``documents``; the last returns the pieces of the packed windows with their token ids.

Defined cases, the same in every stage: rows are told apart by a digest of all their columns, so that a null, repeated
or shared doc_id loses no other row; equal rows fare alike, and of near duplicates one stays.  Rows of null or empty
text fall at the quality rules.  Very long texts are worked off in slices.  Further columns, of any type, pass
through all stages but the last, whatever their names but ``ROW``; an empty table passes through as one.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dqengine.llm import host_rules, language_id, order_minhash, packing, secret_scan
from dqengine.llm.queries import table, vocabulary
from dqengine.llm.shared import row_name, settled, shared_folder


#: Most rejected rows whose keys are sent to every executor; beyond it documents and keys are joined by shuffle.
BROADCAST_ROWS = 500_000
ROW = "__row"
#: Words whose ids a worker keeps in the last stage, beside what the others left in its executor's memory.
WORDS = 600_000


def rows_named(docs: DataFrame) -> DataFrame:
    """Documents with a digest of the whole row, which equal rows share whatever their doc_id is."""
    return docs.withColumn(ROW, row_name(docs))


def without(named: DataFrame, gone: DataFrame) -> DataFrame:
    gone = settled(gone.distinct())
    if gone.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS:
        gone = F.broadcast(gone)
    return named.join(gone, ROW, "left_anti").drop(ROW)


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose host is kept and that pass the rules, or fail one on a host cleaner than the others."""
    named = rows_named(docs)
    return without(named, host_rules.judge(named, key=ROW).filter(~F.col("kept")).select(ROW))


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in a language that was learned, as surely as its own documents are."""
    named = rows_named(docs)
    found = language_id.predict(named, language_id.train(docs), key=ROW)
    return without(named, found.filter(~F.col("accepted")).select(F.col("doc_id").alias(ROW)))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class: that of the smallest id, then of the smallest text digest."""
    return order_minhash.keep_one(docs).select(docs.columns)


def secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, confirmed secrets masked; n_chars follows the text."""
    return secret_scan.redact(docs).select(docs.columns)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of all windows."""
    return packing.pack(docs, vocabulary("byte_bpe_50k.json"), 1024, 0, words=WORDS)


STAGES = [
    ("quality rules", quality),
    ("language ID", language),
    ("near-duplicates", near_duplicates),
    ("secret scans", secrets),
    ("packing", packed),
]

#: Tokenising and banded alignment have no SQL form; a test holds run() against brute force over its stages.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The last stage's rows over ``documents``; each stage is written and read again in the shared folder."""
    docs = table(spark, sf_dir, "documents")
    folder = shared_folder(spark, "pipeline")
    for k, (_, stage) in enumerate(STAGES):
        path = f"{folder}/{k}"
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return docs
