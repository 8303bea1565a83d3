"""Nested and flat forms of records, and the file formats they are written in."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

NESTED = "conv_id long, turns array<struct<turn: long, role: string, text: string>>"
FLAT = "conv_id long, turn long, role string, text string"
PUBLICATIONS = "doc_id long, journal string, title string, parts array<struct<no: int, line: string>>"
FLAT_PUBLICATIONS = "doc_id long, journal string, title string, no int, line string"


def nest_turns(conversations: DataFrame) -> DataFrame:
    """One row a conversation with its turns in order."""
    turns = F.array_sort(F.collect_list(F.struct("turn", "role", "text")))
    return conversations.groupBy("conv_id").agg(turns.alias("turns"))


def flat_turns(nested: DataFrame, outer: bool = False) -> DataFrame:
    if outer:
        return nested.select("conv_id", F.explode_outer("turns").alias("t")).select("conv_id", "t.*")
    return nested.select("conv_id", F.inline("turns"))


def publications(documents: DataFrame) -> DataFrame:
    """Documents as nested publications: language as journal, the first thirty characters as title, lines as parts."""
    parts = F.transform(F.split("text", "\n"), lambda x, i: F.struct(i.cast("int").alias("no"), x.alias("line")))
    return documents.select("doc_id", F.col("lang").alias("journal"), F.substring("text", 1, 30).alias("title"), parts.alias("parts"))


def flat_publications(nested: DataFrame) -> DataFrame:
    """One row a part, as relational systems keep them."""
    return nested.select("doc_id", "journal", "title", F.inline("parts"))


def nest_publications(flat: DataFrame) -> DataFrame:
    parts = F.array_sort(F.collect_list(F.struct("no", "line")))
    return flat.groupBy("doc_id").agg(F.min("journal").alias("journal"), F.min("title").alias("title"), parts.alias("parts"))


def write(df: DataFrame, path: str, kind: str) -> None:
    w = df.write.mode("overwrite")
    if kind == "csv":
        w.option("header", True).option("escape", '"').option("quoteAll", True).option("ignoreLeadingWhiteSpace", False).option("ignoreTrailingWhiteSpace", False).csv(path)
    elif kind == "xml":
        w.format("xml").option("rowTag", "row").option("rootTag", "rows").save(path)
    else:
        w.format(kind).save(path)


def read(spark: SparkSession, path: str, kind: str, schema: str) -> DataFrame:
    """Schemas are declared: no pass over the data infers them."""
    r = spark.read.schema(schema)
    if kind == "csv":
        return r.option("header", True).option("escape", '"').option("multiLine", True).csv(path)
    if kind == "xml":
        return r.format("xml").option("rowTag", "row").load(path)
    return r.format(kind).load(path)


def read_broken_csv(spark: SparkSession, path: str, schema: str) -> DataFrame:
    """Malformed lines are kept in ``_corrupt``."""
    return spark.read.schema(schema + ", _corrupt string").option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "_corrupt").csv(path)


def store_violations(df: DataFrame, path: str, by: str = "rule") -> None:
    df.write.mode("overwrite").partitionBy(by).parquet(path)
