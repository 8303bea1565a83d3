"""Term validation against a dictionary, repairs, and semantic mapping.

Each different term is checked once.  Terms in the dictionary are valid and leave first; both sides are blocked by the
same operator and meet by key, so similarity is computed inside blocks only.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.similarity import lev_match, matches, metric
from .lineage import settled


def candidates(dirty: DataFrame, terms: DataFrame, block: Callable[[DataFrame, str], DataFrame]) -> DataFrame:
    """(term, suggestion) pairs that share a block, as often as they do.

    Both sides are plain shuffles by key, so adaptive execution splits a frequent key over several tasks; what stands
    above combines pairs before it shuffles them.
    """
    a = block(dirty.select("term"), "term").select("term", "block_key")
    b = block(terms.select(F.col("term").alias("suggestion")), "suggestion").select("suggestion", "block_key")
    return a.join(b, "block_key").select("term", "suggestion")


def dirty_terms(df: DataFrame, term: str, dictionary: DataFrame, entry: str) -> DataFrame:
    """Different terms outside the dictionary."""
    known = dictionary.select(F.col(entry).alias("term"))
    return df.select(F.expr(term).alias("term")).filter("term is not null").distinct().join(known, "term", "left_anti")


def validate_terms(
    df: DataFrame, term: str, dictionary: DataFrame, entry: str, block: Callable[[DataFrame, str], DataFrame],
    metric_name: str = "lev", theta: float = 0.7, mode: str = "all", strict: bool = True,
) -> DataFrame:
    """(term, suggestion, score), or with ``mode='best'`` the nearest suggestion (ties: the smallest)."""
    terms = dictionary.select(F.col(entry).alias("term")).filter("term is not null").distinct()
    met = candidates(dirty_terms(df, term, dictionary, entry), terms, block)
    if metric_name.lower() in ("lev", "levenshtein", "ld"):
        # the length filter costs less than making pairs different
        slack = 100 - round(theta * 100)
        apart = F.abs(F.length("term") - F.length("suggestion")) * 100
        met = met.filter(apart <= F.greatest(F.length("term"), F.length("suggestion")) * slack)
    met = met.distinct().filter(matches(metric_name, F.col("term"), F.col("suggestion"), theta, strict))
    found = met.withColumn("score", metric(metric_name)(F.col("term"), F.col("suggestion")))
    if mode == "all":
        return found
    best = F.min(F.struct((-F.col("score")).alias("s"), F.col("suggestion").alias("t")))
    return found.groupBy("term").agg(best.alias("m")).select("term", F.col("m.t").alias("suggestion"), (-F.col("m.s")).alias("score"))


def kmeans_block(centers: list[str], delta: int = 0) -> Callable[[DataFrame, str], DataFrame]:
    from .blocking import block_onepass_kmeans

    return lambda df, col: block_onepass_kmeans(df, col, centers, delta)


def apply_repairs(df: DataFrame, term: str, repairs: DataFrame, into: str = "repaired") -> DataFrame:
    """``df`` with the suggestion where there is one, else the term."""
    fix = repairs.select(F.col("term").alias("_term"), F.col("suggestion").alias("_fix"))
    return df.join(fix, df[term] == fix["_term"], "left").withColumn(into, F.coalesce("_fix", F.col(term))).drop("_term", "_fix")


def map_terms(df: DataFrame, term: str, aux: DataFrame, key: str, value: str, block: Callable[[DataFrame, str], DataFrame], theta: float = 0.7, into: str = "mapped") -> DataFrame:
    """``df`` with the auxiliary table's ``value`` of the equal key, else of the nearest similar key."""
    lookup = aux.select(F.col(key).alias("_key"), F.col(value).alias(into))
    best = validate_terms(df, term, aux, key, block, theta=theta, mode="best").select(F.col("term").alias("_term"), F.col("suggestion").alias("_near"))
    named = df.join(best, df[term] == best["_term"], "left").withColumn("_key", F.coalesce("_near", F.col(term)))
    return named.join(lookup, "_key", "left").drop("_key", "_term", "_near")


def comparisons(df: DataFrame, term: str, dictionary: DataFrame, entry: str, block, theta: float) -> tuple[int, int, int]:
    """(raw comparisons, different candidates, matches): the raw ones are counted from block sizes, not made."""
    terms = dictionary.select(F.col(entry).alias("term")).distinct()
    dirty = dirty_terms(df, term, dictionary, entry)
    a = block(dirty, "term").groupBy("block_key").agg(F.count(F.lit(1)).alias("n"))
    b = block(terms, "term").groupBy("block_key").agg(F.count(F.lit(1)).alias("m"))
    raw = a.join(b, "block_key").agg(F.coalesce(F.sum(F.col("n") * F.col("m")), F.lit(0)).alias("x")).first()["x"]
    met = settled(candidates(dirty, terms, block).distinct())
    return int(raw), met.count(), met.filter(lev_match(F.col("term"), F.col("suggestion"), theta)).count()
