"""Plans that other systems would run.  Each returns the rows of its counterpart; only the cost differs."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StringType

from ..functions.similarity import lev_match, lev_sim, record_text
from .blocking import block_none, block_onepass_kmeans
from .dependency import _keyed
from .edit_pairs import near_in_blocks
from .pairs import chunk_rows, spread
from .terms import dirty_terms


def _shaped(groups: DataFrame, keys: list[str], names: list[str]) -> DataFrame:
    return groups.select(*[F.col(k).alias(n) for k, n in zip(keys, names)], "n_rows", "n_rhs", "rhs_values")


def fd_self_join(df: DataFrame, lhs: list[str], rhs: str) -> DataFrame:
    """Dependency by joining the rows of equal left sides with different right sides."""
    keyed, keys = _keyed(df, lhs, "skip")
    slim = keyed.select(*keys, F.expr(rhs).alias("_v"))
    a, b = slim.alias("a"), slim.select(*[F.col(k).alias(f"{k}b") for k in keys], F.col("_v").alias("_w")).alias("b")
    on = F.col("_v") != F.col("_w")
    for k in keys:
        on = on & (F.col(k) == F.col(f"{k}b"))
    bad = a.join(b, on).select(*keys).distinct()
    groups = slim.join(bad, keys, "left_semi").groupBy(*keys).agg(
        F.count(F.lit(1)).alias("n_rows"), F.count_distinct("_v").alias("n_rhs"), F.array_join(F.array_sort(F.collect_set("_v")).cast("array<string>"), ",").alias("rhs_values")
    )
    return _shaped(groups, keys, lhs)


def fd_concat_agg(df: DataFrame, lhs: list[str], rhs: str, engine: str = "sort") -> DataFrame:
    """Dependency by sorting: rows are dealt to ranges of the left side and sorted there, and the aggregate puts the
    different values of a group together.  Nothing is combined before the shuffle, and a popular value stays in one range.
    ``engine='pandas'`` has a pandas aggregate do the same."""
    keyed, keys = _keyed(df, lhs, "skip")
    slim = keyed.select(*keys, F.expr(rhs).alias("_v"))
    if engine == "pandas":
        def joined(v: pd.Series) -> str:
            return ",".join(str(x) for x in sorted(v.dropna().unique()))

        agg = F.pandas_udf(joined, StringType())
        groups = slim.groupBy(*keys).agg(agg("_v").alias("rhs_values"))
        sizes = slim.groupBy(*keys).agg(F.count(F.lit(1)).alias("n_rows"))
        groups = groups.join(sizes, keys).withColumn("n_rhs", F.size(F.split("rhs_values", ",")).cast("long"))
        return _shaped(groups.filter(F.col("n_rhs") > 1), keys, lhs)
    rows = slim.repartitionByRange(*keys).sortWithinPartitions(*keys)
    groups = rows.groupBy(*keys).agg(F.count(F.lit(1)).alias("n_rows"), F.array_sort(F.collect_set("_v")).alias("_s"))
    groups = groups.filter(F.size("_s") > 1).withColumn("n_rhs", F.size("_s").cast("long")).withColumn("rhs_values", F.array_join(F.col("_s").cast("array<string>"), ","))
    return _shaped(groups, keys, lhs)


def fd_hash_blocks(df: DataFrame, lhs: list[str], rhs: str, parts: int = 8) -> DataFrame:
    """Dependency by sending all raw rows to hash blocks, then looking through each block."""
    keyed, keys = _keyed(df, lhs, "skip")
    rows = keyed.repartition(parts, *keys)
    groups = rows.groupBy(*keys).agg(F.count(F.lit(1)).alias("n_rows"), F.array_sort(F.collect_set(F.expr(rhs))).alias("_s"))
    groups = groups.filter(F.size("_s") > 1).withColumn("n_rhs", F.size("_s").cast("long")).withColumn("rhs_values", F.array_join(F.col("_s").cast("array<string>"), ","))
    return _shaped(groups, keys, lhs)


def theta_cross(left: DataFrame, right: DataFrame, condition: str) -> DataFrame:
    """All pairs, then the filter."""
    return left.hint("shuffle_replicate_nl").join(right, F.expr(condition))


def theta_minmax(left: DataFrame, lkey: str, op: str, right: DataFrame, rkey: str, residual: str = "true", parts: int = 8) -> DataFrame:
    """Both sides in hash partitions with minimum and maximum; only partition pairs whose ranges can meet are joined.

    Partitions by a key unrelated to the inequality overlap nearly all, which is this plan's weakness.
    """
    a = left.withColumn("_p", F.pmod(F.xxhash64(*left.columns), F.lit(parts)).cast("int"))
    b = right.withColumn("_q", F.pmod(F.xxhash64(*right.columns), F.lit(parts)).cast("int"))
    la = a.groupBy("_p").agg(F.min(F.expr(lkey)).alias("lo"), F.max(F.expr(lkey)).alias("hi")).collect()
    lb = b.groupBy("_q").agg(F.min(F.expr(rkey)).alias("lo"), F.max(F.expr(rkey)).alias("hi")).collect()
    meet = {"<": lambda x, y: x["lo"] < y["hi"], "<=": lambda x, y: x["lo"] <= y["hi"], ">": lambda x, y: x["hi"] > y["lo"], ">=": lambda x, y: x["hi"] >= y["lo"]}[op]
    pairs = [(x["_p"], y["_q"]) for x in la for y in lb if x["lo"] is not None and y["lo"] is not None and meet(x, y)]
    table = left.sparkSession.createDataFrame(pairs, "_p int, _q int")
    joined = a.join(F.broadcast(table), "_p").hint("shuffle_hash").join(b, "_q")
    return joined.filter(F.expr(f"({lkey}) {op} ({rkey})") & F.expr(residual)).drop("_p", "_q")


def term_cross(df: DataFrame, term: str, dictionary: DataFrame, entry: str, theta: float, udf: bool = False) -> DataFrame:
    """Every term against every entry."""
    dirty = dirty_terms(df, term, dictionary, entry)
    entries = dictionary.select(F.col(entry).alias("suggestion")).distinct()
    if udf:
        from .blocking import _distance

        similarity = F.udf(lambda a, b: 1 - _distance(a, b) / max(1, len(a), len(b)), "double")
        scored = dirty.crossJoin(entries).withColumn("score", similarity("term", "suggestion"))
        return scored.filter(F.col("score") > theta + 1e-9)
    met = dirty.crossJoin(entries).filter(lev_match(F.col("term"), F.col("suggestion"), theta))
    return met.withColumn("score", lev_sim(F.col("term"), F.col("suggestion")))


def sim_cross(df: DataFrame, rec: str, attrs: list[str], theta: float) -> DataFrame:
    """Similar records without blocking: every pair is compared, a cell of two chunks at a time."""
    slim = block_none(spread(df.select(rec, record_text(attrs).alias("_t")), rec), most=None)
    return near_in_blocks(slim, rec, None, "_t", theta, chunk=chunk_rows(df.count())).toDF("id_a", "id_b", "score")


def dedup_sorted_blocks(df: DataFrame, rec: str, by: list[str], attrs: list[str], theta: float) -> DataFrame:
    """Similar records by shuffling and sorting whole rows on the block's attributes; a block meets in one task."""
    rows = df.repartition(*by).sortWithinPartitions(*by)
    a, b = rows.alias("a"), rows.alias("b")
    on = F.col(f"a.{rec}") < F.col(f"b.{rec}")
    for c in by:
        on = on & (F.col(f"a.{c}") == F.col(f"b.{c}"))
    ta, tb = record_text(attrs, "a"), record_text(attrs, "b")
    return a.hint("merge").join(b, on & lev_match(ta, tb, theta)).select(F.col(f"a.{rec}").alias("id_a"), F.col(f"b.{rec}").alias("id_b"), lev_sim(ta, tb).alias("score"))


def plain_traversal(df: DataFrame) -> DataFrame:
    """All attributes, nothing done: the denominator of slowdowns."""
    return df.select("*")


def term_kmeans_multipass(df: DataFrame, term: str, dictionary: DataFrame, entry: str, k: int, theta: float, passes: int = 3) -> DataFrame:
    """Term validation with centers moved over several passes."""
    from .blocking import block_kmeans_iter
    from .terms import validate_terms

    _, centers = block_kmeans_iter(dictionary, entry, k, passes)
    return validate_terms(df, term, dictionary, entry, lambda d, c: block_onepass_kmeans(d, c, centers), theta=theta)


