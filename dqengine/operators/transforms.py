"""Syntactic transformations.  Each is a function df -> columns, so that several fuse into one pass."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .lineage import settled


class Transformation:
    """Columns to add; ``aggregates`` are computed before, all in one pass over the input."""

    def __init__(self, columns: Callable[[dict], dict[str, Column]], aggregates: dict[str, Callable[[], Column]] | None = None):
        self.columns, self.aggregates = columns, aggregates or {}


def split_date(col: str, prefix: str = "") -> Transformation:
    return Transformation(lambda _: {f"{prefix}year": F.year(col), f"{prefix}month": F.month(col), f"{prefix}day": F.day(col)})


def fill_missing(col: str, how: str = "mean", value: object = None, into: str | None = None) -> Transformation:
    """Missing values become the column's mean, or ``value`` with how='constant'."""
    into = into or col
    if how == "constant":
        return Transformation(lambda _: {into: F.coalesce(F.col(col), F.lit(value))})
    name = f"mean_{col}"
    return Transformation(lambda got: {into: F.coalesce(F.col(col), F.lit(got[name]))}, {name: lambda: F.avg(col)})


def split_column(col: str, pattern: str, names: list[str]) -> Transformation:
    return Transformation(lambda _: {n: F.get(F.split(F.col(col), pattern), F.lit(i)) for i, n in enumerate(names)})


def formula(name: str, expr: str) -> Transformation:
    return Transformation(lambda _: {name: F.expr(expr)})


def transform(df: DataFrame, ops: list[Transformation], fuse: bool = True) -> DataFrame:
    """All transformations: one aggregate pass for all means, then one projection.  ``fuse=False`` takes a pass and a
    written result for each, as a baseline."""
    if not fuse:
        for op in ops:
            df = settled(transform(df, [op]))
        return df
    wanted = {k: v for op in ops for k, v in op.aggregates.items()}
    got = df.agg(*[v().alias(k) for k, v in wanted.items()]).first().asDict() if wanted else {}
    added: dict[str, Column] = {}
    for op in ops:
        added |= op.columns(got)
    return df.withColumns(added)


def fill_group_mean(df: DataFrame, col: str, by: list[str], into: str) -> DataFrame:
    """Missing values become the mean of their group; the means are joined, no window holds a group."""
    means = df.groupBy(*by).agg(F.avg(col).alias("_mean"))
    return df.join(means, by, "left").withColumn(into, F.coalesce(F.col(col), F.col("_mean"))).drop("_mean")


def check_domain(df: DataFrame, rules: dict[str, str]) -> DataFrame:
    """Rows that break a rule, with ``broken`` (names, sorted, joined); an unknown truth value breaks nothing."""
    names = [F.when(~F.coalesce(F.expr(rule), F.lit(True)), F.lit(name)) for name, rule in sorted(rules.items())]
    return df.withColumn("broken", F.concat_ws(",", *names)).filter("broken <> ''")
