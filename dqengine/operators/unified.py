"""Several checks of one input in one plan.

Checks that group by the same expressions share one grouping: its state is the ends of each right side and a count.
Only groups of two or more rows go on to pairing.  Violations of all checks are tagged, put together, and
folded once by entity; the result equals a chain of full outer joins.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .duplicates import dedup


@dataclass(frozen=True)
class FD:
    name: str
    lhs: tuple[str, ...]
    rhs: tuple[str, ...]


@dataclass(frozen=True)
class Dedup:
    """Similar records in blocks of equal ``by``, or in the blocks that ``block`` makes."""

    name: str
    by: tuple[str, ...]
    attrs: tuple[str, ...]
    metric: str = "lev"
    theta: float = 0.8
    block: Callable[[DataFrame], DataFrame] | None = None


@dataclass(frozen=True)
class Check:
    """Any check given as a plan: returns the violating entities in a column named ``entity``."""

    name: str
    entities: Callable[[DataFrame], DataFrame]


def clean(df: DataFrame, ops: list, entity: str) -> DataFrame:
    """(entity, one boolean a check, n_violations) of entities with a violation.

    Dependencies and duplicates in equal blocks go through calculus and algebra together, which give those of one key one
    grouping, made once.
    """
    from ..plans import desugar

    known, comps, tagged = desugar.Statement(entity), {}, []
    for op in ops:
        if isinstance(op, FD):
            comps[op.name] = desugar.dependency(known, list(op.lhs), list(op.rhs))
        elif isinstance(op, Dedup) and op.block is None:
            comps[op.name] = desugar.duplicates(known, list(op.attrs), op.metric, op.theta, by=list(op.by))
        elif isinstance(op, Dedup):
            found = dedup(op.block(df), entity, list(op.attrs), op.metric, op.theta)
            tagged.append(desugar.tagged(op.name, found.select(F.col("id_a").alias("entity"), F.col("id_b").alias("other"))))
        else:
            tagged.append(op.entities(df).select("entity", F.lit(op.name).alias("check")))
    if comps:
        tagged = desugar.run_tagged(known, df, comps) + tagged
    return combine(tagged, [op.name for op in ops], entity)


def combine(tagged: list[DataFrame], names: list[str], entity: str) -> DataFrame:
    every = tagged[0]
    for t in tagged[1:]:
        every = every.unionByName(t)
    flags = [F.bool_or(F.col("check") == n).alias(n) for n in names]
    folded = every.groupBy("entity").agg(*flags)
    total = sum((F.col(n).cast("int") for n in names), F.lit(0))
    return folded.select(F.col("entity").alias(entity), *names, total.alias("n_violations"))


def violations_of(df: DataFrame, op, entity: str) -> DataFrame:
    """One check on its own: (entity)."""
    return clean(df, [op], entity).select(F.col(entity).alias("entity"))


def separate_outer_joins(df: DataFrame, ops: list, entity: str) -> DataFrame:
    """Baseline: a plan for each check, results put together by full outer joins."""
    out = None
    for op in ops:
        one = violations_of(df, op, entity).withColumn(op.name, F.lit(True))
        out = one if out is None else out.join(one, "entity", "full")
    out = out.select("entity", *[F.coalesce(op.name, F.lit(False)).alias(op.name) for op in ops])
    total = sum((F.col(op.name).cast("int") for op in ops), F.lit(0))
    return out.select(F.col("entity").alias(entity), *[op.name for op in ops], total.alias("n_violations"))


def standalone(df: DataFrame, ops: list, entity: str) -> dict[str, DataFrame]:
    """Baseline: the checks one after another; their times add up."""
    return {op.name: violations_of(df, op, entity) for op in ops}
