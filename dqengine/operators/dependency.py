"""Functional dependencies and their conditional forms.

A dependency holds if each value of the left side meets one value of the right side at most.  Grouping by the left
side with mergeable states replaces the self-join: map tasks send one state for each value they hold, however
skewed the values are.  Rows with a null on the left side are skipped (or grouped, on request); a null on the right side is
no value.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def _named(exprs: list[str]) -> list[Column]:
    return [F.expr(e) for e in exprs]


def _right(rhs: list[str]) -> Column:
    """One comparable value of the right side; null where a part is null."""
    parts = _named(rhs)
    if len(parts) == 1:
        return parts[0]
    present = parts[0].isNotNull()
    for p in parts[1:]:
        present = present & p.isNotNull()
    return F.when(present, F.struct(*[p.alias(f"r{i}") for i, p in enumerate(parts)]))


def _text(rhs: list[str]) -> Column:
    return F.concat_ws("|", *[e.cast("string") for e in _named(rhs)])


def _keyed(df: DataFrame, lhs: list[str], nulls: str) -> tuple[DataFrame, list[str]]:
    names = [f"_l{i}" for i in range(len(lhs))]
    out = df.select("*", *[e.alias(n) for n, e in zip(names, _named(lhs))])
    if nulls == "skip":
        out = out.dropna(subset=names)
    return out, names


def verdicts(df: DataFrame, lhs: list[str], rhs: list[str], nulls: str = "skip") -> DataFrame:
    """One row a left value: (_l0.., n_rows, broken).  The state is a minimum, a maximum and a count."""
    keyed, names = _keyed(df, lhs, nulls)
    value = _right(rhs)
    return keyed.groupBy(*names).agg(F.count(F.lit(1)).alias("n_rows"), F.coalesce(F.min(value) < F.max(value), F.lit(False)).alias("broken"))


def check_fd(df: DataFrame, lhs: list[str], rhs: list[str], output: str = "groups", nulls: str = "skip", names: list[str] | None = None) -> DataFrame:
    """Violations of lhs -> rhs.

    groups: the left values, n_rows, n_rhs, rhs_values (sorted, joined).  rows: all rows of violating groups.
    count: n_groups, n_bad.
    """
    names = names or [e if e.isidentifier() else f"lhs{i}" for i, e in enumerate(lhs)]
    if output == "count":
        return verdicts(df, lhs, rhs, nulls).agg(F.count(F.lit(1)).alias("n_groups"), F.count_if("broken").alias("n_bad"))
    if output == "rows":
        keyed, keys = _keyed(df, lhs, nulls)
        bad = verdicts(df, lhs, rhs, nulls).filter("broken").select(*[F.col(k).alias(f"{k}b") for k in keys])
        on = [F.col(k).eqNullSafe(F.col(f"{k}b")) if nulls == "group" else F.col(k) == F.col(f"{k}b") for k in keys]
        condition = on[0]
        for c in on[1:]:
            condition = condition & c
        return keyed.join(bad, condition, "left_semi").drop(*keys)
    keyed, keys = _keyed(df, lhs, nulls)
    value = _right(rhs)
    # a minimum, a maximum and a count settle which groups are broken; only those list their different right values
    ends = keyed.groupBy(*keys).agg(F.count(F.lit(1)).alias("n_rows"), F.min(value).alias("_lo"), F.max(value).alias("_hi"))
    broken = ends.filter("_lo < _hi")
    # two rows of a group are its ends: nothing to list
    few = broken.filter("n_rows = 2").select(*keys, "n_rows", F.array("_lo", "_hi").alias("_v")) if len(rhs) == 1 else None
    bad = (broken if few is None else broken.filter("n_rows > 2")).select(*[F.col(k).alias(f"{k}b") for k in keys], "n_rows")
    on = F.lit(True)
    for k in keys:
        on = on & (F.col(k).eqNullSafe(F.col(f"{k}b")) if nulls == "group" else F.col(k) == F.col(f"{k}b"))
    shown = F.when(value.isNotNull(), value if len(rhs) == 1 else _text(rhs))
    values = keyed.select(*keys, shown.alias("_v")).join(bad, on).groupBy(*keys, "n_rows").agg(F.array_sort(F.collect_set("_v")).alias("_v"))
    values = values if few is None else values.unionByName(few)
    return values.select(*[F.col(k).alias(n) for k, n in zip(keys, names)], "n_rows", F.size("_v").cast("long").alias("n_rhs"), F.array_join(F.transform("_v", lambda x: x.cast("string")), ",").alias("rhs_values"))


def check_cfd(df: DataFrame, condition: str, lhs: list[str], rhs: list[str], constants: dict[str, str] | None = None, output: str = "groups", nulls: str = "skip", names: list[str] | None = None) -> DataFrame:
    """A dependency on the rows that meet ``condition``; ``constants`` gives right sides their required values, a check
    of single rows."""
    kept = df.filter(condition)
    if constants:
        wrong = F.lit(False)
        for expr, value in constants.items():
            wrong = wrong | ~F.coalesce(F.expr(expr) == F.expr(value), F.lit(True))
        return kept.filter(wrong)
    return check_fd(kept, lhs, rhs, output, nulls, names)


def holds(df: DataFrame, lhs: list[str], rhs: list[str]) -> bool:
    """Whether no group violates the dependency; stops at the first."""
    return verdicts(df, lhs, rhs).filter("broken").limit(1).isEmpty()


def check_on_prefix(df: DataFrame, prefix: list[str], rules: dict[str, tuple[list[str], list[str]]], nulls: str = "skip") -> DataFrame:
    """(rule, n_groups, n_bad) of dependencies whose left sides all begin with ``prefix``, from one shuffle by it.

    Rows equal in a longer left side are equal in the prefix, so every grouping finds them together.  Worth it while the
    prefix is no hot key; else each rule is better checked on its own, with partial states in place of rows.
    """
    names = [f"_p{i}" for i in range(len(prefix))]
    wanted = {e: f"_e{i}" for i, e in enumerate(dict.fromkeys(e for lhs, rhs in rules.values() for e in (*lhs, *rhs)))}
    dealt = df.select(*[F.expr(e).alias(n) for n, e in zip(names, prefix)], *[F.expr(e).alias(n) for e, n in wanted.items()]).repartition(*names)
    out = None
    for rule, (lhs, rhs) in rules.items():
        if lhs[: len(prefix)] != prefix:
            raise ValueError(f"{rule} does not begin with the common prefix")
        keys = [*names, *[wanted[e] for e in lhs[len(prefix) :]]]
        rows = dealt.dropna(subset=keys) if nulls == "skip" else dealt
        value = _right([wanted[e] for e in rhs])
        groups = rows.groupBy(*keys).agg(F.coalesce(F.min(value) < F.max(value), F.lit(False)).alias("broken"))
        one = groups.agg(F.count(F.lit(1)).alias("n_groups"), F.count_if("broken").alias("n_bad")).select(F.lit(rule).alias("rule"), "n_groups", "n_bad")
        out = one if out is None else out.unionByName(one)
    return out


def two_level(df: DataFrame, keys: list[str], value: str, salts: int = 16) -> DataFrame:
    """Different values of a heavy key in two steps: by key and a salt of the value, then by key.  No task sees all rows of a key."""
    salted = df.withColumn("_salt", F.pmod(F.xxhash64(F.expr(value)), F.lit(salts)))
    part = salted.groupBy(*keys, "_salt").agg(F.collect_set(F.expr(value)).alias("_s"), F.count(F.lit(1)).alias("_n"))
    return part.groupBy(*keys).agg(F.sum("_n").alias("n_rows"), F.array_sort(F.flatten(F.collect_list("_s"))).alias("values"))
