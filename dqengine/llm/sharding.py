"""Sharding by a hierarchical weighted hash tree.

The tree has regions, racks and shards.  A document descends it: on each level every child of the node reached
so far draws an exponential variate whose rate is the child's weight (the sum of the shard weights below it), and
the smallest draw wins.  Draws depend on nothing but the key and the child's name, so a change of one weight moves
only documents whose winner changes: into a subtree that grew, or out of one that shrank.  All other subtrees keep
their documents.

``spread`` numbers the shards so that a new one opens a region of its own as soon as the others are full; then
adding it moves documents into itself only.

Cost: one projection of (levels x children per node) draws a row, and for the slots one small count per
(shard, cell) plus a shuffle of the narrow rows.  A hot shard is ranked in many cells.

Defined cases: null doc_id draws as the empty key; null text has size 1 and crc 0; repeated rows have one shard and
different slots; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Leaf:
    """One shard with its place in the tree and its weight."""

    region: int
    rack: int
    shard: int
    weight: float = 1.0


def spread(n: int, racks: int = 2, per_rack: int = 2, weight: float = 1.0) -> list[Leaf]:
    """``n`` equal shards, filled region by region."""
    per_region = racks * per_rack
    return [Leaf(i // per_region, i // per_rack, i, weight) for i in range(n)]


def _levels(leaves: list[Leaf]) -> list[dict[int, dict[int, float]]]:
    """For each level parent -> {child: weight}."""
    levels: list[dict[int, dict[int, float]]] = [{}, {}, {}]
    for leaf in leaves:
        path = (0, leaf.region, leaf.rack, leaf.shard)
        for depth in range(3):
            kids = levels[depth].setdefault(path[depth], {})
            kids[path[depth + 1]] = kids.get(path[depth + 1], 0.0) + leaf.weight
    return levels


def unit_draw(key: Column, name: Column) -> Column:
    """A number in (0, 1) from 48 bits of the digest of key and name."""
    digits = F.substring(F.md5(F.concat(key, F.lit("|"), name)), 1, 12)
    return (F.conv(digits, 16, 10).cast("double") + F.lit(0.5)) / F.lit(float(1 << 48))


def tree_shard(key: Column, leaves: list[Leaf]) -> Column:
    """The shard that ``key`` descends to."""
    node: Column = F.lit(0)
    for depth, parents in enumerate(_levels(leaves)):
        if not any(w > 0 for kids in parents.values() for w in kids.values()):
            raise ValueError("a tree needs a shard of positive weight")
        width = max(parents) + 1
        rows = []
        for p in range(width):
            kids = [
                F.struct(F.lit(c).alias("child"), F.lit(float(w)).alias("weight"))
                for c, w in sorted(parents.get(p, {}).items())
                if w > 0
            ]
            rows.append(F.array(*kids) if kids else F.lit(None).cast("array<struct<child:int,weight:double>>"))
        kids = F.get(F.array(*rows), node)
        node = F.array_min(F.transform(kids, _draw(key, depth)))["child"]
    return node


def _draw(key: Column, depth: int):
    def of(kid: Column) -> Column:
        unit = unit_draw(key, F.concat(F.lit(f"{depth}:"), kid["child"].cast("string")))
        return F.struct((-F.ln(unit) / kid["weight"]).alias("draw"), kid["child"].alias("child"))

    return of


def shard_rows(df: DataFrame, leaves: list[Leaf], grown: list[Leaf] | None = None, key: str = "doc_id") -> DataFrame:
    """``df`` with ``shard`` and, where another tree is given, ``grown_shard``."""
    named = F.coalesce(F.col(key).cast("string"), F.lit(""))
    out = df.withColumn("shard", tree_shard(named, leaves))
    return out.withColumn("grown_shard", tree_shard(named, grown)) if grown else out


def with_slots(df: DataFrame, order: list[str], rows_per_cell: int = 1 << 17) -> DataFrame:
    """``df`` with ``slot``, gapless from 0 in each shard.

    A shard is ranked in cells of about ``rows_per_cell`` rows, drawn by all of ``order``, so that rows of one id go to
    many; the cells' starts are a table of (shard, cell) counts, whose size follows the row count divided by
    ``rows_per_cell``.  Rows equal in all of ``order`` share a cell.
    """
    cells = max(16, -(-df.count() // rows_per_cell))
    key = F.concat_ws("|", *[F.coalesce(F.col(c).cast("string"), F.lit("")) for c in order])
    keyed = df.withColumn("__dq_cell", F.floor(unit_draw(key, F.lit("slot")) * cells).cast("int"))
    counts = keyed.groupBy("shard", "__dq_cell").agg(F.count(F.lit(1)).alias("__dq_held"))
    before = Window.partitionBy("shard").orderBy("__dq_cell").rowsBetween(Window.unboundedPreceding, -1)
    starts = counts.select("shard", "__dq_cell", F.coalesce(F.sum("__dq_held").over(before), F.lit(0)).alias("__dq_begin"))
    within = Window.partitionBy("shard", "__dq_cell").orderBy(*order)
    ranked = keyed.withColumn("__dq_place", F.row_number().over(within) - 1)
    return (
        ranked.join(starts, ["shard", "__dq_cell"])
        .withColumn("slot", (F.col("__dq_begin") + F.col("__dq_place")).cast("long"))
        .drop("__dq_cell", "__dq_place", "__dq_begin")
    )
