"""Joins on inequality.

``matrix_join`` takes a histogram of both sides, forms the matrix of bucket pairs, drops the cells that cannot satisfy
the inequality, packs the others into rectangles of near equal weight, sends each row to the rectangles of its bucket,
and joins inside rectangles.  A pair of rows belongs to one cell and so meets once.  A rectangle of one heavy cell is
cut further by hashes of both sides.
"""

from __future__ import annotations

import re
from bisect import bisect_left
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .lineage import settled

FLIP = {"<": ">", "<=": ">=", ">": "<", ">=": "<="}


@dataclass(frozen=True)
class Region:
    """Buckets rows lo..hi by columns lo..hi (inclusive), and a grid of hashes inside."""

    number: int
    rows: tuple[int, int]
    columns: tuple[int, int]
    weight: int
    grid: tuple[int, int] = (1, 1)


def histogram(left: DataFrame, lkey: Column, right: DataFrame, rkey: Column, buckets: int = 32) -> list[float]:
    """Ascending bounds from approximate quantiles of both sides; bucket i holds bounds[i-1] < key <= bounds[i]."""
    shares = [i / buckets for i in range(1, buckets)]
    both = left.select(lkey.cast("double").alias("k")).unionAll(right.select(rkey.cast("double").alias("k")))
    found = both.agg(F.percentile_approx("k", F.array(*[F.lit(s) for s in shares]), F.lit(2000)).alias("q")).first()["q"]
    return sorted(set(found or []))


def bucket_of(key: Column, bounds: list[float]) -> Column:
    """How many bounds lie below the key, by halving: depth log2 of the bounds."""

    def half(lo: int, hi: int) -> Column:
        if lo == hi:
            return F.lit(lo)
        mid = (lo + hi) // 2
        return F.when(key <= F.lit(bounds[mid]), half(lo, mid)).otherwise(half(mid + 1, hi))

    return half(0, len(bounds))


def bucket_counts(left: DataFrame, lkey: Column, right: DataFrame, rkey: Column, bounds: list[float]) -> tuple[list[int], list[int]]:
    """Rows of both sides by bucket, from one job."""
    sides = [d.filter(k.isNotNull()).select(F.lit(i).alias("side"), bucket_of(k.cast("double"), bounds).alias("b")) for i, (d, k) in enumerate(((left, lkey), (right, rkey)))]
    out = ([0] * (len(bounds) + 1), [0] * (len(bounds) + 1))
    for r in sides[0].unionAll(sides[1]).groupBy("side", "b").count().collect():
        out[r["side"]][r["b"]] = r["count"]
    return out


def possible(op: str, i: int, j: int) -> bool:
    """Whether keys of bucket i can stand in ``op`` to keys of bucket j."""
    return i <= j if op in ("<", "<=") else i >= j


def pack(left: list[int], right: list[int], op: str, regions: int) -> list[Region]:
    """Rectangles over all possible cells, near equal in weight; bands of rows, cut along columns."""
    n = len(left)
    live = [[j for j in range(n) if left[i] and right[j] and possible(op, i, j)] for i in range(n)]
    total = sum(left[i] * right[j] for i in range(n) for j in live[i])
    if not total:
        return []

    def cut(limit: float, height: int) -> list[tuple]:
        out = []
        for top in range(0, n, height):
            band = range(top, min(n, top + height))
            weights = {}
            for i in band:
                for j in live[i]:
                    weights[j] = weights.get(j, 0) + left[i] * right[j]
            begin, held, last = None, 0, None
            for j in sorted(weights):
                if begin is not None and held + weights[j] > limit:
                    out.append((band[0], band[-1], begin, last, held))
                    begin, held = None, 0
                begin = j if begin is None else begin
                held, last = held + weights[j], j
            if begin is not None:
                out.append((band[0], band[-1], begin, last, held))
        return out

    best = None
    for height in sorted({1, 2, 3, 4, 6, 8, 12, 16}):
        lo, hi = total / regions, float(total)
        for _ in range(20):
            mid = (lo + hi) / 2
            lo, hi = (lo, mid) if len(cut(mid, height)) <= regions else (mid, hi)
        found = cut(hi, height)
        sent = sum(sum(left[a : b + 1]) + sum(right[c : d + 1]) for a, b, c, d, _ in found)
        heaviest = max(w for *_, w in found)
        score = (max(heaviest, total / regions), sent)
        if best is None or score < best[0]:
            best = (score, found)
    target = max(1, total // regions)
    out = []
    for k, (a, b, c, d, w) in enumerate(best[1]):
        parts = -(-w // target) if w > 2 * target else 1
        side = max(1, round(parts**0.5))
        out.append(Region(k, (a, b), (c, d), w, (side, side) if parts > 1 else (1, 1)))
    return out


def _sent(df: DataFrame, key: Column, bounds: list[float], regions: list[Region], side: str, salt: Column) -> DataFrame:
    """Rows with the region and grid place they go to.  Which regions a bucket has is a small table: at most a row for each
    bucket and region."""
    rows = []
    for r in regions:
        lo, hi = r.rows if side == "l" else r.columns
        mine, other = r.grid if side == "l" else r.grid[::-1]
        rows += [(b, r.number, mine, other) for b in range(lo, hi + 1)]
    table = df.sparkSession.createDataFrame(rows, "_b int, _region int, _mine int, _other int")
    placed = df.filter(key.isNotNull()).withColumn("_b", bucket_of(key.cast("double"), bounds)).join(F.broadcast(table), "_b")
    own = F.pmod(salt, F.col("_mine")).cast("int")
    cut = any(r.grid != (1, 1) for r in regions)
    out = placed.withColumn("_x", F.explode(F.sequence(F.lit(0), F.col("_other") - 1)) if cut else F.lit(0))
    u, v = (own, F.col("_x")) if side == "l" else (F.col("_x"), own)
    return out.withColumn("_u", u).withColumn("_v", v).drop("_b", "_mine", "_other", "_x")


def _condition(residual: str | Column) -> Column:
    return F.expr(residual) if isinstance(residual, str) else residual


#: Pairs and rows that a region should hold at most, and the fewest and most regions.
REGION_PAIRS, REGION_ROWS, REGIONS = 200_000_000, 500_000, (32, 20_000)


def region_number(left: list[int], right: list[int], op: str) -> int:
    """How many regions the possible pairs and the rows ask for."""
    pairs = sum(a * b for i, a in enumerate(left) for j, b in enumerate(right) if possible(op, i, j))
    wanted = max(pairs / REGION_PAIRS, (sum(left) + sum(right)) / REGION_ROWS)
    return int(min(max(wanted, REGIONS[0]), REGIONS[1]))


def plan_regions(left: DataFrame, lkey: str, right: DataFrame, rkey: str, op: str, regions: int | None = None, buckets: int = 32) -> tuple[list[float], list[Region]]:
    lk, rk = F.expr(lkey), F.expr(rkey)
    bounds = histogram(left, lk, right, rk, buckets)
    a, b = bucket_counts(left, lk, right, rk, bounds)
    return bounds, pack(a, b, op, regions or region_number(a, b, op))


def matrix_join(left: DataFrame, lkey: str, op: str, right: DataFrame, rkey: str, residual: str | Column = "true", regions: int | None = None, buckets: int = 32) -> DataFrame:
    """Pairs with lkey ``op`` rkey and ``residual``; columns of the sides must differ in name."""
    bounds, packed = plan_regions(left, lkey, right, rkey, op, regions, buckets)
    if not packed:
        return left.join(right, F.lit(False))
    a = _sent(left, F.expr(lkey), bounds, packed, "l", F.xxhash64(*left.columns))
    b = _sent(right, F.expr(rkey), bounds, packed, "r", F.xxhash64(*right.columns))
    b = b.withColumnsRenamed({"_region": "_region2", "_u": "_u2", "_v": "_v2"})
    meet = (F.col("_region") == F.col("_region2")) & (F.col("_u") == F.col("_u2")) & (F.col("_v") == F.col("_v2"))
    joined = a.hint("shuffle_hash").join(b, meet & F.expr(f"({lkey}) {op} ({rkey})") & _condition(residual))
    return joined.drop("_region", "_u", "_v", "_region2", "_u2", "_v2")


def matrix_outer_join(left: DataFrame, lkey: str, op: str, right: DataFrame, rkey: str, lid: str, residual: str | Column = "true", regions: int | None = None) -> DataFrame:
    """As ``matrix_join``, and left rows without a partner with nulls; ``lid`` identifies left rows."""
    pairs = matrix_join(left, lkey, op, right, rkey, residual, regions)
    met = pairs.select(F.col(lid).alias("_met")).distinct()
    alone = left.join(met, left[lid] == met["_met"], "left_anti")
    return pairs.unionByName(alone, allowMissingColumns=True)


#: Left rows of a run, which a page of Parquet holds many times over, and right rows of a task, whose keys fit a file's dictionary.
RUN_ROWS, TASK_ROWS = 512, 100_000


def runs_join(left: DataFrame, lkey: str, op: str, right: DataFrame, rkey: str, residual: str | Column = "true") -> DataFrame:
    """As ``matrix_join`` for a left side of few rows, with pairs in an order that takes little space when written.

    Left rows are cut in runs, in a fixed order.  Right rows are dealt by range of what the residual compares, so that
    neighbours meet the same rows of a run; a task holds one run, and its pairs repeat those left rows for each right row.
    """
    condition = F.expr(f"({lkey}) {op} ({rkey})") & _condition(residual)
    compared = [[F.col(c) for c in d.columns if re.search(rf"\b{re.escape(c)}\b", str(residual))] + [F.expr(k)] for d, k in ((left, lkey), (right, rkey))]
    tasks = max(right.sparkSession.sparkContext.defaultParallelism, -(-right.count() // TASK_ROWS))
    dealt = right.repartitionByRange(tasks, *compared[1], F.xxhash64(*right.columns))
    place = F.row_number().over(Window.orderBy(*compared[0])) - 1
    ordered = settled(left.withColumn("_run", F.floor(place / RUN_ROWS)))
    found = None
    for i in range(max(1, -(-ordered.count() // RUN_ROWS))):
        run = ordered.filter(F.col("_run") == i).drop("_run")
        pairs = dealt.join(F.broadcast(run), condition).select(*left.columns, *right.columns)
        found = pairs if found is None else found.unionAll(pairs)
    return found


#: Most rows of a side that is broadcast on request.
BROADCAST_ROWS = 1_000_000


def theta_join(left: DataFrame, lkey: str, op: str, right: DataFrame, rkey: str, residual: str | Column = "true", strategy: str = "auto", small_rows: int = 10_000, regions: int | None = None) -> DataFrame:
    """``auto``: a side of at most ``small_rows`` rows (counted) is broadcast, with ``broadcast`` one of at most
    ``BROADCAST_ROWS``; beyond that the matrix.  ``runs`` is ``auto`` for pairs to be written: a small left side goes to ``runs_join``."""
    condition = F.expr(f"({lkey}) {op} ({rkey})") & _condition(residual)
    if strategy in ("auto", "broadcast", "runs"):
        most = BROADCAST_ROWS if strategy == "broadcast" else small_rows
        if left.limit(most + 1).count() <= most:
            if strategy == "runs":
                return runs_join(left, lkey, op, right, rkey, residual)
            return right.join(F.broadcast(left), condition).select(*left.columns, *right.columns)
        if right.limit(most + 1).count() <= most:
            return left.join(F.broadcast(right), condition)
    return matrix_join(left, lkey, op, right, rkey, residual, regions)


def region_balance(regions: list[Region]) -> tuple[float, int]:
    """(heaviest over mean weight, number), where a gridded region counts as its parts."""
    parts = [r.weight / (r.grid[0] * r.grid[1]) for r in regions for _ in range(r.grid[0] * r.grid[1])]
    return (max(parts) / (sum(parts) / len(parts)), len(parts)) if parts else (1.0, 0)


def place(bounds: list[float], key: float) -> int:
    return bisect_left(bounds, key)
