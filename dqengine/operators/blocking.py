"""Blocking: ``df`` with a ``block_key``, one row per (record, key).  Records without a value get no key."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.similarity import grams, words
from .lineage import settled

Blocker = Callable[..., DataFrame]


def _keyed(df: DataFrame, keys: Column) -> DataFrame:
    return df.withColumn("block_key", F.explode(keys))


def block_exact(df: DataFrame, cols: list[str]) -> DataFrame:
    """Equal values of all expressions."""
    exprs = [F.expr(c) for c in cols]
    key = exprs[0].cast("string") if len(exprs) == 1 else F.to_json(F.struct(*[e.cast("string").alias(f"k{i}") for i, e in enumerate(exprs)]))
    present = exprs[0].isNotNull()
    for e in exprs[1:]:
        present = present & e.isNotNull()
    return df.filter(present).withColumn("block_key", key)


def block_qgram(df: DataFrame, col: str, q: int = 3) -> DataFrame:
    """One key for each different q-gram."""
    return _keyed(df.filter(F.expr(col).isNotNull()), grams(F.expr(col), q))


def block_words(df: DataFrame, col: str) -> DataFrame:
    return _keyed(df, words(F.expr(col)))


def block_length(df: DataFrame, col: str, width: int = 3, neighbours: int = 1) -> DataFrame:
    """Length bands; a record is also put under the bands ``neighbours`` below, so near lengths meet."""
    band = F.floor(F.length(F.expr(col)) / width).cast("int")
    return _keyed(df.filter(F.expr(col).isNotNull()), F.sequence(band - neighbours, band))


def block_prefix(df: DataFrame, col: str, n: int = 3) -> DataFrame:
    return block_exact(df, [f"substring({col}, 1, {n})"])


def block_none(df: DataFrame, most: int | None = 1_000_000) -> DataFrame:
    """All records in one block: the cross product, for inputs of at most ``most`` rows; None: of any size."""
    if most is not None and df.limit(most + 1).count() > most:
        raise ValueError(f"a cross product of more than {most} rows is refused; choose a blocking operator")
    return df.withColumn("block_key", F.lit("all"))


def pick_centers_step(df: DataFrame, col: str, k: int) -> DataFrame:
    """(ordinal, center): items at ordinals floor(j n / k) of the ascending different values.

    Ordinals come from counts of value ranges, so no single task sorts all values.
    """
    values = df.select(F.expr(col).alias("center")).filter("center is not null").distinct()
    # settled: ranges are drawn from a sample, which a second evaluation might draw otherwise
    spread = settled(values.repartitionByRange("center").withColumn("_part", F.spark_partition_id()))
    local = Window.partitionBy("_part").orderBy("center")
    ranked = spread.withColumn("_local", F.row_number().over(local))
    counts = {r["_part"]: r["n"] for r in spread.groupBy("_part").agg(F.count(F.lit(1)).alias("n")).collect()}
    n, before, at = sum(counts.values()), {}, 0
    for p in sorted(counts):
        before[p], at = at, at + counts[p]
    wanted = sorted({max(1, (j * n) // k) for j in range(1, k + 1)}) if n else []
    pairs = [(p, w - before[p], w) for w in wanted for p in counts if before[p] < w <= before[p] + counts[p]]
    picks = df.sparkSession.createDataFrame(pairs, "_part int, _local int, ordinal int")
    return ranked.join(F.broadcast(picks), ["_part", "_local"]).select("ordinal", "center")


def pick_centers_sample(df: DataFrame, col: str, k: int, seed: int = 0) -> DataFrame:
    """k different values of smallest seeded digest: a uniform sample that merges and repeats."""
    values = df.select(F.expr(col).alias("center")).filter("center is not null").distinct()
    return values.orderBy(F.md5(F.concat(F.lit(f"{seed}|"), F.col("center").cast("string"))), "center").limit(k)


def nearest_centers(value: Column, centers: list[str], delta: int = 0, distance: Callable[[Column, Column], Column] = F.levenshtein) -> Column:
    """Array of the centers within the least distance plus ``delta``."""
    every = F.array(*[F.lit(c) for c in centers])
    far = F.transform(every, lambda c: F.struct(distance(value, c).alias("d"), c.alias("c")))
    least = F.array_min(F.transform(far, lambda s: s["d"]))
    return F.transform(F.filter(far, lambda s: s["d"] <= least + delta), lambda s: s["c"])


def block_onepass_kmeans(df: DataFrame, col: str, centers: list[str], delta: int = 0) -> DataFrame:
    """Every record goes to its nearest centers, in one pass; delta 0 is strict but for ties.

    Distances are computed once into a column, so that the least is not sought again for each center.
    """
    if not centers:
        return block_none(df).filter("false")
    value = F.expr(col)
    far = df.filter(value.isNotNull()).withColumn(
        "_far", F.transform(F.array(*[F.lit(c) for c in centers]), lambda c: F.struct(F.levenshtein(value, c).alias("d"), c.alias("c")))
    )
    near = far.withColumn("_least", F.array_min("_far")["d"])
    return near.withColumn("block_key", F.explode(F.expr(f"transform(filter(_far, s -> s.d <= _least + {int(delta)}), s -> s.c)"))).drop("_far", "_least")


def block_kmeans_iter(df: DataFrame, col: str, k: int, max_iter: int = 5) -> tuple[DataFrame, list[str]]:
    """Multi-pass k-means over strings: centers move to the medoid of a bounded sample of each block.

    The medoid is sought among the 64 members of smallest hash; k strings come to the driver each round.
    """
    values = settled(df.select(F.expr(col).alias("value")).filter("value is not null").distinct())
    centers = [r["center"] for r in pick_centers_step(values, "value", k).orderBy("ordinal").collect()]
    for _ in range(max_iter):
        blocks = block_onepass_kmeans(values, "value", centers)
        first = Window.partitionBy("block_key").orderBy(F.xxhash64("value"), "value")
        sample = blocks.withColumn("_r", F.row_number().over(first)).filter("_r <= 64").drop("_r")
        a, b = sample.alias("a"), sample.alias("b")
        cost = a.join(b, F.col("a.block_key") == F.col("b.block_key")).groupBy(F.col("a.block_key").alias("block_key"), F.col("a.value").alias("value"))
        best = cost.agg(F.sum(F.levenshtein(F.col("a.value"), F.col("b.value"))).alias("cost")).groupBy("block_key")
        fresh = sorted(r["m"]["value"] for r in best.agg(F.min(F.struct("cost", "value")).alias("m")).collect())
        if fresh == sorted(centers):
            break
        centers = fresh
    return block_onepass_kmeans(df, col, centers), centers


def block_canopy(df: DataFrame, col: str, loose: int, tight: int, sample: int = 200, seed: int = 0) -> tuple[DataFrame, list[str]]:
    """Canopies: centers from a bounded sample, none within ``tight`` of an earlier one; records join all within ``loose``.

    Records beyond every canopy are grouped by their nearest center.
    """
    values = [r["center"] for r in pick_centers_sample(df, col, sample, seed).collect()]
    centers: list[str] = []
    for v in values:
        if all(_distance(v, c) > tight for c in centers):
            centers.append(v)
    value = F.expr(col)
    far = df.filter(value.isNotNull()).withColumn(
        "_far", F.transform(F.array(*[F.lit(c) for c in centers]), lambda c: F.struct(F.levenshtein(value, c).alias("d"), c.alias("c")))
    )
    near = far.withColumn("_least", F.array_min("_far")["d"])
    return near.withColumn("block_key", F.explode(F.expr(f"transform(filter(_far, s -> s.d <= greatest(_least, {int(loose)})), s -> s.c)"))).drop("_far", "_least"), centers


def _distance(a: str, b: str) -> int:
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        last, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
    return row[-1]


_BLOCKERS: dict[str, Blocker] = {
    "exact": lambda df, col, *a: block_exact(df, [col]),
    "token": lambda df, col, q=3: block_qgram(df, col, int(q)),
    "qgram": lambda df, col, q=3: block_qgram(df, col, int(q)),
    "words": lambda df, col: block_words(df, col),
    "length": lambda df, col, w=3: block_length(df, col, int(w)),
    "prefix": lambda df, col, n=3: block_prefix(df, col, int(n)),
    "none": lambda df, col: block_none(df),
}


#: Keys of one value as an array column, for blocking operators whose keys follow from the value alone.
_KEYS: dict[str, Callable[..., Column]] = {
    "exact": lambda value: F.array(value.cast("string")),
    "token": lambda value, q=3: grams(value, int(q)),
    "qgram": lambda value, q=3: grams(value, int(q)),
    "words": words,
    "length": lambda value, w=3: F.sequence(F.floor(F.length(value) / int(w)).cast("int") - 1, F.floor(F.length(value) / int(w)).cast("int")),
    "prefix": lambda value, n=3: F.array(F.substring(value, 1, int(n))),
    "none": lambda value: F.array(F.lit("all")),
}


def register_keys(name: str, fn: Callable[..., Column]) -> None:
    """``fn(value, *parameters)`` returns the array of the value's keys; also usable as a blocking operator."""
    _KEYS[name.lower()] = fn
    register_blocker(name, lambda df, col, *a: _keyed(df.filter(F.expr(col).isNotNull()), fn(F.expr(col), *a)))


def keys_of(name: str) -> Callable[..., Column] | None:
    return _KEYS.get(name.lower())


def register_blocker(name: str, fn: Blocker) -> None:
    """``fn(df, column_expression, *parameters)`` returns ``df`` with block_key."""
    _BLOCKERS[name.lower()] = fn


def blocker(name: str) -> Blocker:
    if name.lower() not in _BLOCKERS:
        raise ValueError(f"no blocking operator {name}")
    return _BLOCKERS[name.lower()]


def is_blocker(name: str) -> bool:
    return name.lower() in _BLOCKERS or name.lower() == "kmeans"


