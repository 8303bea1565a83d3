"""Pairs inside blocks, with large blocks split, and the classes that pairs form.

A block of more than ``cap`` rows is cut into chunks.  Each chunk meets itself and every other chunk in one cell, so
a join key holds two chunks at most, whatever the block's size; each pair of rows meets in one cell of a block.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..session import importable
from .lineage import settled


def chunk_rows(n: int) -> int:
    """Rows of a chunk where ``n`` rows meet each other: a row visits some 25 cells, and cells stay bounded beyond half a million."""
    return min(max(2000, -(-n // 25)), 20_000)


def spread(rows: DataFrame, rec: str) -> DataFrame:
    """``rows`` in as many tasks as there is room for: they are few bytes, and each will be sent to many cells."""
    return rows.repartition(2 * rows.sparkSession.sparkContext.defaultParallelism, rec)


def cells(blocks: DataFrame, rec: str, cap: int) -> DataFrame:
    """``blocks`` with _lo, _hi, _own: one row for each cell that a row visits.  A column _n has block sizes known already."""
    if "_n" in blocks.columns:
        cut = blocks.filter("_n > 1")
    else:
        sizes = blocks.groupBy("block_key").agg(F.count(F.lit(1)).alias("_n")).filter("_n > 1")
        cut = blocks.join(sizes, "block_key")
    cut = cut.withColumn("_chunks", F.ceil(F.col("_n") / cap).cast("int"))
    cut = cut.withColumn("_own", F.pmod(F.xxhash64(rec), F.col("_chunks")).cast("int"))
    visits = F.transform(F.sequence(F.lit(0), F.col("_chunks") - 1), lambda o: F.struct(F.least(o, F.col("_own")).alias("_lo"), F.greatest(o, F.col("_own")).alias("_hi")))
    return cut.select(*[c for c in cut.columns if c not in ("_n", "_chunks")], F.inline(visits))


def cells_of_meeting(blocks: DataFrame, meet: DataFrame, cap: int | None = None) -> DataFrame:
    """``blocks`` as ``cells`` has them, where block keys meet each other as ``meet`` lists them, each pair of keys once.

    Small blocks are put together by hash to chunks of about ``cap`` rows (by ``chunk_rows`` where none is given), large ones cut; chunks meet where blocks of theirs do,
    so a cell may hold pairs of rows whose keys do not meet.
    """
    sizes = settled(blocks.groupBy("block_key").agg(F.count(F.lit(1)).alias("_n")))
    n = sizes.agg(F.sum("_n")).collect()[0][0] or 0
    cap = cap or chunk_rows(n)
    pool = F.pmod(F.xxhash64("block_key"), F.lit(-(-n // cap) or 1))
    # a block over the cap has chunks of its own, beyond those of the pool
    chunks = sizes.select("block_key", F.ceil(F.col("_n") / cap).cast("int").alias("_chunks"), pool.alias("_pool"))
    at = lambda i: F.when(F.col("_chunks") > 1, F.to_json(F.struct(F.col("block_key"), i.alias("i")))).otherwise(F.col("_pool").cast("string"))
    every = settled(chunks.select("block_key", F.explode(F.transform(F.sequence(F.lit(0), F.col("_chunks") - 1), at)).alias("chunk")))
    one, two = meet.toDF("one", "two"), every
    over = one.join(two.toDF("one", "x"), "one").join(two.toDF("two", "y"), "two").select(F.least("x", "y").alias("_lo"), F.greatest("x", "y").alias("_hi")).distinct()
    visits = over.select(F.explode(F.array_distinct(F.array("_lo", "_hi"))).alias("_own"), F.lit("").alias("_met"), "_lo", "_hi")
    owned = blocks.join(chunks, "block_key").withColumn("_own", at(F.pmod(F.xxhash64("_item"), F.col("_chunks")).cast("int"))).drop("_chunks", "_pool", "block_key")
    return spread(owned, "_item").join(visits, "_own").withColumnRenamed("_met", "block_key")


def meeting() -> Column:
    """Whether rows a and b of cells meet: in one cell, from its two chunks, or in the cell of their one chunk."""
    meet = (F.col("a.block_key") == F.col("b.block_key")) & (F.col("a._lo") == F.col("b._lo")) & (F.col("a._hi") == F.col("b._hi"))
    return meet & ((F.col("a._own") != F.col("b._own")) | (F.col("a._lo") == F.col("a._hi")))


def pairs_in_blocks(blocks: DataFrame, rec: str, condition: Column, keep: list[Column], cap: int = 2000, skew: bool = True) -> DataFrame:
    """Pairs a.rec < b.rec that share a block and meet ``condition`` (over sides a and b); ``keep`` are the output columns."""
    rows = cells(blocks, rec, cap) if skew else blocks.withColumn("_lo", F.lit(0)).withColumn("_hi", F.lit(0)).withColumn("_own", F.lit(0))
    a, b = rows.alias("a"), rows.alias("b")
    return a.join(b, meeting() & (F.col(f"a.{rec}") < F.col(f"b.{rec}")) & condition).select(*keep)


def forest(edges: DataFrame) -> DataFrame:
    """(u, v): fewer edges that connect what ``edges`` connect, each partition by itself; kept are its records and trees alone.

    Records whose only edge is to themselves stay.
    """
    kind = edges.schema["u"].dataType.simpleString()
    if kind not in ("bigint", "int") or edges.schema["v"].dataType != edges.schema["u"].dataType:
        return settled(edges)

    def run(batches):
        nodes, root = np.empty(0, np.int64), np.empty(0, np.int64)
        for b in batches:
            b = pa.Table.from_batches([b]).drop_null()
            u, v = (b.column(i).to_numpy().astype(np.int64) for i in (0, 1))
            every = np.unique(np.concatenate([nodes, u, v]))
            up = np.arange(len(every))
            up[np.searchsorted(every, nodes)] = np.searchsorted(every, root)
            x, y = np.searchsorted(every, u), np.searchsorted(every, v)
            while True:
                x, y = up[x], up[y]
                open_ = x != y
                if not open_.any():
                    break
                x, y = x[open_], y[open_]
                # the larger root hangs under the smallest that it meets, then all point to roots again
                np.minimum.at(up, np.maximum(x, y), np.minimum(x, y))
                while not np.array_equal(up, up[up]):
                    up = up[up]
            nodes, root = every, every[up]
        for s in range(0, len(nodes), 100_000):
            yield pa.record_batch({"u": pa.array(nodes[s : s + 100_000]), "v": pa.array(root[s : s + 100_000])}).cast(pa.schema([("u", out), ("v", out)]))

    out = pa.int64() if kind == "bigint" else pa.int32()
    # settled: read twice by what follows
    return settled(edges.mapInArrow(run, f"u {kind}, v {kind}"))


def components(pairs: DataFrame, a: str = "id_a", b: str = "id_b", rounds: int = 60) -> DataFrame:
    """(rec_id, cluster_id): transitive closure; the cluster is named by its smallest record.

    Each partition's pairs are first reduced to as many as connect the same records.  Then each round takes the least label of the neighbours, then the label of the label, so long chains halve.
    """
    slim = forest(pairs.select(F.col(a).alias("u"), F.col(b).alias("v")))
    both = settled(slim.unionAll(slim.select("v", "u")).distinct())
    labels = settled(both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("label")))
    for _ in range(rounds):
        seen = both.join(labels.withColumnRenamed("u", "v"), "v").select("u", "label", F.lit(None).alias("was"))
        own = labels.select("u", "label", F.col("label").alias("was"))
        # settled, so that the join by label reads plain shuffles, which Spark splits where a cluster is large
        lower = settled(seen.unionAll(own).groupBy("u").agg(F.min("label").alias("label"), F.min("was").alias("was")))
        top = lower.select(F.col("u").alias("label"), F.col("label").alias("top"))
        fresh = settled(lower.join(top, "label", "left").select("u", F.coalesce("top", "label").alias("label"), "was"))
        labels = fresh.select("u", "label")
        if fresh.filter("label <> was").isEmpty():
            return labels.select(F.col("u").alias("rec_id"), F.col("label").alias("cluster_id"))
    raise RuntimeError("the components did not settle")


#: Records of a component that one task solves; larger ones take rounds of joins.
COMPONENT = 3000
#: Components of more records are groups of their own; smaller ones share groups of about so many.
ALONE, SHARED = 500, 2000


def by_components(edges: DataFrame, solve: Callable, beyond: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """(rec_id, cluster_id) of the records of ``edges`` (u, v, and more), by a method that treats components apart.

    ``solve`` takes the columns of whole components as arrays and gives records and their clusters (or no row for a record);
    ``beyond`` does the same on a DataFrame for components of more than ``COMPONENT`` records, and for ids that are no
    numbers.  ``edges`` is read several times, so it should be settled.
    """
    kind = edges.schema["u"].dataType.simpleString()
    if kind not in ("bigint", "int") or edges.schema["v"].dataType != edges.schema["u"].dataType:
        return beyond(edges)
    spark = importable(edges.sparkSession)
    found = components(edges, "u", "v").toDF("_rec", "_c")
    sizes = settled(found.groupBy("_c").agg(F.count(F.lit(1)).alias("_n")))
    n, largest = sizes.agg(F.sum("_n"), F.max("_n")).first()
    if not n:
        return found.toDF("rec_id", "cluster_id")
    alone = F.col("_n") > ALONE
    group = F.when(alone, F.col("_c")).alias("_alone"), F.when(~alone, F.pmod(F.xxhash64("_c"), F.lit(-(-n // SHARED)))).alias("_shared")
    placed = settled(found.join(sizes, "_c").select("_rec", "_n", *group))
    met = edges.join(placed, edges["u"] == placed["_rec"])
    names = edges.columns

    def run(cell: pa.Table) -> pa.Table:
        rec, cluster = solve(*(cell.column(c).to_numpy() for c in names))
        return pa.table({"rec_id": pa.array(rec), "cluster_id": pa.array(cluster)}).cast(out)

    # by shuffles of its own: groups are few bytes and much work, and would be put together by their bytes
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), 8 * spark.sparkContext.defaultParallelism)
    out = pa.schema([(c, pa.int64() if kind == "bigint" else pa.int32()) for c in ("rec_id", "cluster_id")])
    small = met.filter(F.col("_n") <= COMPONENT).select(*names, "_alone", "_shared").repartition(parts, "_alone", "_shared")
    solved = small.groupBy("_alone", "_shared").applyInArrow(run, f"rec_id {kind}, cluster_id {kind}")
    return solved if largest <= COMPONENT else solved.unionByName(beyond(settled(met.filter(F.col("_n") > COMPONENT).select(*names))))


def _both_ways(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Records in order; and the places there of the ends of each pair, once in each direction."""
    nodes, at = np.unique(np.concatenate([u, v]), return_inverse=True)
    x, y = at[: len(u)], at[len(u) :]
    once = np.unique(np.concatenate([x * len(nodes) + y, y * len(nodes) + x]))
    return nodes, once // len(nodes), once % len(nodes)


def _least(n: int, x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """The least y of each of n; n where there is none."""
    out = np.full(n, n)
    np.minimum.at(out, x, y)
    return out


def _dense(min_pts: int) -> Callable:
    def solve(u, v):
        nodes, x, y = _both_ways(u, v)
        n = len(nodes)
        core = np.bincount(x, minlength=n) >= min_pts
        inner = core[x] & core[y]
        label = np.arange(n)
        while True:
            lower = np.minimum(label, _least(n, x[inner], label[y[inner]]))
            lower = lower[lower]
            if np.array_equal(lower, label):
                break
            label = lower
        border = ~core[x] & core[y]
        label = np.where(core, label, _least(n, x[border], label[y[border]]))
        held = label < n
        return nodes[held], nodes[label[held]]

    return solve


def _pivoted(u, v, hu, hv):
    """Pivots by rounds, all at once; records are numbered by their ranks."""
    ends = np.unique(np.rec.fromarrays([np.concatenate([hu, hv]), np.concatenate([u, v])]))
    nodes = ends["f1"]
    n, order = len(nodes), np.argsort(nodes)
    places = order[np.searchsorted(nodes, np.concatenate([u, v]), sorter=order)]
    x, y = np.concatenate([places[: len(u)], places[len(u) :]]), np.concatenate([places[len(u) :], places[: len(u)]])
    cluster = np.full(n, n)
    while (cluster == n).any():
        open_ = cluster == n
        live = open_[x] & open_[y]
        x, y = x[live], y[live]
        pivot = open_ & (np.arange(n) < _least(n, x, y))
        near = pivot[y]
        taken = _least(n, x[near], y[near])
        cluster = np.where(pivot, np.arange(n), np.where(open_, taken, cluster))
    return nodes, nodes[cluster]


def _merged(u, v, d):
    """Complete linkage: mutually nearest clusters merge, all at once; a cluster is numbered by its smallest record."""
    nodes, at = np.unique(np.concatenate([u, v]), return_inverse=True)
    n, x, y, label = len(nodes), at[: len(u)], at[len(u) :], np.arange(len(nodes))
    while True:
        cx, cy = label[x], label[y]
        between = cx != cy
        x, y, d, cx, cy = x[between], y[between], d[between], cx[between], cy[between]
        key, group = np.unique(np.minimum(cx, cy) * n + np.maximum(cx, cy), return_inverse=True)
        far, known = np.zeros(len(key)), np.bincount(group, minlength=len(key))
        np.maximum.at(far, group, d)
        size = np.bincount(label, minlength=n)
        full = known == size[key // n] * size[key % n]
        one, two, far = key[full] // n, key[full] % n, far[full]
        if not len(one):
            return nodes, nodes[label]
        a, b, far = np.concatenate([one, two]), np.concatenate([two, one]), np.concatenate([far, far])
        order = np.lexsort((b, far, a))
        first = order[np.unique(a[order], return_index=True)[1]]
        best = np.full(n, n)
        best[a[first]] = b[first]
        into = np.arange(n)
        gone = a[first][(b[first] < a[first]) & (best[b[first]] == a[first])]
        into[gone] = best[gone]
        label = into[label]


def density_clusters(pairs: DataFrame, min_pts: int = 2, a: str = "id_a", b: str = "id_b") -> DataFrame:
    """(rec_id, cluster_id): records of at least ``min_pts`` neighbours are cores; cores that are neighbours share a
    cluster; other records join their least core neighbour's; the rest are noise and are left out."""
    edges = settled(pairs.select(F.col(a).alias("u"), F.col(b).alias("v")))
    return by_components(edges, _dense(min_pts), lambda rest: _dense_by_joins(rest, min_pts))


def _dense_by_joins(pairs: DataFrame, min_pts: int, a: str = "u", b: str = "v") -> DataFrame:
    both = pairs.select(F.col(a).alias("u"), F.col(b).alias("v")).unionAll(pairs.select(F.col(b).alias("u"), F.col(a).alias("v"))).distinct()
    cores = both.groupBy("u").count().filter(F.col("count") >= min_pts).select("u")
    core_pairs = both.join(cores, "u").join(cores.withColumnRenamed("u", "v"), "v").filter("u < v")
    found = components(core_pairs.select(F.col("u").alias("id_a"), F.col("v").alias("id_b")))
    core_labels = cores.join(found, cores["u"] == found["rec_id"], "left").select("u", F.coalesce("cluster_id", "u").alias("cluster_id"))
    border = both.join(cores, "u", "left_anti").join(core_labels.withColumnRenamed("u", "v"), "v")
    joined = border.groupBy("u").agg(F.min("cluster_id").alias("cluster_id"))
    return core_labels.unionByName(joined).withColumnRenamed("u", "rec_id")


def correlation_clusters(pairs: DataFrame, ids: DataFrame, rec: str = "rec_id", seed: int = 0, rounds: int = 60) -> DataFrame:
    """(rec_id, cluster_id) by pivots: in each round a record whose hash is the least among its open neighbours becomes
    a pivot and takes its neighbours."""
    alone = settled(ids.select(F.col(rec).alias("rec_id")).distinct())
    one, two = F.col("id_a").alias("u"), F.col("id_b").alias("v")
    ranked = settled(pairs.filter("id_a <> id_b").select(one, two, *(F.xxhash64(F.lit(seed), F.col(f"id_{c}")).alias(f"h{c}") for c in "ab")))
    ends = ranked.select("u").unionAll(ranked.select("v")).distinct()
    if not ends.join(alone, F.col("u") == F.col("rec_id"), "left_anti").isEmpty():
        ranked = ranked.join(alone.toDF("u"), "u", "left_semi").join(alone.toDF("v"), "v", "left_semi").select(ranked.columns)
        ranked = settled(ranked)

    def beyond(rest):
        held = rest.select("u").unionAll(rest.select("v")).distinct()
        return _pivots_by_joins(rest.toDF("id_a", "id_b", "ha", "hb"), held.toDF("rec_id"), "rec_id", seed, rounds)

    found = by_components(ranked, _pivoted, beyond)
    return alone.join(found, "rec_id", "left").select("rec_id", F.coalesce("cluster_id", "rec_id").alias("cluster_id"))


def _pivots_by_joins(pairs: DataFrame, ids: DataFrame, rec: str, seed: int, rounds: int) -> DataFrame:
    both = settled(pairs.select(F.col("id_a").alias("u"), F.col("id_b").alias("v")).unionAll(pairs.select(F.col("id_b").alias("u"), F.col("id_a").alias("v"))).distinct())
    open_ids = settled(ids.select(F.col(rec).alias("u")).distinct())
    done = None
    rank = lambda c: F.struct(F.xxhash64(F.lit(seed), F.col(c)).alias("h"), F.col(c).alias("id"))
    for _ in range(rounds):
        live = both.join(open_ids, "u", "left_semi").join(open_ids.withColumnRenamed("u", "v"), "v", "left_semi")
        least = live.groupBy("u").agg(F.min(rank("v")).alias("m"))
        state = settled(open_ids.join(least, "u", "left").select("u", (F.col("m").isNull() | (rank("u") < F.col("m"))).alias("pivot")))
        taken = live.join(state.filter("pivot").select(F.col("u").alias("v")), "v").groupBy("u").agg(F.min(rank("v")).alias("m"))
        named = F.when(F.col("pivot"), F.col("u")).otherwise(F.col("m.id"))
        fresh = settled(state.join(taken, "u", "left").select("u", named.alias("cluster_id")).filter("cluster_id is not null"))
        done = fresh if done is None else settled(done.unionByName(fresh))
        open_ids = settled(open_ids.join(fresh, "u", "left_anti"))
        if open_ids.isEmpty():
            return done.withColumnRenamed("u", "rec_id")
    raise RuntimeError("the pivots did not cover all records")


def hierarchical_single(pairs: DataFrame, ids: DataFrame, stop: float, rec: str = "rec_id", distance: str = "dist") -> DataFrame:
    """Single linkage cut at ``stop``: the components of pairs at that distance or less; lone records stay alone."""
    found = components(pairs.filter(F.col(distance) <= stop))
    alone = ids.select(F.col(rec).alias("rec_id")).distinct()
    return alone.join(found, "rec_id", "left").select("rec_id", F.coalesce("cluster_id", "rec_id").alias("cluster_id"))


def hierarchical_levels(pairs: DataFrame, ids: DataFrame, stops: list[float], rec: str = "rec_id", distance: str = "dist") -> DataFrame:
    """(level, rec_id, cluster_id) for ascending cuts: clusters of a level refine those of the next; read backwards, divisive."""
    out = None
    for i, stop in enumerate(sorted(stops)):
        level = hierarchical_single(pairs, ids, stop, rec, distance).withColumn("level", F.lit(i))
        out = level if out is None else out.unionByName(level)
    return out


def hierarchical_complete(pairs: DataFrame, ids: DataFrame, stop: float, rec: str = "rec_id", distance: str = "dist", rounds: int = 200) -> DataFrame:
    """Complete linkage cut at ``stop``: (rec_id, cluster_id), clusters named by their smallest record.

    Each round merges the clusters that are each other's nearest (ties: the smaller name); the distance of two clusters is
    the largest between their records, and they are near only if all those pairs are known.
    """
    near = pairs.filter(F.col(distance) <= stop).select(F.col("id_a").alias("u"), F.col("id_b").alias("v"), F.col(distance).cast("double").alias("d"))
    near = settled(near)
    alone = settled(ids.select(F.col(rec).alias("rec_id")).distinct())

    def beyond(rest):
        held = rest.select("u").unionAll(rest.select("v")).distinct()
        return _complete_by_joins(rest.toDF("id_a", "id_b", "d"), held.toDF("rec_id"), stop, "rec_id", "d", rounds)

    found = by_components(near, _merged, beyond)
    return alone.join(found, "rec_id", "left").select("rec_id", F.coalesce("cluster_id", "rec_id").alias("cluster_id"))


def _complete_by_joins(pairs: DataFrame, ids: DataFrame, stop: float, rec: str, distance: str, rounds: int) -> DataFrame:
    near = settled(pairs.filter(F.col(distance) <= stop).select(F.col("id_a").alias("a"), F.col("id_b").alias("b"), F.col(distance).alias("d")))
    labels = settled(ids.select(F.col(rec).alias("rec_id")).distinct().withColumn("cluster_id", F.col("rec_id")))
    for _ in range(rounds):
        one, two = (labels.select(F.col("rec_id").alias(x), F.col("cluster_id").alias(f"c{x}")) for x in "ab")
        between = near.join(one, "a").join(two, "b").filter("ca <> cb").groupBy(F.least("ca", "cb").alias("u"), F.greatest("ca", "cb").alias("v"))
        between = between.agg(F.max("d").alias("d"), F.count(F.lit(1)).alias("known"))
        sizes = labels.groupBy("cluster_id").agg(F.count(F.lit(1)).alias("n"))
        full = between.join(sizes.toDF("u", "nu"), "u").join(sizes.toDF("v", "nv"), "v").filter(F.col("known") == F.col("nu") * F.col("nv"))
        full = settled(full.select("u", "v", "d"))
        if full.isEmpty():
            return labels
        both = full.unionByName(full.select(F.col("v").alias("u"), F.col("u").alias("v"), "d"))
        best = both.groupBy("u").agg(F.min(F.struct("d", "v"))["v"].alias("v"))
        merged = best.join(best.toDF("v", "back"), "v").filter((F.col("back") == F.col("u")) & (F.col("u") < F.col("v")))
        labels = labels.join(merged.select(F.col("v").alias("cluster_id"), F.col("u").alias("into")), "cluster_id", "left")
        labels = settled(labels.select("rec_id", F.coalesce("into", "cluster_id").alias("cluster_id")))
    raise RuntimeError("the clusters did not settle")


def survivors(df: DataFrame, rec: str, clusters: DataFrame, keep: str = "min", complete: list[str] | None = None) -> DataFrame:
    """``df`` with one record a cluster: the smallest id, or the one with most of ``complete`` present (ties: smallest id)."""
    if keep == "min":
        gone = clusters.filter("rec_id <> cluster_id").select(F.col("rec_id").alias("_gone"))
    else:
        filled = sum((F.when(F.col(c).isNotNull(), 1).otherwise(0) for c in (complete or df.columns)), F.lit(0))
        rows = df.select(F.col(rec).alias("rec_id"), filled.alias("filled")).join(clusters, "rec_id")
        best = rows.groupBy("cluster_id").agg(F.min(F.struct((-F.col("filled")).alias("f"), "rec_id"))["rec_id"].alias("best"))
        gone = clusters.join(best, "cluster_id").filter("rec_id <> best").select(F.col("rec_id").alias("_gone"))
    return df.join(gone, df[rec] == gone["_gone"], "left_anti")
