"""Exact top-k inner-product search with one KD-tree a shard.

Vectors are put on an integer grid.  Each shard's tree is split at the median of its widest dimension, with tight
bounding boxes on every node, and stored in the shared folder.  A block of queries visits all shards: in each tree,
nodes are taken best bound first, where a box's bound is the largest inner product any point in it can have; a
query leaves the tree when the bound falls below its kth score, which goes with it from tree to tree of a task.
A node is only passed over for a bound below the kth score, so equal scores are settled by the smaller id.

Blocks have a fixed number of queries, so what is sent to all executors is bounded; a query set of any size is worked
off block by block, each block's answers stored before the next.  Sums are exact: in doubles while they stay below
2^53, else in integers of any size.

Defined cases: a vector that is null, empty, or holds a null or a number that is not finite takes no part; a query's
own id is no candidate, however often it stands; each query row gets its own k answers, so a query that stands twice is
answered twice; a candidate id that stands twice takes two places; ties go to the smaller id; scores beyond 64 bits
are given as the nearest 64-bit integer and count as equal; components that overflow on the grid are the greatest
double; an empty table gives no rows; other columns are ignored.  Vectors of different length form searches of their own.
"""

from __future__ import annotations

import heapq

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .shared import in_worker, settled, stored

RESULT = "ask long, query_id long, vec_id long, score long"
MOST = (1 << 63) - 1


class BoxTree:
    """Nodes in arrays; leaves are ranges of the reordered points."""

    def __init__(self, ids: np.ndarray, points: np.ndarray, leaf: int = 128):
        order = np.argsort(ids, kind="stable")
        self.ids, points = ids[order], points[order]
        n = len(points)
        place = np.arange(n)
        lo, hi, span, kids = [], [], [], []

        def node(a: int, b: int) -> int:
            k = len(span)
            rows = points[place[a:b]]
            lo.append(rows.min(0))
            hi.append(rows.max(0))
            span.append((a, b))
            kids.append((-1, -1))
            return k

        todo = [node(0, n)] if n else []
        while todo:
            k = todo.pop()
            a, b = span[k]
            wide = int(np.argmax(hi[k] - lo[k]))
            if b - a <= leaf or hi[k][wide] == lo[k][wide]:
                place[a:b].sort()
                continue
            mid = (a + b) // 2
            place[a:b] = place[a:b][np.argpartition(points[place[a:b], wide], mid - a)]
            kids[k] = (node(a, mid), node(mid, b))
            todo += kids[k]
        self.ids, self.points = self.ids[place], points[place]
        self.lo, self.hi = np.array(lo), np.array(hi)
        self.span, self.kids = span, kids

    def bound(self, q: np.ndarray, nodes) -> np.ndarray:
        nodes = list(nodes)
        return _within(np.maximum(self.lo[nodes] * q, self.hi[nodes] * q).sum(-1))

    def search(self, q: np.ndarray, own: int, k: int, best: list) -> list:
        """``best``: at most k (score, -id) found elsewhere, a heap; returned with what this tree adds."""
        if not self.span:
            return best
        heap = [(-self.bound(q, [0])[0], 0)]
        while heap:
            bound, node = heapq.heappop(heap)
            if len(best) == k and -bound < best[0][0]:
                break
            a, b = self.span[node]
            left, right = self.kids[node]
            if left < 0:
                scores = _within(self.points[a:b] @ q)
                if len(best) == k:
                    near = np.flatnonzero(scores >= best[0][0])
                else:
                    near = np.arange(b - a)
                for s, v in self._top(scores, self.ids[a:b], near, own, k):
                    if len(best) < k:
                        heapq.heappush(best, (s, -v))
                    elif (s, -v) > best[0]:
                        heapq.heapreplace(best, (s, -v))
                continue
            for kid, top in zip((left, right), self.bound(q, (left, right))):
                if len(best) < k or top >= best[0][0]:
                    heapq.heappush(heap, (-top, kid))
        return best

    @staticmethod
    def _top(scores, ids, near, own, k):
        near = near[ids[near] != own]
        order = np.lexsort((ids[near], -scores[near]))[:k]
        return [(scores[near[i]], int(ids[near[i]])) for i in order]


def _within(scores: np.ndarray) -> np.ndarray:
    """Integers of any size brought into 64 bits."""
    return np.clip(scores, -MOST - 1, MOST) if scores.dtype == object else scores


def _exact(points: np.ndarray) -> np.ndarray:
    """Whole numbers of any size, whose sums of products are exact."""
    return np.array([[int(x) for x in row] for row in points], dtype=object)


def grid(vectors: DataFrame, key: str, vector: str, scale: int) -> DataFrame:
    """(vec_id, point): components floor(scale * x) of the vectors that take part."""
    v = F.col(vector).cast("array<double>")
    finite = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    most = 1.7976931348623157e308

    def cell(x):
        # beyond 2^53 doubles are whole already; a floor would be held to 64 bits
        y = F.greatest(F.least(x * scale, F.lit(most)), F.lit(-most))
        return F.when(F.abs(y) < 2.0**53, F.floor(y).cast("double")).otherwise(y)

    return vectors.filter(F.col(key).isNotNull() & (F.size(vector) > 0) & finite).select(F.col(key).cast("long").alias("vec_id"), F.transform(v, cell).alias("point"))


def top_k(
    vectors: DataFrame,
    queries: DataFrame,
    k: int = 10,
    key: str = "vec_id",
    vector: str = "embedding",
    scale: int = 1024,
    shard_rows: int = 50_000,
    block_rows: int = 20_000,
) -> DataFrame:
    """(query_id, rank, vec_id, score) of the k highest integer inner products for each query."""
    points = grid(vectors, key, vector, scale)
    asked = settled(grid(queries, key, vector, scale).select("*", F.size("point").alias("dim"), F.monotonically_increasing_id().alias("ask")))
    n = points.count()
    shards = max(1, -(-n // shard_rows), min(vectors.sparkSession.sparkContext.defaultParallelism, n // 2000))

    def build(frames):
        import pickle

        import pyarrow as pa

        held: dict[int, list] = {}
        for frame in frames:
            ids, rows = frame.column(0).to_numpy(), frame.column(1)
            sizes = np.diff(rows.offsets.to_numpy())
            flat = rows.flatten().to_numpy()
            starts = np.concatenate([[0], np.cumsum(sizes)])
            for dim in np.unique(sizes):
                pick = np.flatnonzero(sizes == dim)
                held.setdefault(int(dim), []).append((ids[pick], flat[starts[pick][:, None] + np.arange(dim)]))
        for dim, parts in held.items():
            own, rows = (np.concatenate(x) for x in zip(*parts))
            for a in range(0, len(own), 2 * shard_rows):
                tree = BoxTree(own[a : a + 2 * shard_rows], rows[a : a + 2 * shard_rows])
                yield pa.RecordBatch.from_pydict({"dim": pa.array([dim], pa.int32()), "tree": pa.array([pickle.dumps(tree)], pa.binary())})

    trees = stored(points.repartition(shards).mapInArrow(in_worker("kd_search", build), "dim int, tree binary"), "kd-trees")
    total = asked.count()
    blocks = max(1, -(-total // block_rows))
    asked = asked.withColumn("block", F.pmod(F.xxhash64("ask"), F.lit(blocks)))
    found = None
    for b in range(blocks):
        block = asked.filter(F.col("block") == b).select("vec_id", "point", "dim", "ask").toArrow()
        part = _visit(trees, block, k)
        if blocks > 1:
            part = stored(part, "kd-answers")
        found = part if found is None else found.unionAll(part)
    first = Window.partitionBy("ask").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(first)).filter(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def _visit(trees: DataFrame, block, k: int) -> DataFrame:
    """Each shard's k best for each query of the block; one row per (query, kept candidate)."""
    shared = trees.sparkSession.sparkContext.broadcast(
        tuple(block.column(c).to_pylist() for c in ("vec_id", "point", "dim", "ask"))
    )

    def search(frames):
        import pickle

        import pyarrow as pa

        ids, points, dims, asks = shared.value
        best: dict[int, list] = {}
        for frame in frames:
            for dim, raw in zip(frame.column(0).to_pylist(), frame.column(1).to_pylist()):
                tree = pickle.loads(raw)
                if not len(tree.points):
                    continue
                reach = max(1.0, float(np.abs(tree.points).max()))
                for i, own in enumerate(ids):
                    if dims[i] != dim:
                        continue
                    q = np.array(points[i])
                    if reach * max(1.0, float(np.abs(q).max())) * dim >= 2**53:
                        if tree.points.dtype != object:
                            tree.points, tree.lo, tree.hi = (_exact(x) for x in (tree.points, tree.lo, tree.hi))
                        q = np.array([int(x) for x in q], dtype=object)
                    best[i] = tree.search(q, own, k, best.get(i, []))
        rows = [(asks[i], ids[i], -v, int(s)) for i, heap in best.items() for s, v in heap]
        if rows:
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in zip(*rows)], ["ask", "query_id", "vec_id", "score"])

    return trees.repartition(trees.sparkSession.sparkContext.defaultParallelism).mapInArrow(in_worker("kd_search", search), RESULT)
