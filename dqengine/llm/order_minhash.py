"""Near duplicates by order MinHash, verified by banded alignment.

A text is the sequence of its five-word shingles, each labelled with its occurrence number.  A sketch takes the
``picks`` labelled shingles of smallest mixed hash and keeps them in text order; texts that agree in a sketch share a
bucket.  Agreement needs common shingles in common order, so it follows edit similarity.

Equal texts are put together by digest first; texts are named by it from there on, and ids come back in the output.
Candidates are compared in two passes, neither of which has a cap:

* Every text of a bucket is compared with the bucket's hub, its smallest name.  What a hub meets is cut into parts of
  bounded size, so one row a (hub, text) pair is sent, however large the bucket.
* Only buckets that this leaves in several classes go on.  There the texts outside the hub's class meet each other and
  that class, in cells of two chunks bounded by rows and by words; texts known to be of one class are not compared.

No link between different texts is lost by that, as classes are the connected components of all links.

Two texts are linked if the edit distance of their word sequences is at most (1 - similarity) of the longer one, or
if that share of their five-word shingles is common (Jaccard).  The distance is bounded from below by the common
labelled words and from above by aligning the gaps between common shingles; where the bounds do not decide, a banded
alignment does.

Defined cases: a null text, or one without a word, is alone in its class, as is each row of it; texts under five words
are one shingle; a class has the smallest id of its rows, null where none has one; equal ids in several rows get the same
class only if their texts are near; one row of a class is kept: of its rows with the smallest id (null after all others)
one of the smallest digest; a very long text is sketched in slices and is a chunk of its own; an empty table gives no
rows; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import in_worker, row_name, settled, stored

BASE = np.uint64(0x9E3779B97F4A7C15)
_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_powers: list[np.ndarray] = []
SLICE = 1 << 21


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit numbers that spreads every bit."""
    x = x ^ (x >> np.uint64(33))
    x = x * np.uint64(0xFF51AFD7ED558CCD)
    x = x ^ (x >> np.uint64(33))
    x = x * np.uint64(0xC4CEB9FE1A85EC53)
    return x ^ (x >> np.uint64(33))


def _power_tables(n: int) -> list[np.ndarray]:
    """Powers of the base and of its inverse modulo 2**64."""
    if not _powers or len(_powers[0]) < n:
        size = max(1 << 16, 1 << (n - 1).bit_length())
        inverse = np.uint64(pow(int(BASE), -1, 1 << 64))
        _powers[:] = [np.cumprod(np.concatenate([[np.uint64(1)], np.full(size - 1, b)]), dtype=np.uint64) for b in (BASE, inverse)]
    return _powers


def word_hashes(text: str) -> np.ndarray:
    """A 64-bit hash of each word; words are runs of characters other than space, tab and line ends."""
    data = text.encode()
    if len(data) > SLICE:
        cut = max(data.rfind(c, 0, SLICE) for c in (b" ", b"\n", b"\t"))
        if cut > 0:
            head = [word_hashes(data[:cut].decode()), word_hashes(data[cut:].decode())]
            return np.concatenate(head)
    raw = np.frombuffer(data, np.uint8)
    space = _SPACE[raw]
    edge = np.flatnonzero(np.diff(np.concatenate([[True], space, [True]]).astype(np.int8)))
    if not len(edge):
        return np.zeros(0, np.uint64)
    begin, end = edge[::2], edge[1::2]
    power, inverse = _power_tables(len(raw) + 1)
    with np.errstate(over="ignore"):
        sums = np.concatenate([[np.uint64(0)], np.cumsum((raw.astype(np.uint64) + np.uint64(1)) * power[: len(raw)], dtype=np.uint64)])
        return mix((sums[end] - sums[begin]) * inverse[begin])


def shingles(words: np.ndarray, width: int) -> np.ndarray:
    if not len(words):
        return words
    n = max(1, len(words) - width + 1)
    out = np.zeros(n, np.uint64)
    with np.errstate(over="ignore"):
        for k in range(min(width, len(words))):
            out = mix(out * BASE + words[k : k + n])
    return out


def occurrences(x: np.ndarray) -> np.ndarray:
    """How often each element stood before."""
    order = np.argsort(x, kind="stable")
    s = x[order]
    first = np.concatenate([[True], s[1:] != s[:-1]])
    begin = np.maximum.accumulate(np.where(first, np.arange(len(x)), 0))
    out = np.empty(len(x), np.int64)
    out[order] = np.arange(len(x)) - begin
    return out


def labelled(x: np.ndarray) -> np.ndarray:
    with np.errstate(over="ignore"):
        return mix(x.astype(np.uint64) * BASE + occurrences(x).astype(np.uint64))


def sketches(x: np.ndarray, seeds: np.ndarray, picks: int) -> np.ndarray:
    """One number a sketch: of the picked shingles in text order."""
    names, out = labelled(x), seeds.copy()
    block = max(1, (1 << 20) // len(x))
    with np.errstate(over="ignore"):
        for begin in range(0, len(seeds), block):
            part = slice(begin, begin + block)
            if len(x) > picks:
                drawn = mix(names[None, :] ^ seeds[part, None])
                line = np.arange(len(drawn))
                at = np.empty((len(drawn), picks), np.int64)
                for k in range(picks):
                    at[:, k] = drawn.argmin(1)
                    drawn[line, at[:, k]] = ~np.uint64(0)
                at.sort(axis=1)
            else:
                at = np.broadcast_to(np.arange(len(x)), (len(seeds[part]), len(x)))
            for k in range(at.shape[1]):
                out[part] = mix(out[part] * BASE + x[at[:, k]])
    return out


def seeds_of(n: int, seed: int) -> np.ndarray:
    with np.errstate(over="ignore"):
        return mix(np.arange(1, n + 1, dtype=np.uint64) * BASE + np.uint64(seed))


def _increasing(x: np.ndarray) -> np.ndarray:
    """Places of a longest increasing subsequence of distinct numbers."""
    if len(x) < 2 or (np.diff(x) > 0).all():
        return np.arange(len(x))
    from bisect import bisect_left

    tops, at, parent = [], [], []
    for i, v in enumerate(x.tolist()):
        k = bisect_left(tops, v)
        parent.append(at[k - 1] if k else -1)
        if k == len(tops):
            tops.append(v)
            at.append(i)
        else:
            tops[k], at[k] = v, i
    out, i = [], at[-1]
    while i >= 0:
        out.append(i)
        i = parent[i]
    return np.array(out[::-1])


class Text:
    """A text's words (32-bit hashes), with its labelled shingles and words."""

    __slots__ = ("words", "shingles", "labels")

    def __init__(self, words: bytes, width: int):
        self.words = np.frombuffer(words, "<u4")
        self.shingles = labelled(shingles(self.words.astype(np.uint64), width))
        self.labels = labelled(self.words)


def anchored_bound(n: int, m: int, i: np.ndarray, j: np.ndarray, width: int) -> int:
    """An upper bound of the edit distance of n and m words: of the common shingles at i and j those in common order
    are kept, what lies between is replaced."""
    order = np.argsort(i)
    i, j = i[order], j[order]
    keep = _increasing(j)
    i, j = i[keep], j[keep]
    if not len(i):
        return max(n, m)
    di, dj = np.diff(np.append(i, n)), np.diff(np.append(j, m))
    held = np.minimum(np.minimum(di, dj), width)
    return int(max(i[0], j[0]) + np.maximum(di - held, dj - held).sum())


def banded_distances(a: np.ndarray, others: list[np.ndarray], most: int) -> np.ndarray:
    """Edit distances of one sequence to several, ``most + 1`` for any above ``most``: the bands are rows of one array."""
    n, k, width = len(a), len(others), 2 * most + 1
    sizes = np.array([len(b) for b in others])
    far = np.int32(most + 1)
    padded = np.full((k, max(n + 2 * most, int(sizes.max()) + most) + 1), -1, np.int64)
    for line, b in zip(padded, others):
        line[most : most + len(b)] = b
    offset = np.arange(-most, most + 1)
    steps = np.arange(width, dtype=np.int32)
    row = np.where((offset >= 0) & (offset <= sizes[:, None]), np.minimum(offset, far), far).astype(np.int32)
    edge = np.full((k, 1), far, np.int32)
    for i in range(1, n + 1):
        column = i + offset
        outside = (column < 0) | (column > sizes[:, None])
        straight = row + (padded[:, i - 1 : i - 1 + width] != a[i - 1])
        straight[:, column < 1] = far
        row = np.minimum(straight, np.concatenate([row[:, 1:], edge], axis=1) + 1)
        if i <= most:
            row[:, most - i] = i
        row[outside] = far
        row = np.minimum(np.minimum.accumulate(row - steps, axis=1) + steps, far)
        row[outside] = far
        if row.min() > most:
            return np.full(k, far)
    at = sizes - n + most
    inside = (at >= 0) & (at < width)
    return np.where(inside, row[np.arange(k), np.clip(at, 0, width - 1)], far)


def decided(a: Text, b: Text, similarity: float, width: int) -> bool | None:
    """Whether two texts are linked, as far as bounds tell."""
    n, m = len(a.words), len(b.words)
    most = int((1 - similarity) * max(n, m) + 1e-9)
    if abs(n - m) > most:
        return False
    _, i, j = np.intersect1d(a.shingles, b.shingles, assume_unique=True, return_indices=True)
    if len(i) >= similarity * (len(a.shingles) + len(b.shingles) - len(i)) - 1e-9:
        return True
    if max(n, m) - len(np.intersect1d(a.labels, b.labels, assume_unique=True)) > most:
        return False
    if anchored_bound(n, m, i, j, width) <= most:
        return True
    return None


#: Numbers in the bands of texts that are aligned together.
BAND_SPACE = 1 << 18


def linked_to(a: Text, others: list[Text], similarity: float, width: int) -> list[bool]:
    """Whether each of the others is linked to ``a``: by bounds, else by banded alignment, many at a time."""
    out = [decided(a, b, similarity, width) for b in others]
    open_at = sorted((i for i, d in enumerate(out) if d is None), key=lambda i: len(others[i].words))
    while open_at:
        part, most = [], 0
        while open_at and (not part or len(part) * (2 * most + 1) < BAND_SPACE):
            part.append(open_at.pop())
            most = max(most, int((1 - similarity) * max(len(a.words), len(others[part[-1]].words)) + 1e-9))
        found = banded_distances(a.words, [others[i].words for i in part], most)
        for i, d in zip(part, found.tolist()):
            out[i] = d <= int((1 - similarity) * max(len(a.words), len(others[i].words)) + 1e-9)
    return out


def similar(a: Text, b: Text, similarity: float, width: int) -> bool:
    """Whether two texts are linked."""
    return linked_to(a, [b], similarity, width)[0]


SKETCHED = "rid long, doc_id long, digest binary, size int, sketch array<long>, words binary"


def sketch_texts(df: DataFrame, key: str, text: str, sketches_n: int, picks: int, width: int, seed: int) -> DataFrame:
    """A number of its own, id, digest, number of words, sketch and words of each row with a word."""

    def run(frames):
        import hashlib

        import pyarrow as pa
        from pyspark import TaskContext

        seeds = seeds_of(sketches_n, seed)
        number = TaskContext.get().partitionId() << 40
        for frame in frames:
            rows, sketch, held = [], [], 0
            for k, t in zip(frame.column(0).to_pylist(), frame.column(1)):
                t = t.as_py()
                words = word_hashes(t) if t else ()
                if not len(words):
                    continue
                packed = (words >> np.uint64(32)).astype("<u4").tobytes()
                rows.append((number, k, hashlib.md5(t.encode()).digest(), len(words), packed))
                sketch.append(sketches(shingles(words, width), seeds, picks).astype(np.int64))
                number, held = number + 1, held + len(packed)
                if held > 8_000_000:
                    yield _sketch_batch(rows, sketch)
                    rows, sketch, held = [], [], 0
            if rows:
                yield _sketch_batch(rows, sketch)

    return df.select(df[key].cast("long").alias("doc_id"), df[text]).mapInArrow(in_worker("order_minhash", run), SKETCHED)


def _sketch_batch(rows, sketch):
    import pyarrow as pa

    number, keys, digests, sizes, words = zip(*rows)
    lists = pa.ListArray.from_arrays(pa.array(np.arange(len(sketch) + 1, dtype=np.int32) * len(sketch[0])), pa.array(np.concatenate(sketch)))
    return pa.RecordBatch.from_arrays(
        [pa.array(number, pa.int64()), pa.array(keys, pa.int64()), pa.array(digests, pa.binary()), pa.array(sizes, pa.int32()), lists, pa.array(words, pa.binary())],
        ["rid", "doc_id", "digest", "size", "sketch", "words"],
    )


def _links_batch(found):
    import pyarrow as pa

    a, b = zip(*found)
    return pa.RecordBatch.from_arrays([pa.array(a, pa.binary()), pa.array(b, pa.binary())], ["a", "b"])


def hub_links(rows: DataFrame, similarity: float, width: int) -> DataFrame:
    """(a, b) links of hubs a; rows (hub, part, member, digest, words) stand together by part, the hub's own first."""

    def run(frames):
        hub, text, found = None, None, []
        waiting: list[tuple[bytes, Text]] = []

        def settle():
            if waiting:
                names, texts = zip(*waiting)
                found.extend((hub, x) for x, near in zip(names, linked_to(text, list(texts), similarity, width)) if near)
                waiting.clear()

        for frame in frames:
            names, member, digests, words = (frame.column(i) for i in (0, 2, 3, 4))
            for i, inside in enumerate(member.to_pylist()):
                if not inside:
                    settle()
                    hub, text = names[i].as_py(), Text(words[i].as_py(), width)
                    continue
                waiting.append((digests[i].as_py(), Text(words[i].as_py(), width)))
                if len(waiting) >= 256 or len(text.words) > 20_000:
                    settle()
            if len(found) > 50_000:
                yield _links_batch(found)
                found.clear()
        settle()
        if found:
            yield _links_batch(found)

    return rows.mapInArrow(in_worker("order_minhash", run), "a binary, b binary")


class Cell:
    """Texts of one cell: class labels, sides (1 in the first chunk, 2 in the second, 3 where a chunk meets itself)."""

    def __init__(self, labels, sides, sketch, words, number: int, similarity: float, width: int):
        self.labels, self.number, self.similarity, self.width = np.array(labels, object), number, similarity, width
        self.sides, self.sketch = np.array(sides), np.array(sketch)
        self.words = words
        self.size = np.array([len(w) // 4 for w in words])
        self.most = ((1 - similarity) * self.size + 1e-9).astype(np.int64)
        names = np.concatenate([labelled(np.frombuffer(w, "<u4")) for w in words])
        _, group = np.unique(names, return_inverse=True)
        group = group.astype(np.int32)
        self.groups = np.split(group, np.cumsum(self.size)[:-1])
        owner = np.repeat(np.arange(len(words), dtype=np.int32), self.size)
        self.owner = owner[np.argsort(group, kind="stable")]
        self.ends = np.concatenate([[0], np.cumsum(np.bincount(group))])

    def common(self, i: int) -> np.ndarray:
        """How many labelled words text i shares with each text."""
        out = np.zeros(len(self.size), np.int64)
        step = max(1, (1 << 22) // len(self.size))
        for at in range(0, len(self.groups[i]), step):
            g = self.groups[i][at : at + step]
            begin, n = self.ends[g], self.ends[g + 1] - self.ends[g]
            place = np.repeat(begin - np.concatenate([[0], np.cumsum(n)[:-1]]), n) + np.arange(n.sum())
            out += np.bincount(self.owner[place], minlength=len(out))
        return out

    def links(self) -> list[tuple[bytes, bytes]]:
        """(smallest label of a connected part, other label), breadth first: what is connected is not compared."""
        out, rest = [], np.arange(len(self.size))
        while len(rest):
            part, ready = {self.labels[rest[0]]}, []
            ready, rest = self._take(rest, part)
            while ready and len(rest):
                near = {self.labels[j] for j in self._near(ready.pop(), rest)}
                if near:
                    part |= near
                    more, rest = self._take(rest, near)
                    ready += more
            least = min(part)
            out += [(least, x) for x in sorted(part) if x != least]
        return out

    def _take(self, rest: np.ndarray, wanted: set) -> tuple[list[int], np.ndarray]:
        inside = np.array([x in wanted for x in self.labels[rest]], bool)
        return rest[inside].tolist(), rest[~inside]

    def _near(self, i: int, rest: np.ndarray) -> list[int]:
        meet = (self.sides[rest] | self.sides[i]) == 3
        # a pair belongs to the first sketch in which it agrees
        if self.number:
            meet &= ~(self.sketch[rest, : self.number] == self.sketch[i, : self.number]).any(1)
        longer = np.maximum(self.size[rest], self.size[i])
        most = np.maximum(self.most[rest], self.most[i])
        meet &= longer - np.minimum(self.size[rest], self.size[i]) <= most
        if not meet.any():
            return []
        # a share of common shingles leaves out words at the ends only
        meet &= longer - self.common(i)[rest] <= most + self.width
        others = rest[meet].tolist()
        if not others:
            return []
        own, texts = Text(self.words[i], self.width), [Text(self.words[j], self.width) for j in others]
        return [j for j, near in zip(others, linked_to(own, texts, self.similarity, self.width)) if near]


def cell_links(rows: DataFrame, similarity: float, width: int) -> DataFrame:
    """(a, b) links between labels; rows (number, bucket, lo, hi, side, label, sketch, words) stand together by cell."""

    def run(frames):
        def cells():
            key, held = None, []
            for frame in frames:
                keys = zip(*(frame.column(i).to_pylist() for i in range(4)))
                side, label, sketch, words = (frame.column(i) for i in range(4, 8))
                for i, k in enumerate(keys):
                    if k != key:
                        if len(held) > 1:
                            yield key, held
                        key, held = k, []
                    held.append((label[i].as_py(), side[i].as_py(), sketch[i].as_py(), words[i].as_py()))
            if len(held) > 1:
                yield key, held

        found: list[tuple[bytes, bytes]] = []
        for key, held in cells():
            found += Cell(*zip(*held), key[0], similarity, width).links()
            if len(found) > 50_000:
                yield _links_batch(found)
                found = []
        if found:
            yield _links_batch(found)

    return rows.mapInArrow(in_worker("order_minhash", run), "a binary, b binary")


#: Most links whose classes are found in one worker, which holds two digests a link; beyond it they take rounds of joins.
ONE_WORKER_LINKS = 500_000


def least_names(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(nodes, labels): each node once and the smallest that it reaches; names are compared byte by byte."""
    nodes, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y, up = at[: len(a)], at[len(a) :], np.arange(len(nodes))
    while True:
        x, y = up[x], up[y]
        apart = x != y
        if not apart.any():
            return nodes, nodes[up]
        x, y = x[apart], y[apart]
        # the larger root hangs under the smallest that it meets, then all point to roots again
        np.minimum.at(up, np.maximum(x, y), np.minimum(x, y))
        while not np.array_equal(up, up[up]):
            up = up[up]


def _classes_in_one(links: DataFrame) -> DataFrame:
    """(node, label) of links between digests, all in one task."""

    def run(frames):
        import pyarrow as pa

        held = ([], [])
        for frame in frames:
            for k in (0, 1):
                held[k].append(np.frombuffer(b"".join(frame.column(k).to_pylist()), "S16"))
        if not held[0]:
            return
        nodes, labels = least_names(*(np.concatenate(x) for x in held))
        for begin in range(0, len(nodes), 100_000):
            part = slice(begin, begin + 100_000)
            yield pa.RecordBatch.from_arrays([_digests(nodes[part]), _digests(labels[part])], ["node", "label"])

    return links.select("a", "b").coalesce(1).mapInArrow(in_worker("order_minhash", run), "node binary, label binary")


def _digests(names: np.ndarray):
    """Names of 16 bytes as an Arrow array; their ends may be zeros, which numpy would drop."""
    import pyarrow as pa

    return pa.Array.from_buffers(pa.binary(16), len(names), [None, pa.py_buffer(names.tobytes())]).cast(pa.binary())


def components(links: DataFrame, rounds: int = 60) -> DataFrame:
    """(node, label): the smallest node each node reaches.

    Few links are put together in one task: rounds of joins over so few rows cost the driver more in stages and tasks than
    the executors in work.  Beyond that, labels of neighbours, then labels of labels, until still.  Both joins of a round
    read plain shuffles of settled rows, which Spark splits where a hub or a label is hot.
    """
    if links.count() <= ONE_WORKER_LINKS:
        return settled(_classes_in_one(links))
    both = settled(links.select("a", "b").unionAll(links.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct())
    labels = settled(both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("label")).withColumnRenamed("a", "node"))
    none = F.lit(None).cast("binary")
    for _ in range(rounds):
        seen = both.join(labels.withColumnRenamed("node", "b"), "b").select(F.col("a").alias("node"), "label", none.alias("was"))
        own = labels.select("node", "label", F.col("label").alias("was"))
        lower = settled(seen.unionAll(own).groupBy("node").agg(F.min("label").alias("label"), F.min("was").alias("was")))
        top = lower.select(F.col("node").alias("label"), F.col("label").alias("top"))
        fresh = settled(lower.join(top, "label", "left").select("node", F.coalesce("top", "label").alias("label"), "was"))
        labels = fresh.select("node", "label")
        if fresh.filter(F.col("label") != F.col("was")).isEmpty():
            return labels
    raise RuntimeError("the components did not settle")


#: Most names of texts that are sent to every executor; beyond it they are joined by shuffle.
BROADCAST_IDS = 200_000


def small(keys: DataFrame) -> DataFrame:
    """``keys`` marked for broadcast if few enough."""
    return F.broadcast(keys) if keys.limit(BROADCAST_IDS + 1).count() <= BROADCAST_IDS else keys


def has_word(text: str):
    return F.coalesce(F.col(text).rlike(r"[^\x20\x09-\x0D]"), F.lit(False))


def _parts(rows, words, chunk_rows: int, chunk_words: int):
    """How many chunks hold so many rows and words."""
    return F.greatest(F.lit(1), F.ceil(rows / chunk_rows), F.ceil(words / chunk_words)).cast("int")


#: Rows that one part of a hub's texts holds.
HUB_ROWS = 240


def _by_hub(members: DataFrame, bodies: DataFrame, similarity: float, width: int, chunk_words: int) -> DataFrame:
    """Links between hubs and the texts that share a bucket with them."""
    pairs = settled(members.filter("digest <> hub").groupBy("hub", "digest").agg(F.min("size").alias("size")))
    held = settled(pairs.groupBy("hub").agg(_parts(F.count(F.lit(1)), F.sum("size"), HUB_ROWS, chunk_words).alias("parts")))
    part = F.pmod(F.xxhash64("digest"), F.col("parts")).cast("int")
    met = pairs.join(held, "hub").select("hub", part.alias("part"), F.lit(True).alias("member"), "digest")
    own = held.select("hub", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part"), F.lit(False).alias("member"), F.col("hub").alias("digest"))
    rows = met.unionAll(own).join(bodies.select("digest", "words"), "digest").select("hub", "part", "member", "digest", "words")
    return hub_links(rows.repartition("hub", "part").sortWithinPartitions("hub", "part", "member"), similarity, width)


def _by_cell(members: DataFrame, labels: DataFrame, bodies: DataFrame, similarity: float, width: int, chunk: int, chunk_words: int) -> DataFrame | None:
    """Links between classes in the buckets that still hold several."""
    named = labels.select(F.col("node").alias("digest"), "label")
    rows = settled(members.select("number", "bucket", "digest", "size").join(named, "digest", "left").withColumn("label", F.coalesce("label", "digest")))
    spans = rows.groupBy("number", "bucket").agg(F.min("label").alias("lo"), F.max("label").alias("hi"), F.min_by("label", "digest").alias("main"))
    spans = settled(spans.filter("lo <> hi").select("number", "bucket", "main"))
    if spans.isEmpty():
        return None
    rows = settled(rows.join(spans, ["number", "bucket"]).withColumn("inside", F.col("label") == F.col("main")).drop("main"))

    def parts(inside: bool):
        own = F.col("inside") == inside
        return _parts(F.count_if(own), F.sum(F.when(own, F.col("size")).otherwise(0)), chunk, chunk_words)

    counts = settled(rows.groupBy("number", "bucket").agg(parts(True).alias("inner"), parts(False).alias("outer")))
    rows = rows.join(counts, ["number", "bucket"])
    name = F.xxhash64("digest")
    own = F.when(F.col("inside"), F.col("outer") + F.pmod(name, F.col("inner"))).otherwise(F.pmod(name, F.col("outer"))).cast("int")
    rows = rows.withColumn("own", own)
    # a chunk outside the hub's class meets itself and every other chunk, one inside it those outside
    last = F.col("outer") + F.when(F.col("inside"), F.lit(0)).otherwise(F.col("inner")) - 1
    meeting = F.transform(
        F.sequence(F.lit(0), last),
        lambda o: F.struct(
            F.least(o, F.col("own")).alias("lo"),
            F.greatest(o, F.col("own")).alias("hi"),
            F.when(o == F.col("own"), 3).when(F.col("own") < o, 1).otherwise(2).alias("side"),
        ),
    )
    cells = rows.select("number", "bucket", "digest", "label", F.inline(meeting)).join(bodies, "digest")
    cells = cells.select("number", "bucket", "lo", "hi", "side", "label", "sketch", "words")
    spread = cells.repartition("number", "bucket", "lo", "hi").sortWithinPartitions("number", "bucket", "lo", "hi")
    return cell_links(spread, similarity, width)


def text_classes(
    df: DataFrame,
    key: str = "doc_id",
    text: str = "text",
    similarity: float = 0.8,
    width: int = 5,
    sketches_n: int = 16,
    picks: int = 2,
    chunk: int = 160,
    chunk_words: int = 400_000,
    seed: int = 7,
) -> DataFrame:
    """(doc_id, digest, copies, class_id, class_size, first): one row for equal ids of equal texts that have a word."""
    sketched = stored(sketch_texts(df, key, text, sketches_n, picks, width, seed), "sketches")
    texts = sketched.groupBy("digest").agg(F.min("rid").alias("rid"), F.min("size").alias("size"), F.first("sketch").alias("sketch"))
    texts = settled(texts)
    buckets = texts.select("digest", "rid", "size", F.posexplode("sketch").alias("number", "bucket"))
    hubs = buckets.groupBy("number", "bucket").agg(F.count(F.lit(1)).alias("held"), F.min("digest").alias("hub"))
    hubs = settled(hubs.filter("held > 1").drop("held"))
    members = settled(buckets.join(hubs, ["number", "bucket"]))
    wanted = settled(members.select("rid").distinct())
    bodies = stored(sketched.join(small(wanted), "rid", "left_semi").select("digest", "sketch", "words"), "bodies")
    labels = components(settled(_by_hub(members, bodies, similarity, width, chunk_words)))
    classes = texts.select("digest").join(labels, F.col("digest") == F.col("node"), "left").select("digest", F.coalesce("label", "digest").alias("label"))
    more = _by_cell(members, labels, bodies, similarity, width, chunk, chunk_words)
    if more is not None:
        more = settled(more)
        if not more.isEmpty():
            joined = components(more).withColumnRenamed("label", "joined")
            classes = settled(classes).join(joined, F.col("label") == F.col("node"), "left").select("digest", F.coalesce("joined", "label").alias("label"))
    groups = sketched.groupBy("digest", "doc_id").agg(F.count(F.lit(1)).alias("copies"))
    # settled first: a join of two plain shuffles can be split where one text or class is large
    found = settled(settled(groups).join(settled(classes), "digest"))
    order = F.struct(F.col("doc_id").isNull().alias("none"), F.col("doc_id").alias("id"), F.col("digest").alias("text"))
    heads = settled(found.groupBy("label").agg(F.sum("copies").alias("class_size"), F.min(order).alias("head")))
    first = (F.col("digest") == F.col("head.text")) & F.col("doc_id").eqNullSafe(F.col("head.id"))
    return found.join(heads, "label").select("doc_id", "digest", "copies", F.col("head.id").alias("class_id"), "class_size", first.alias("first"))


def near_duplicates(df: DataFrame, key: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """(doc_id, class_id, class_size, kept): one row a row of ``df``; a class keeps one row of its smallest id."""
    classes = text_classes(df, key, text, **options)
    each = F.explode(F.sequence(F.lit(1).cast("long"), F.col("copies"))).alias("copy")
    rows = classes.select("doc_id", "class_id", "class_size", "first", each)
    rows = rows.select("doc_id", "class_id", "class_size", (F.col("first") & (F.col("copy") == 1)).alias("kept"))
    alone = df.filter(~has_word(text)).select(F.col(key).cast("long").alias("doc_id"))
    return rows.unionAll(alone.select("doc_id", F.col("doc_id").alias("class_id"), F.lit(1).cast("long").alias("class_size"), F.lit(True).alias("kept")))


def keep_one(df: DataFrame, key: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """``df`` with one row of each class; of rows equal in id and text one of the smallest row digest stays."""
    classes = settled(text_classes(df, key, text, **options).select("doc_id", F.col("digest").alias("_text"), "copies", "first"))
    named = df.withColumn("_digest", F.unhex(F.md5(F.col(text).cast("binary"))))

    def same(keys):
        return (named["_digest"] == keys["_text"]) & named[key].cast("long").eqNullSafe(keys["doc_id"])

    repeated = classes.filter("first and copies > 1")
    gone = small(classes.filter("not first or copies > 1"))
    left = named.join(gone, same(gone), "left_anti").select(df.columns)
    if repeated.isEmpty():
        return left
    again = named.withColumn("_name", row_name(df)).join(repeated, same(repeated), "left_semi").groupBy(named[key].alias("_key"), "_digest")
    one = again.agg(F.min_by(F.struct(*df.columns), "_name").alias("_row"))
    return left.unionAll(one.select("_row.*"))
