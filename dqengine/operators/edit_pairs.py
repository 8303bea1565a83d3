"""Pairs of texts within an edit similarity, a cell of a block at a time, by bit-parallel distances in Arrow batches.

A column of the distance table is held as two words of bits, its rises and falls; one step of a text's character takes a
few operations on whole arrays of pairs.  Texts of one length go together, and what all texts of a cell begin with is left
out, which changes no distance.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.similarity import _percent, lev_match, lev_sim
from ..session import importable
from .pairs import cells, meeting

#: Blocks of so many rows or fewer are joined row by row; a call of Python costs more than their pairs.
FEW = 32
#: Code points that the bits of a word have room for.
WORD = 64
#: Rows of a chunk; two chunks meet in a cell.
CHUNK = 1000
#: Patterns and texts that are taken at once: arrays that stay in a processor's cache.
PATTERNS, TEXTS = 64, 512
#: Columns for bigrams, pairs of a cell from which they are worth counting, and patterns and texts whose bounds are taken at once.
GRAMS, WORTH, BOUNDED = 192, 20_000, (512, 2048)
#: Pairs that are given back at once.
BATCH = 100_000


def _codes(texts: list[str]) -> tuple[list[np.ndarray], int]:
    """Each text as numbers from 0 without gaps, without the common beginning; and how many numbers there are."""
    low, high = min(texts), max(texts)
    same = next((i for i, (x, y) in enumerate(zip(low, high)) if x != y), min(len(low), len(high)))
    points = np.frombuffer("".join(t[same:] for t in texts).encode("utf-32-le", "surrogatepass"), np.uint32)
    known, numbers = np.unique(points, return_inverse=True)
    ends = np.cumsum([len(t) - same for t in texts])
    return np.split(numbers, ends[:-1]), len(known)


def _bits(patterns: np.ndarray, n_codes: int) -> np.ndarray:
    """Where each code (row) stands in each pattern (column), as bits."""
    p, m = patterns.shape
    word = np.uint32 if m <= 32 else np.uint64
    at = np.zeros((max(n_codes, 1), p), word)
    for i in range(m):
        at[patterns[:, i], np.arange(p)] |= word(1 << i)
    return at


def _by_steps(take: Callable, shape: tuple, word: type, m: int, length: int) -> np.ndarray:
    """Edit distances of pairs; ``take(j, out)`` gives the bits that the j-th code of the pairs' texts has in their patterns."""
    mask = word((1 << m) - 1)
    rises, falls = np.full(shape, mask, word), np.zeros(shape, word)
    here, diagonal, up, down = (np.empty(shape, word) for _ in range(4))
    one = word(1)
    for j in range(length):
        take(j, here)
        np.bitwise_and(here, rises, out=diagonal)
        np.add(diagonal, rises, out=diagonal)
        np.bitwise_xor(diagonal, rises, out=diagonal)
        np.bitwise_or(diagonal, here, out=diagonal)
        np.bitwise_or(diagonal, falls, out=diagonal)
        np.bitwise_or(diagonal, rises, out=up)
        np.invert(up, out=up)
        np.bitwise_or(up, falls, out=up)
        np.bitwise_and(diagonal, rises, out=down)
        np.left_shift(up, one, out=up)
        np.bitwise_or(up, one, out=up)
        np.left_shift(down, one, out=down)
        np.bitwise_or(diagonal, up, out=rises)
        np.invert(rises, out=rises)
        np.bitwise_or(rises, down, out=rises)
        np.bitwise_and(up, diagonal, out=falls)
    return length + np.bitwise_count(rises & mask).astype(np.int16) - np.bitwise_count(falls & mask)


def _distances(patterns: np.ndarray, texts: np.ndarray, n_codes: int) -> np.ndarray:
    """Edit distances of each text (row) to each pattern (column); all texts are of one length, all patterns of one."""
    p, m = patterns.shape
    n, length = texts.shape
    if m > WORD:
        return _long_distances(patterns, texts)
    at = _bits(patterns, n_codes)
    return _by_steps(lambda j, out: np.take(at, texts[:, j], axis=0, out=out, mode="clip"), (n, p), at.dtype.type, m, length)


def _listed_distances(patterns: np.ndarray, x: np.ndarray, texts: np.ndarray, y: np.ndarray, n_codes: int) -> np.ndarray:
    """The same of listed pairs alone: patterns x with texts y."""
    p, m = patterns.shape
    at = _bits(patterns, n_codes)
    flat, first = at.ravel(), texts.T * p
    return _by_steps(lambda j, out: np.take(flat, first[j].take(y) + x, out=out, mode="clip"), x.shape, at.dtype.type, m, texts.shape[1])


def _long_distances(patterns: np.ndarray, texts: np.ndarray) -> np.ndarray:
    """The same beyond a word: the table row by row."""
    n, p = len(texts), len(patterns)
    row = np.repeat(np.arange(texts.shape[1] + 1, dtype=np.int32), n * p).reshape(-1, n, p)
    for i in range(patterns.shape[1]):
        last, row[0] = row[0].copy(), i + 1
        for j in range(texts.shape[1]):
            changed = last + (texts[:, j, None] != patterns[None, :, i])
            last = row[j + 1].copy()
            row[j + 1] = np.minimum(changed, np.minimum(last, row[j]) + 1)
    return row[-1]


def _classes(rows: np.ndarray, codes: list[np.ndarray]) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    """Rows by length of what is compared: (rows, their codes as a table)."""
    lengths = np.array([len(codes[r]) for r in rows], np.int64)
    out = {}
    for size in np.unique(lengths):
        held = rows[lengths == size]
        out[int(size)] = held, np.array([codes[r] for r in held], np.intp).reshape(len(held), size)
    return out


def _bigrams(tables: list[np.ndarray], n_codes: int) -> list[np.ndarray]:
    """How often each text has each two neighbouring codes, its ends among them; beyond ``GRAMS`` the rarer share columns."""
    grams = []
    for t in tables:
        ends = np.full((len(t), 1), n_codes, np.intp)
        closed = np.hstack([ends, t, ends + 1])
        grams.append(closed[:, :-1] * (n_codes + 2) + closed[:, 1:])
    known, places, often = np.unique(np.concatenate([g.ravel() for g in grams]), return_inverse=True, return_counts=True)
    width = min(len(known), GRAMS)
    column = np.empty(len(known), np.intp)
    column[np.argsort(-often, kind="stable")] = np.arange(len(known)) % width
    out, begin = [], 0
    for g in grams:
        at = column[places[begin : begin + g.size]].reshape(g.shape) + width * np.arange(len(g))[:, None]
        begin += g.size
        out.append(np.bincount(at.ravel(), minlength=len(g) * width).astype(np.float32).reshape(-1, width))
    return out


def _meetings(one: np.ndarray, two: np.ndarray, meet: np.ndarray | None, within: bool) -> Iterator[tuple[np.ndarray, np.ndarray, bool]]:
    """Places in two classes whose keys meet, and whether both are the same places, where each pair is made once."""
    if meet is None:
        yield np.arange(len(one)), np.arange(len(two)), within
        return
    for key in np.unique(one):
        here = np.flatnonzero(one == key)
        if within and meet[key, key]:
            yield here, here, True
        there = np.flatnonzero(meet[key][two] & (two > key) if within else meet[key][two])
        if len(there):
            yield here, there, False


def near_rows(texts: list[str], own: np.ndarray, slack: int, strict: bool = True, keys: np.ndarray | None = None, meet: np.ndarray | None = None) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(rows, rows, distances) of the pairs whose distance is under ``slack`` hundredths of the longer text's length.

    ``own``: where rows are of two kinds, only pairs of different kinds are made; else each pair of rows once.
    ``meet``: a symmetric table of which ``keys`` (numbers of rows) meet; other pairs of rows are not made.

    An edit touches two bigrams at most, so near texts have most of them in common.  An upper bound of how many is taken of
    every pair by a product of matrices, and distances where it leaves room.
    """
    if len(texts) < 2:
        return
    codes, n_codes = _codes(texts)
    cut = len(texts[0]) - len(codes[0])
    kinds = np.unique(own)
    rows = np.arange(len(texts))
    keys = np.zeros(len(texts), np.intp) if keys is None else keys
    sides = [_classes(rows[own == k], codes) for k in kinds]
    counts, present = None, {}
    if sum(len(r) for r, _ in sides[0].values()) * sum(len(r) for r, _ in sides[-1].values()) >= WORTH:
        counts = [dict(zip(side, tables)) for side, tables in zip(sides, _by_side(sides, n_codes))]
        room, held = np.empty(BOUNDED[0] * BOUNDED[1], np.float32), np.empty(BOUNDED[0] * BOUNDED[1], bool)
        present = {size: np.minimum(table, 1) for size, table in counts[-1].items()}
    for m, (left, patterns) in sides[0].items():
        for size, (right, others) in sides[-1].items():
            if len(sides) == 1 and size < m:
                continue
            longer = max(m, size) + cut
            most = (slack * longer - 1) // 100 if strict else slack * longer // 100
            if abs(m - size) > most:
                continue
            common = max(m, size) + 1 - 2 * most
            bound = counts is not None and common > 0 and m <= WORD
            tall, wide = BOUNDED if bound else (PATTERNS, TEXTS) if m <= WORD else (8, 32)
            for l, r, within in _meetings(keys[left], keys[right], meet, len(sides) == 1 and size == m):
                for s in range(0, len(l), tall):
                    ls = l[s : s + tall]
                    has = counts[0][m][ls].T if bound else None
                    for t in range(s if within else 0, len(r), wide):
                        rs = r[t : t + wide]
                        d = None
                        if bound:
                            # into memory that is used again, as fresh pages cost as much as they hold
                            shared = np.matmul(present[size][rs], has, out=room[: len(rs) * len(ls)].reshape(len(rs), len(ls)))
                            at = np.flatnonzero(np.greater_equal(shared, common, out=held[: shared.size].reshape(shared.shape)))
                            y, x = at // len(ls), at % len(ls)
                            if within:
                                keep = y + t > x + s
                                y, x = y[keep], x[keep]
                            if len(x) * 4 <= len(ls) * len(rs):
                                d = _listed_distances(patterns[ls], x, others[rs], y, n_codes)
                                near = d <= most
                                y, x, d = y[near], x[near], d[near]
                        if d is None:
                            every = _distances(patterns[ls], others[rs], n_codes)
                            y, x = np.nonzero(every <= most)
                            if within:
                                keep = y + t > x + s
                                y, x = y[keep], x[keep]
                            d = every[y, x]
                        if len(x):
                            yield left[ls[x]], right[rs[y]], d


def _by_side(sides: list[dict], n_codes: int) -> list[list[np.ndarray]]:
    found = iter(_bigrams([table for side in sides for _, table in side.values()], n_codes))
    return [[next(found) for _ in side] for side in sides]


def near_in_blocks(blocks: DataFrame, item: str, rec: str | None, text: str, theta: float, strict: bool = True, few: int = FEW, chunk: int = CHUNK) -> DataFrame:
    """(a, b, score): the items of pairs of rows that share a block and whose texts are similar by edit distance.

    ``blocks`` has block_key and maybe _n, the size of the row's block.  ``rec`` names a field of the item that orders a
    pair; pairs of equal ones are left out.  Small blocks and texts beyond a word are joined row by row.
    """
    slim = blocks.select("block_key", F.col(item).alias("_item"), F.col(text).alias("_t"))
    long = F.when(F.is_valid_utf8("_t"), F.length("_t")).otherwise(WORD + 1)
    sizes = slim.groupBy("block_key").agg(F.count(F.lit(1)).alias("_n"), F.max(long).alias("_long")).filter("_n > 1")
    sized = slim.join(sizes, "block_key").filter("_t is not null")
    many = (F.col("_n") > few) & (F.col("_long") <= WORD)
    small = cells(sized.filter(~many).drop("_long"), "_item", 2000)
    a, b = small.alias("a"), small.alias("b")
    order = lambda x: x if rec is None else x[rec]
    one, two = F.col("a._t"), F.col("b._t")
    joined = a.join(b, meeting() & (order(F.col("a._item")) < order(F.col("b._item"))) & lev_match(one, two, theta, strict))
    out = joined.select(F.col("a._item").alias("a"), F.col("b._item").alias("b"), lev_sim(one, two).alias("score"))
    large = cells(sized.filter(many).drop("_long"), "_item", chunk)
    return out.unionAll(near_in_cells(large, rec, theta, strict))


def shared_grams(values: pa.Array, q: int, least: int = 100) -> tuple[np.ndarray | None, np.ndarray | None]:
    """Numbers of the different values, and a table of which share a gram of q bytes or are equal; texts that share a gram of
    q characters do.  Nothing where a value has under ``least`` rows in the mean, as a call of Python costs more than their pairs."""
    held = values.cast(pa.binary()).dictionary_encode()
    known = held.dictionary.to_pylist()
    if len(known) * least > len(values):
        return None, None
    grams = [{v[i : i + q] for i in range(len(v) - q + 1)} for v in known]
    column = {g: i for i, g in enumerate(set().union(*grams))}
    has = np.zeros((len(known), len(column)), np.float32)
    for i, found in enumerate(grams):
        has[i, [column[g] for g in found]] = 1
    return held.indices.to_numpy(), (has @ has.T > 0) | np.eye(len(known), dtype=bool)


def near_in_cells(rows: DataFrame, rec: str | None, theta: float, strict: bool = True, meeting_keys: Callable | None = None) -> DataFrame:
    """(a, b, score) of the cells that ``pairs.cells`` makes of rows with _item and _t; only the rows of a cell are held.

    ``meeting_keys(cell)`` may give keys of the rows and which of them meet, as ``near_rows`` takes them.
    """
    slack = 100 - _percent(theta)

    def pairs(cell: pa.Table, own: np.ndarray):
        texts = cell.column("_t").to_pylist()
        lengths = np.array([len(t) for t in texts])
        for x, y, d in near_rows(texts, own, slack, strict, *(meeting_keys(cell) if meeting_keys else ())):
            longer = np.maximum(lengths[x], lengths[y])
            yield x, y, np.where(longer == 0, 1.0, 1 - d / np.maximum(longer, 1))

    return by_cells(rows, "_t", rec, pairs)


def by_cells(rows: DataFrame, value: str, rec: str | None, pairs: Callable) -> DataFrame:
    """(a, b, score): items of the pairs that ``pairs(cell, own)`` gives as arrays of rows, rows and scores."""
    spark = importable(rows.sparkSession)
    # a number of its own: cells are few bytes and much work, and would be put together by their bytes
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), 8 * spark.sparkContext.defaultParallelism)
    dealt = rows.select("block_key", "_lo", "_hi", "_own", "_item", value).repartition(parts, "block_key", "_lo", "_hi")
    kind = rows.schema["_item"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cell = pa.Table.from_batches(list(batches))
        own, item = cell.column("_own").to_numpy(), cell.column("_item").combine_chunks()
        # chunks of a cell of two meet each other only; in a cell of one each pair of rows meets
        if cell.column("_lo")[0] != cell.column("_hi")[0] and len(np.unique(own)) < 2:
            return

        def batch(found: list) -> pa.RecordBatch:
            x, y, score = (np.concatenate(c) for c in zip(*found))
            return pa.record_batch({"one": item.take(pa.array(x)), "two": item.take(pa.array(y)), "score": pa.array(score, pa.float64())})

        found, n = [], 0
        for each in pairs(cell, own):
            found.append(each)
            n += len(each[0])
            if n >= BATCH:
                yield batch(found)
                found, n = [], 0
        if found:
            yield batch(found)

    found = dealt.groupBy("block_key", "_lo", "_hi").applyInArrow(run, f"one {kind}, two {kind}, score double")
    one, two = (F.col(x) if rec is None else F.col(x)[rec] for x in ("one", "two"))
    return found.filter(one != two).select(F.when(one < two, F.col("one")).otherwise(F.col("two")).alias("a"), F.when(one < two, F.col("two")).otherwise(F.col("one")).alias("b"), "score")
