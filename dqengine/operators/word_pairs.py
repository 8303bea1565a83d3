"""Pairs of word sets of high Jaccard similarity, a cell of a block at a time, in Arrow batches.

Sets are taken by size, so that those of like size stand side by side.  Parities of the words in 1024 buckets bound the
number of words in which two sets differ; pairs within the bound are counted word by word.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame

from ..session import importable
from .edit_pairs import by_cells

BUCKETS = 1024


def alike_sets(ids: np.ndarray, starts: np.ndarray, own: np.ndarray, theta: float) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(rows, rows, scores) of the pairs of sets above ``theta``; two empty sets are equal.

    Set r is ids[starts[r]:starts[r + 1]], numbers from 0.  ``own``: where rows are of two kinds, only pairs of different kinds.
    """
    size = np.diff(starts)
    order = np.argsort(size, kind="stable")
    ranked, two = size[order], len(np.unique(own)) > 1
    bits = np.zeros((len(size), BUCKETS // 64), np.uint64)
    bucket = ids % BUCKETS
    np.bitwise_xor.at(bits, (np.repeat(np.arange(len(size)), size), bucket // 64), np.uint64(1) << (bucket % 64).astype(np.uint64))
    bits, kind = bits[order], own[order]
    mark = np.zeros(int(ids.max(initial=-1)) + 1, bool)
    for i, n in enumerate(ranked):
        # a set of over n / theta words cannot be alike; one more is left to the count
        last = np.searchsorted(ranked, n / theta + 1, "right")
        if last <= i + 1:
            continue
        room = (n + ranked[i + 1 : last]) * (1 - theta) / (1 + theta) + 1e-6
        near = np.bitwise_count(bits[i + 1 : last] ^ bits[i]).sum(1, dtype=np.int64) <= room
        if two:
            near &= kind[i + 1 : last] != kind[i]
        at = np.flatnonzero(near) + i + 1
        if not len(at):
            continue
        row, rows = order[i], order[at]
        words = ids[starts[row] : starts[row + 1]]
        mark[words] = True
        common = _counts(mark, ids, starts, rows)
        mark[words] = False
        union = n + ranked[at] - common
        score = np.where(union == 0, 1.0, common / np.maximum(union, 1))
        keep = score > theta
        yield np.full(int(keep.sum()), row), rows[keep], score[keep]


def _counts(mark: np.ndarray, ids: np.ndarray, starts: np.ndarray, rows: np.ndarray, most: int = 1 << 20) -> np.ndarray:
    """Marked ids of each of the rows."""
    out, sizes = np.zeros(len(rows), np.int64), starts[rows + 1] - starts[rows]
    cuts = np.cumsum(sizes) // most
    for c in np.unique(cuts):
        part = np.flatnonzero(cuts == c)
        n = sizes[part]
        begin = np.cumsum(n) - n
        at = np.arange(n.sum()) - np.repeat(begin, n) + np.repeat(starts[rows[part]], n)
        total = np.concatenate([[0], np.cumsum(mark[ids[at]])])
        out[part] = total[begin + n] - total[begin]
    return out


def _coded(held: pa.ListArray) -> tuple[np.ndarray, np.ndarray]:
    """The words of all rows as numbers, and where each row's begin."""
    starts = held.offsets.to_numpy().astype(np.int64)
    coded = held.values.dictionary_encode().indices.to_numpy(zero_copy_only=False).astype(np.int64)
    return coded[starts[0] : starts[-1]], starts - starts[0]


def alike_in_cells(rows: DataFrame, theta: float) -> DataFrame:
    """(a, b, score) of cells of rows with _item and _w, a row's different words as lines."""
    def pairs(cell: pa.Table, own: np.ndarray):
        held = pc.split_pattern(cell.column("_w").combine_chunks(), "\n")
        ids, starts = _coded(held)
        # no words are split to an empty one
        none = pc.equal(cell.column("_w"), "").to_numpy()
        if none.any():
            keep = np.ones(len(ids), bool)
            keep[starts[:-1][none]] = False
            ids, starts = ids[keep], np.concatenate([[0], np.cumsum(keep)])[starts]
        return alike_sets(ids, starts, own, theta)

    return by_cells(rows, "_w", None, pairs)


def alike_in_runs(rows: DataFrame, keys: list[str], rec: str, words: str, theta: float, most: int = 100_000) -> DataFrame:
    """(id_a, id_b, score) of rows of equal ``keys``, none of them null, which stand together in one partition, as sorted rows do.

    A run of equal keys is held at a time, and its pairs are given out ``most`` or so at once.
    """
    kind = rows.schema[rec].dataType.simpleString()

    def runs(batches):
        held: list[pa.Table] = []
        for batch in batches:
            table = pa.Table.from_batches([batch])
            n = len(table)
            if not n:
                continue
            new = np.zeros(n, bool)
            for k in keys:
                column = table.column(k).combine_chunks()
                new[1:] |= pc.not_equal(column[1:], column[:-1]).to_numpy(zero_copy_only=False)
                new[0] |= bool(held) and held[-1].column(k)[-1] != column[0]
            cuts = [0, *np.flatnonzero(new[1:]) + 1, n]
            for start, end in zip(cuts, cuts[1:]):
                if new[start]:
                    yield from finish(held)
                    held = []
                held.append(table.slice(start, end - start))
        yield from finish(held)

    def finish(held: list[pa.Table]):
        if sum(len(t) for t in held) > 1:
            yield pa.concat_tables(held).select([rec, words])

    def run(batches):
        for table in runs(batches):
            item = table.column(rec).combine_chunks()
            found, n = [], 0
            for part in alike_sets(*_coded(table.column(words).combine_chunks()), np.zeros(len(table), np.int8), theta):
                found.append(part)
                n += len(part[0])
                if n >= most:
                    yield batch_of(item, found)
                    found, n = [], 0
            if n:
                yield batch_of(item, found)

    def batch_of(item: pa.Array, found: list) -> pa.RecordBatch:
        x, y, score = (np.concatenate(c) for c in zip(*found))
        return pa.record_batch({"one": item.take(pa.array(x)), "two": item.take(pa.array(y)), "score": pa.array(score, pa.float64())})

    importable(rows.sparkSession)
    found = rows.select(*keys, rec, words).mapInArrow(run, f"one {kind}, two {kind}, score double").filter("one <> two")
    return found.selectExpr("least(one, two) as id_a", "greatest(one, two) as id_b", "score")
