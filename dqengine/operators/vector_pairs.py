"""Pairs of near vectors, a cell of a block at a time, in Arrow batches.

Squares are added component by component in doubles, as ``similarity.euclidean`` does, so distances are the same to the bit.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .edit_pairs import by_cells

#: Vectors of each side that are taken at once: arrays that stay in a processor's cache.
TALL, WIDE = 64, 256


def near_vectors(vectors: np.ndarray, own: np.ndarray, within: float) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(rows, rows, distances) of the pairs of vectors (rows of a table) nearer than ``within``.

    ``own``: where rows are of two kinds, only pairs of different kinds are made; else each pair of rows once.
    """
    kinds = np.unique(own)
    sides = [np.flatnonzero(own == k) for k in kinds]
    left, right, within_one = sides[0], sides[-1], len(sides) == 1
    one, two = vectors[left].T.copy(), vectors[right].T.copy()
    for s in range(0, len(left), TALL):
        for t in range(s // WIDE * WIDE if within_one else 0, len(right), WIDE):
            x, y = one[:, s : s + TALL], two[:, t : t + WIDE]
            total, step = np.zeros((x.shape[1], y.shape[1])), np.empty((x.shape[1], y.shape[1]))
            for p, q in zip(x, y):
                np.subtract(p[:, None], q, out=step)
                np.multiply(step, step, out=step)
                np.add(total, step, out=total)
            np.sqrt(total, out=total)
            near = total < within
            if within_one:
                near &= np.arange(t, t + y.shape[1]) > np.arange(s, s + x.shape[1])[:, None]
            i, j = np.nonzero(near)
            yield left[s + i], right[t + j], total[i, j]


def near_in_cells(rows: DataFrame, within: float) -> DataFrame:
    """(a, b, score) of cells of rows with _item and _v; vectors of different length, or holding a null, have no distance."""
    def pairs(cell: pa.Table, own: np.ndarray):
        held = cell.column("_v").combine_chunks()
        starts = held.offsets.to_numpy().astype(np.int64)
        # a null is read as no number, which is not nearer than anything
        flat = held.values.to_numpy(zero_copy_only=False).astype(np.float64)
        sizes, two = np.diff(starts), len(np.unique(own)) > 1
        for size in np.unique(sizes):
            at = np.flatnonzero(sizes == size)
            if two and len(np.unique(own[at])) < 2:
                continue
            table = flat[starts[at][:, None] + np.arange(size)]
            for x, y, d in near_vectors(table, own[at], within):
                yield at[x], at[y], d

    return by_cells(rows, "_v", None, pairs)
