"""Sum-of-squares packing of tokenised documents into fixed windows.

Each input partition is a lane that packs its documents as they come.  A level array holds how many open windows are
filled to each level; a piece goes to the level (or to a new window) that leaves the smallest sum of squared counts,
the fuller one of equals.  Documents longer than a window give whole windows first.  A lane's last open windows are
laid end to end and cut at window borders, so that a lane pads one window at most; the same is done with those open
whenever ``most_open`` are.

A lane holds the pieces of its open windows only; nothing is shuffled, and a lane that is run again packs alike.

Defined cases: null text is empty and packs its end id alone; repeated rows are packed as often as they stand; equal
levels go to the fuller window, then to the one opened last; a very long text is encoded alone and gives whole windows as
they come; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame

from .shared import in_worker
from .tokens import WORDS, WordIds, batches

PIECES = "doc_id long, start long, length long, doc_tokens long, sequence_id long, offset long, ids binary"


class Lane:
    """Open windows by level.  ``put`` and ``close`` return finished windows: lists of (doc, start, doc_tokens, ids)."""

    def __init__(self, window: int, most_open: int = 4096):
        if window < 1:
            raise ValueError("a window needs room")
        self.window, self.most_open, self.held = window, most_open, 0
        self.count = np.zeros(window + 1, dtype=np.int64)
        self.open: list[list[list]] = [[] for _ in range(window + 1)]

    def put(self, piece: tuple, size: int) -> list | None:
        w, count = self.window, self.count
        if size == w:
            return [piece]
        levels = np.flatnonzero(count[: w - size + 1])
        best, at = 2 * count[size] + 1, 0
        if len(levels):
            after = np.where(levels + size < w, 2 * count[levels + size] + 1, 0)
            costs = after - 2 * count[levels] + 1
            k = len(costs) - 1 - int(np.argmin(costs[::-1]))
            if costs[k] <= best:
                at = int(levels[k])
        held = self.open[at].pop() if at else []
        if at:
            count[at] -= 1
            self.held -= 1
        held.append(piece)
        if at + size == w:
            return held
        self.open[at + size].append(held)
        count[at + size] += 1
        self.held += 1
        return None

    def full(self) -> bool:
        return self.held > self.most_open

    def close(self) -> Iterator[list]:
        w, out, room = self.window, [], self.window
        for held in (pieces for level in self.open for pieces in level):
            for doc, start, total, ids in held:
                at = 0
                while at < len(ids):
                    take = min(room, len(ids) - at)
                    out.append((doc, start + at, total, ids[at : at + take]))
                    at, room = at + take, room - take
                    if not room:
                        yield out
                        out, room = [], w
        if out:
            yield out
        self.__init__(w, self.most_open)


def pack(df: DataFrame, vocabulary: str, window: int = 1024, end_id: int = 0, key: str = "doc_id", text: str = "text", words: int = WORDS) -> DataFrame:
    """The pieces of every window with their ids: see ``PIECES``; ``words``: how many a worker keeps the ids of."""

    def lane(frames):
        import pyarrow as pa
        from pyspark import TaskContext

        encoder, packer = WordIds.of(vocabulary, words), Lane(window)
        number = TaskContext.get().partitionId() << 40
        rows: list[tuple] = []
        held = 0

        def emit(pieces):
            nonlocal number, held
            offset = 0
            for doc, start, total, ids in pieces:
                rows.append((doc, start, len(ids), total, number, offset, ids.tobytes()))
                offset += len(ids)
            held += offset
            number += 1

        def drain():
            nonlocal held
            columns = list(zip(*rows))
            rows.clear()
            held = 0
            kinds = [pa.int64()] * 6 + [pa.binary()]
            return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds)], PIECE_NAMES)

        for frame in frames:
            keys = frame.column(0).to_pylist()
            texts = [t or "" for t in frame.column(1).to_pylist()]
            for begin, end in batches(texts):
                for doc, raw in zip(keys[begin:end], encoder.encode(texts[begin:end])):
                    ids = np.append(np.frombuffer(raw, "<u4"), np.uint32(end_id)).astype("<u4")
                    whole = len(ids) // window * window
                    for at in range(0, whole, window):
                        emit([(doc, at, len(ids), ids[at : at + window])])
                    if whole < len(ids):
                        done = packer.put((doc, whole, len(ids), ids[whole:]), len(ids) - whole)
                        if done:
                            emit(done)
                        elif packer.full():
                            for pieces in packer.close():
                                emit(pieces)
                    if held > 4_000_000:
                        yield drain()
        for pieces in packer.close():
            emit(pieces)
        if rows:
            yield drain()

    return df.select(df[key].cast("long").alias("doc_id"), df[text]).mapInArrow(in_worker("tokens", lane), PIECES)


PIECE_NAMES = ["doc_id", "start", "length", "doc_tokens", "sequence_id", "offset", "ids"]
