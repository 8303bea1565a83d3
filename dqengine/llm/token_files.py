"""Token-id files: independent zstandard frames, a document index, and a trailing seek table with checksums.

Layout of a file: frames; a skippable frame that indexes the documents of each frame; the seek table, itself a
skippable frame of the public seekable format (sizes and the low half of the frame content's XXH64).  A frame holds
whole documents, or one part of a document that is longer than a frame.  Readers take the table from the file's end
and decompress the frames of the documents they want only, checking each frame's sum.

A frame's content: count, then keys (8 bytes), marks (1: the key is null, 2: the document goes on in the next
frame), lengths (4 bytes) and the ids (4 bytes), all little-endian.

Writing sorts the documents by key (and text hash) in ranges, one file a range.  Tasks write files named by attempt into the shared
folder and return a manifest line; files not in the manifest are leftovers of lost attempts.

Defined cases: null text has no ids but the end id; null keys sort first; rows of equal keys are ordered by a hash of their text, so that they may go to several files, then by text;
an empty table gives no file and no rows.
"""

from __future__ import annotations

import struct
from collections.abc import Iterator
from itertools import accumulate

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import file_access, in_worker, shared_folder
from .tokens import WORDS, WordIds, batches

# Fixed values of the public seekable format.
SKIPPABLE = 0x184D2A5E
INDEX_FRAME = 0x184D2A5D
SEEKABLE = 0x8F92EAB1
HAS_SUMS = 0x80
NULL_KEY, GOES_ON = 1, 2

FOOTER = struct.Struct("<IBI")
ENTRY = np.dtype([("packed", "<u4"), ("size", "<u4"), ("sum", "<u4")])
SPAN = np.dtype([("first", "<i8"), ("null", "u1"), ("docs", "<u4"), ("ids", "<u8")])


class FrameWriter:
    """Writes documents to an open binary file; ``close`` adds index and seek table."""

    def __init__(self, out, frame_ids: int = 1 << 16, level: int = 1):
        import zstandard

        self.out, self.frame_ids = out, frame_ids
        self.packer = zstandard.ZstdCompressor(level=level, write_checksum=True)
        self.entries, self.spans = [], []
        self._fresh()

    def _fresh(self):
        self.keys, self.marks, self.parts, self.held = [], [], [], 0

    def add(self, key: int | None, ids: bytes) -> None:
        most = 4 * self.frame_ids
        at = 0
        while True:
            part = ids[at : at + most]
            at += len(part)
            self.keys.append(key or 0)
            self.marks.append((key is None) * NULL_KEY | (at < len(ids)) * GOES_ON)
            self.parts.append(part)
            self.held += len(part)
            if self.held >= most or at < len(ids):
                self.flush()
            if at >= len(ids):
                return

    def flush(self) -> None:
        import xxhash

        if not self.keys:
            return
        n = len(self.keys)
        content = b"".join(
            [
                struct.pack("<I", n),
                np.array(self.keys, "<i8").tobytes(),
                bytes(self.marks),
                np.array([len(p) // 4 for p in self.parts], "<u4").tobytes(),
                *self.parts,
            ]
        )
        packed = self.packer.compress(content)
        self.out.write(packed)
        self.entries.append((len(packed), len(content), xxhash.xxh64_intdigest(content) & 0xFFFFFFFF))
        self.spans.append((self.keys[0], self.marks[0] & NULL_KEY, n, self.held // 4))
        self._fresh()

    def close(self) -> None:
        self.flush()
        spans = np.array(self.spans, SPAN).tobytes()
        self.out.write(struct.pack("<II", INDEX_FRAME, len(spans)) + spans)
        table = np.array(self.entries, ENTRY).tobytes() + FOOTER.pack(len(self.entries), HAS_SUMS, SEEKABLE)
        self.out.write(struct.pack("<II", SKIPPABLE, len(table)) + table)


class FrameReader:
    """Reads documents of one file of given size; ``source`` has read_at(n, at)."""

    def __init__(self, source, size: int):
        import zstandard

        self.source, self.unpacker = source, zstandard.ZstdDecompressor()
        frames, flags, magic = FOOTER.unpack(source.read_at(FOOTER.size, size - FOOTER.size))
        if magic != SEEKABLE or flags != HAS_SUMS:
            raise ValueError("no seek table at the file's end")
        table = size - FOOTER.size - frames * ENTRY.itemsize
        self.entries = np.frombuffer(source.read_at(frames * ENTRY.itemsize, table), ENTRY)
        spans = table - 8 - frames * SPAN.itemsize
        self.spans = np.frombuffer(source.read_at(frames * SPAN.itemsize, spans), SPAN)
        self.at = np.concatenate([[0], np.cumsum(self.entries["packed"], dtype=np.int64)])
        self.opened = 0

    def columns(self, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, memoryview]:
        """Keys, marks, lengths and ids of a frame's documents; its sum is checked."""
        import xxhash

        entry = self.entries[k]
        content = self.unpacker.decompress(self.source.read_at(int(entry["packed"]), int(self.at[k])), int(entry["size"]))
        if len(content) != entry["size"] or xxhash.xxh64_intdigest(content) & 0xFFFFFFFF != entry["sum"]:
            raise ValueError(f"frame {k} is damaged")
        self.opened += 1
        (n,) = struct.unpack_from("<I", content)
        keys, marks = np.frombuffer(content, "<i8", n, 4), np.frombuffer(content, "u1", n, 4 + 8 * n)
        return keys, marks, np.frombuffer(content, "<u4", n, 4 + 9 * n), memoryview(content)[4 + 13 * n :]

    def frame(self, k: int) -> list[tuple[int | None, int, bytes]]:
        keys, marks, lengths, ids = self.columns(k)
        ends = list(accumulate(lengths.tolist(), initial=0))
        return [
            (None if m & NULL_KEY else key, m, bytes(ids[4 * a : 4 * b]))
            for key, m, a, b in zip(keys.tolist(), marks.tolist(), ends, ends[1:])
        ]

    def documents(self, first: int = 0) -> Iterator[tuple[int | None, bytes]]:
        parts: list[bytes] = []
        for k in range(first, len(self.entries)):
            for key, marks, ids in self.frame(k):
                if parts or marks & GOES_ON:
                    parts.append(ids)
                    if marks & GOES_ON:
                        continue
                    ids, parts = b"".join(parts), []
                yield key, ids

    def find(self, key: int) -> list[bytes]:
        """Ids of the documents of this key; only frames that can hold it are read."""
        real = int(np.count_nonzero(self.spans["null"]))
        k = max(0, real + int(np.searchsorted(self.spans["first"][real:], key, "left")) - 1)
        found = []
        for own, ids in self.documents(self._begin(k)):
            if own is not None and own > key:
                break
            if own == key:
                found.append(ids)
        return found

    def _begin(self, k: int) -> int:
        """The frame at or before ``k`` that a document begins with."""
        while k and self.spans["docs"][k - 1] and self.spans["first"][k - 1] == self.spans["first"][k]:
            k -= 1
        return k


def write_tokens(df: DataFrame, vocabulary: str, end_id: int, folder: str, key: str = "doc_id", text: str = "text", words: int = WORDS) -> list[dict]:
    """Writes the files; returns the manifest in key order: path, size, docs, tokens, and start (tokens before).

    ``words``: how many a worker keeps the ids of.
    """

    def write(frames):
        import pyarrow as pa
        from pyspark import TaskContext

        encoder, context = WordIds.of(vocabulary, words), TaskContext.get()
        files, base = file_access(folder)
        files.create_dir(base, recursive=True)
        path = f"{base}/ids-{context.partitionId():06d}-{context.taskAttemptId()}.ids"
        docs, tokens, end = 0, 0, np.array([end_id], "<u4").tobytes()
        out = writer = None
        for frame in frames:
            keys = frame.column(0).to_pylist()
            texts = [t or "" for t in frame.column(1).to_pylist()]
            for begin, stop in batches(texts):
                for k, ids in zip(keys[begin:stop], encoder.encode(texts[begin:stop])):
                    if writer is None:
                        out = files.open_output_stream(path, compression=None)
                        writer = FrameWriter(out)
                    writer.add(k, ids + end)
                    docs, tokens = docs + 1, tokens + len(ids) // 4 + 1
        if writer is not None:
            writer.close()
            size = out.tell()
            out.close()
            yield pa.RecordBatch.from_pylist([{"part": context.partitionId(), "path": path, "size": size, "docs": docs, "tokens": tokens}])

    rows = (
        df.select(df[key].cast("long").alias("doc_id"), df[text].alias("text"))
        .repartitionByRange("doc_id", F.xxhash64("text"))
        .sortWithinPartitions("doc_id", F.xxhash64("text"), "text")
        .mapInArrow(in_worker("tokens", write), "part long, path string, size long, docs long, tokens long")
        .collect()
    )
    rows.sort(key=lambda r: r["part"])
    starts = accumulate((r["tokens"] for r in rows), initial=0)
    return [r.asDict() | {"start": s} for r, s in zip(rows, starts)]


def read_tokens(spark: SparkSession, folder: str, manifest: list[dict]) -> DataFrame:
    """(doc_id, start, n_tokens, ids) of every document in the files, one file a task."""
    schema = "doc_id long, start long, n_tokens long, ids binary"
    if not manifest:
        return spark.createDataFrame([], schema)
    lines = spark.createDataFrame([(m["path"], m["size"], m["start"]) for m in manifest], "path string, size long, start long")

    def read(frames):
        import pyarrow as pa

        files, _ = file_access(folder)
        names = ["doc_id", "start", "n_tokens", "ids"]

        def batches_of(reader, at):
            """A batch a frame, without a copy of its ids; documents of several frames are put together."""
            parts: list[bytes] = []
            for k in range(len(reader.entries)):
                keys, marks, lengths, ids = reader.columns(k)
                goes_on = bool(marks[-1] & GOES_ON)
                if parts or goes_on:
                    # a part of a long document stands first or last in its frame
                    whole = [(None if m & NULL_KEY else x, m & GOES_ON, n) for x, m, n in zip(keys.tolist(), marks.tolist(), lengths.tolist())]
                    place, rows = 0, []
                    for x, more, n in whole:
                        parts.append(bytes(ids[4 * place : 4 * (place + n)]))
                        place += n
                        if not more:
                            held = b"".join(parts)
                            parts = []
                            rows.append((x, at, len(held) // 4, held))
                            at += len(held) // 4
                    if rows:
                        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), (pa.int64(), pa.int64(), pa.int64(), pa.binary()))], names)
                    continue
                n_ids = lengths.astype(np.int64)
                ends = np.cumsum(n_ids)
                offsets = np.concatenate([[0], 4 * ends]).astype(np.int32)
                held = pa.Array.from_buffers(pa.binary(), len(keys), [None, pa.py_buffer(offsets), pa.py_buffer(ids)])
                docs = pa.array(keys, pa.int64(), mask=(marks & NULL_KEY) > 0)
                yield pa.RecordBatch.from_arrays([docs, pa.array(at + ends - n_ids), pa.array(n_ids), held], names)
                at += int(ends[-1])

        for frame in frames:
            for line in frame.to_pylist():
                with files.open_input_file(line["path"]) as source:
                    yield from batches_of(FrameReader(source, line["size"]), line["start"])

    return lines.repartition(len(manifest)).mapInArrow(in_worker("tokens", read), schema)


def token_files(df: DataFrame, vocabulary: str, end_id: int = 2, folder: str | None = None, words: int = WORDS) -> DataFrame:
    """Writes ``df``'s ids and reads them back."""
    spark = df.sparkSession
    folder = folder or shared_folder(spark, "token-ids")
    return read_tokens(spark, folder, write_tokens(df, vocabulary, end_id, folder, words=words))
