"""Byte-level BPE as a lazily determinised finite-state transducer, and streaming decoding.

Two tokens may stand side by side in an encoding if and only if merging their joined bytes gives back these two.
For each prefix of a piece there is then one encoding, and the one of a longer prefix extends that of some shorter
prefix by one token.  A nondeterministic machine follows every shorter prefix from which a token may still be
growing: a place in the token tree, and the tokens up to that prefix.  Its determinised states are sets of such
threads with the tokens they share taken off; those are the output.  A thread dies as soon as no token goes on, so
output waits for at most the length of the longest token.  States and moves are made when first needed and kept in
a table of bounded size, which is emptied when full.

Decoding streams: slices of ids become bytes, and a state machine over UTF-8, made from the table of well-formed
sequences, tells which characters are whole; a character cut by a slice is held for the next.

Defined cases: null and empty texts give no ids; text of any length is encoded piece by piece, and a piece of any
length with a table of bounded size; repeated rows encode
alike; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import base64
import re
import struct

import numpy as np
from pyspark.sql import DataFrame

from .shared import in_worker, worker_table
from .tokens import _OTHER, batches

#: Longer pieces are not kept for later.
LONGEST_KEPT = 64
RESULT = "doc_id long, n_tokens long, ids binary, decoded binary"


def read_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}


class Merges:
    """Pairwise merging by rank; answers which tokens may meet."""

    def __init__(self, ranks: dict[bytes, int]):
        self.ranks = ranks
        self.tokens = {r: t for t, r in ranks.items()}
        self.halves: dict[int, tuple[int, int] | None] = {}
        self.kept: dict[int, bool] = {}

    def encode(self, data: bytes) -> list[int]:
        return [self.ranks[p] for p in self._merged(data, 1 << 60)]

    def _merged(self, data: bytes, below: int) -> list[bytes]:
        """The parts after all merges into tokens of ranks under ``below``."""
        parts = [data[i : i + 1] for i in range(len(data))]
        ranks = self.ranks
        while len(parts) > 1:
            joined = [ranks.get(a + b, below) for a, b in zip(parts, parts[1:])]
            best = min(joined)
            if best >= below:
                break
            i = joined.index(best)
            parts[i : i + 2] = [parts[i] + parts[i + 1]]
        return parts

    def split(self, token: int) -> tuple[int, int] | None:
        """The two tokens whose merge makes this one; None for a single byte, or a token that merging never makes."""
        if token not in self.halves:
            parts = self._merged(self.tokens[token], token)
            self.halves[token] = (self.ranks[parts[0]], self.ranks[parts[1]]) if len(parts) == 2 else None
        return self.halves[token]

    def alone(self, token: int) -> bool:
        """Whether merging the token's own bytes makes it."""
        return len(self.tokens[token]) == 1 or self.split(token) is not None

    def meet(self, left: int, right: int) -> bool:
        """Whether merging the bytes of both gives these two tokens; left -1: ``right`` begins the piece."""
        if left < 0:
            return self.alone(right)
        pair = left << 32 | right
        found = self.kept.get(pair)
        if found is None:
            if len(self.kept) > 2_000_000:
                self.kept.clear()
            found = self.kept[pair] = self.alone(left) and self.alone(right) and self._apart(left, right)
        return found

    def _apart(self, left: int, right: int) -> bool:
        """Merging is played back: of the two sides' latest merges the later is undone each time, and at no time may
        a merge across the border come before the one undone.  Of equal ranks the left one is merged first."""
        ranks, tokens = self.ranks, self.tokens
        later: tuple[int, int] = (1 << 60, 0)
        while True:
            across = ranks.get(tokens[left] + tokens[right])
            if across is not None and (across, 1) < later:
                return False
            a, b = self.split(left), self.split(right)
            if a is None and b is None:
                return True
            if b is None or a is not None and left > right:
                later, left = (left, 0), a[1]
            else:
                later, right = (right, 2), b[0]


class Transducer:
    """``encode`` one piece of bytes to ids."""

    START = 0

    def __init__(self, ranks: dict[bytes, int], most_states: int = 300_000):
        self.merges = Merges(ranks)
        self.most = most_states
        # token tree: children by (node << 8 | byte); the token that ends at a node
        self.child: dict[int, int] = {}
        self.token = [-1]
        for token, rank in ranks.items():
            node = 0
            for b in token:
                node = self.child.setdefault(node << 8 | b, len(self.token))
                if node == len(self.token):
                    self.token.append(-1)
            self.token[node] = rank
        self._empty()

    def _empty(self):
        self.number: dict[tuple, int] = {}
        self.threads: list[tuple] = []
        self.moves: dict[int, tuple[int, tuple]] = {}
        self._state(((0, -1, ()),))

    def _state(self, threads: tuple) -> int:
        k = self.number.setdefault(threads, len(self.threads))
        if k == len(self.threads):
            self.threads.append(threads)
        return k

    def _move(self, state: int, byte: int) -> tuple[int, tuple]:
        """A thread is (tree node of the token growing, token before it, tokens not put out); oldest first."""
        alive, ended = [], None
        child, token = self.child.get, self.token
        for node, last, path in self.threads[state]:
            node = child(node << 8 | byte)
            if node is None:
                continue
            alive.append((node, last, path))
            if ended is None:
                t = token[node]
                if t >= 0 and self.merges.meet(last, t):
                    ended = (0, t, (*path, t))
        if ended is None:
            raise ValueError("the vocabulary lacks a single byte")
        alive.append(ended)
        first = alive[0][2]
        shared = len(first)
        for _, _, p in alive:
            shared = min(shared, len(p))
            while p[:shared] != first[:shared]:
                shared -= 1
            if not shared:
                break
        if not shared:
            return self._state(tuple(alive)), ()
        return self._state(tuple((n, last, p[shared:]) for n, last, p in alive)), first[:shared]

    def encode(self, data: bytes) -> list[int]:
        state, out, moves = self.START, [], self.moves
        for b in data:
            move = moves.get(state << 8 | b)
            if move is None:
                if len(self.threads) > self.most:
                    # the table is made anew around the state reached
                    reached = self.threads[state]
                    self._empty()
                    state, moves = self._state(reached), self.moves
                move = moves[state << 8 | b] = self._move(state, b)
            state, put = move
            if put:
                out += put
        out += self.threads[state][-1][2]
        return out


# Well-formed UTF-8, first bytes (from, to) with the ranges of the bytes that must follow.
SEQUENCES = (
    (0x00, 0x7F, ()),
    (0xC2, 0xDF, ((0x80, 0xBF),)),
    (0xE0, 0xE0, ((0xA0, 0xBF), (0x80, 0xBF))),
    (0xE1, 0xEC, ((0x80, 0xBF), (0x80, 0xBF))),
    (0xED, 0xED, ((0x80, 0x9F), (0x80, 0xBF))),
    (0xEE, 0xEF, ((0x80, 0xBF), (0x80, 0xBF))),
    (0xF0, 0xF0, ((0x90, 0xBF), (0x80, 0xBF), (0x80, 0xBF))),
    (0xF1, 0xF3, ((0x80, 0xBF), (0x80, 0xBF), (0x80, 0xBF))),
    (0xF4, 0xF4, ((0x80, 0x8F), (0x80, 0xBF), (0x80, 0xBF))),
)


def utf8_states() -> tuple[list[list[int]], int]:
    """A row of next states for each state, and the state of no return.  State 0 stands between characters; any other
    is what may still follow."""
    number: dict[tuple, int] = {(): 0}
    for _, _, tail in SEQUENCES:
        for k in range(len(tail)):
            number.setdefault(tail[k:], len(number))
    broken = len(number)
    table = [[broken] * 256 for _ in range(broken + 1)]
    for lo, hi, tail in SEQUENCES:
        table[0][lo : hi + 1] = [number[tail]] * (hi + 1 - lo)
    for tail, state in number.items():
        if tail:
            (lo, hi), rest = tail[0], tail[1:]
            table[state][lo : hi + 1] = [number[rest]] * (hi + 1 - lo)
    return table, broken


class Utf8Stream:
    """Incremental decoding by the state machine: ``push`` returns the text of whole characters, ``close`` what the rest
    stands for.  Bytes that no character can have are replaced, as Python's decoder does.

    A character has four bytes at most, so only a tail that begins with the last byte that can begin one is run.
    """

    table, broken = utf8_states()

    def __init__(self):
        self.rest = b""

    def whole(self, data: bytes) -> int:
        """How many bytes stand before a character that is begun and not ended."""
        begin = next((k for k in range(len(data) - 1, max(-1, len(data) - 5), -1) if not 0x80 <= data[k] <= 0xBF), None)
        if begin is None:
            return len(data)
        state = 0
        for b in data[begin:]:
            state = self.table[state][b]
            if state in (0, self.broken):
                return len(data)
        return begin

    def push(self, data: bytes) -> str:
        data = self.rest + data
        n = self.whole(data)
        self.rest = data[n:]
        return data[:n].decode("utf-8", "replace")

    def close(self) -> str:
        out, self.rest = self.rest.decode("utf-8", "replace"), b""
        return out


#: A word that is one piece of the pattern after its space: Latin letters alone.
_PLAIN = re.compile("[A-Za-z\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u024f]+").fullmatch


class PieceCodec:
    """Texts to ids and back: cuts texts by the pattern, sends each distinct piece through the transducer once.

    Where single spaces and line feeds stand between visible characters, words are looked up whole, as the pattern never
    joins characters across such a space.  ``known`` has the ids of words after a space by the word, of a line's first word
    with the line feed, and of a text's first word after a carriage return; ``pieces`` those of other pieces.
    """

    def __init__(self, path: str, pattern: str, most_pieces: int = 1_000_000):
        import regex

        ranks = read_ranks(path)
        self.pattern = regex.compile(pattern)
        self.transducer = Transducer(ranks)
        self.tokens: list[bytes] = [b""] * (max(ranks.values()) + 1)
        for t, r in ranks.items():
            self.tokens[r] = t
        self.most = most_pieces
        self.known: dict[str, bytes] = {}
        self.pieces: dict[str, bytes] = {}

    @classmethod
    def of(cls, path: str, pattern: str) -> "PieceCodec":
        return worker_table("bpe_transducer", (path, pattern), lambda: cls(path, pattern))

    def _run(self, piece: str) -> bytes:
        ids = self.transducer.encode(piece.encode())
        return struct.pack(f"<{len(ids)}I", *ids)

    def _piece(self, piece: str) -> bytes:
        if piece[0] == " " and piece[1:] in self.known and _PLAIN(piece, 1):
            return self.known[piece[1:]]
        ids = self.pieces.get(piece)
        if ids is None:
            ids = self._run(piece)
            if len(piece) <= LONGEST_KEPT:
                self.pieces[piece] = ids
        return ids

    def _cut(self, text: str) -> bytes:
        return b"".join(map(self._piece, self.pattern.findall(text)))

    def _learn(self, words: set[str]) -> dict[str, bytes]:
        """Keeps the ids of new words; returns those of words too long to keep."""
        known, long = self.known, {}
        for w in words:
            if _PLAIN(w):
                ids = self._run(" " + w)
            else:
                ids = self._cut(w if w[0] == "\n" else w[1:] if w[0] == "\r" else " " + w)
            (known if len(w) <= LONGEST_KEPT else long)[w] = ids
        return long

    def encode_all(self, texts: list[str]) -> list[bytes]:
        """Ids as little-endian unsigned 32-bit integers."""
        if len(self.known) + len(self.pieces) > self.most:
            self.known, self.pieces = {}, {}
        cut: list[list[str] | None] = []
        wanted: set[str] = set()
        for text in texts:
            if not text or text[0] in " \n" or text[-1] in " \n" or "  " in text or " \n" in text or "\n " in text or "\n\n" in text or _OTHER.search(text):
                cut.append(None)
                continue
            words = text.replace("\n", " \n").split(" ")
            words[0] = "\r" + words[0]
            wanted.update(words)
            cut.append(words)
        wanted = wanted.difference(self.known)
        long = self._learn(wanted) if wanted else {}
        if long:
            get = lambda w: self.known[w] if w in self.known else long[w]
        else:
            get = self.known.__getitem__
        return [self._cut(t) if c is None else b"".join(map(get, c)) for t, c in zip(texts, cut)]

    def encode(self, text: str) -> bytes:
        return self.encode_all([text])[0]

    def stream(self, ids: bytes, slice_ids: int = 8192):
        """The text of ids, piece by piece of bounded size; a character cut by a slice comes whole with the next."""
        machine = Utf8Stream()
        for at in range(0, len(ids), 4 * slice_ids):
            numbers = np.frombuffer(ids[at : at + 4 * slice_ids], "<u4").tolist()
            yield machine.push(b"".join(map(self.tokens.__getitem__, numbers)))
        yield machine.close()

    def decode(self, ids: bytes) -> bytes:
        """The bytes of the decoded text."""
        return "".join(self.stream(ids)).encode()


def encode_decode(df: DataFrame, ranks: str, pattern: str, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, n_tokens, ids, decoded) of each row; ``decoded`` are the bytes its ids stand for."""

    def run(frames):
        import pyarrow as pa

        codec = PieceCodec.of(ranks, pattern)
        for frame in frames:
            keys, texts = frame.column(0), [t or "" for t in frame.column(1).to_pylist()]
            for begin, end in batches(texts):
                ids = codec.encode_all(texts[begin:end])
                back = [codec.decode(x) for x in ids]
                yield pa.RecordBatch.from_arrays(
                    [
                        keys.slice(begin, end - begin),
                        pa.array([len(x) // 4 for x in ids], pa.int64()),
                        pa.array(ids, pa.binary()),
                        pa.array(back, pa.binary()),
                    ],
                    ["doc_id", "n_tokens", "ids", "decoded"],
                )

    return df.select(df[key].cast("long").alias("doc_id"), df[text]).mapInArrow(in_worker("bpe_transducer", run), RESULT)
