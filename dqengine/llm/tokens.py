"""Byte-level BPE ids of whole texts by the ``tokenizers`` library, with each distinct word encoded once a worker.

The pre-tokenizer never joins characters across a space that has a visible character on one side, so such a text can
be cut before its spaces and the pieces' ids be put together again.  ``WordIds`` keeps the pieces' ids, in a table of
bounded size; pieces not in it go to the library many at a time, one space apart, and are told apart again by the one
token of each that begins with the space.  Texts with other white space, or runs of it, or with the string of an added
token, go to the library whole.
"""

from __future__ import annotations

import os
import re

import numpy as np

from .shared import worker_table

#: White space besides space and line feed.
_OTHER = re.compile("[\t\r\x0b\x0c\x1c-\x1f\x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000]")


_MARKS = ".,;:!?"
#: Words a worker keeps, some 160 bytes each: more spare time, fewer memory.
WORDS = 1_200_000


def byte_letters() -> dict[int, str]:
    """The printable character that byte-level vocabularies write for each byte."""
    own = [*range(33, 127), *range(161, 173), *range(174, 256)]
    others = (b for b in range(256) if b not in own)
    return {b: chr(b) for b in own} | {b: chr(256 + i) for i, b in enumerate(others)}


class WordIds:
    """Encoder of one vocabulary file.

    ``known`` has the ids of words as they stand after a space, or with their line feed before them.  It is kept in two
    generations of half of ``most``: when the young one is full it becomes the old one, from which words still
    in use are taken over; a text's first word stands after a carriage return there.  ``plain_text``: strings of added tokens in a text are ordinary text, not those tokens.
    """

    def __init__(self, path: str, most: int = WORDS, plain_text: bool = False):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.encode_special_tokens = plain_text
        added = [t.content for t in self.tokenizer.get_added_tokens_decoder().values() if not (plain_text and t.special)]
        self.added = re.compile("|".join(map(re.escape, added)) if added else r"(?!)")
        space = byte_letters()[32]
        ids = self.tokenizer.get_vocab(with_added_tokens=False)
        self.spaced = np.zeros(max(ids.values()) + 1, bool)
        self.spaced[[i for t, i in ids.items() if t[0] == space]] = True
        self.newline = ids[byte_letters()[10]]
        # a mark after a letter is a run of its own
        self.marks = dict(zip(_MARKS, self._library(list(_MARKS))))
        self.most = most
        self.known: dict[str, bytes] = {}
        self.old: dict[str, bytes] = {}

    @classmethod
    def of(cls, path: str, most: int = WORDS) -> "WordIds":
        return worker_table("tokens", (path, most), lambda: cls(path, most))

    def _library(self, texts: list[str]) -> list[bytes]:
        return [np.array(e.ids, "<u4").tobytes() for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]

    def _after(self, mark: str, words: list[str], together: int = 500) -> list[bytes]:
        """Ids of words with the mark, a space or a line feed, before each."""
        parts, out = [words[i : i + together] for i in range(0, len(words), together)], []
        for part, e in zip(parts, self.tokenizer.encode_batch_fast([mark + mark.join(p) for p in parts], add_special_tokens=False)):
            ids = np.array(e.ids, "<u4")
            begins = self.spaced[ids] if mark == " " else ids == self.newline
            at = (4 * np.flatnonzero(begins)).tolist()
            if len(at) != len(part):
                out += self._library([mark + w for w in part])
                continue
            raw = ids.tobytes()
            out += [raw[a:b] for a, b in zip(at, [*at[1:], len(raw)])]
        return out

    def _learn(self, words: set[str]) -> None:
        """Ids of words not known yet."""
        known, old, marks = self.known, self.old, self.marks
        if old:
            again = words & old.keys()
            known.update((w, old[w]) for w in again)
            words = words - again
        lines = [w for w in words if w[0] in "\n\r"]
        marked = [w for w in words if w[-1] in marks and w[-2:-1].isalpha() and w[0] not in "\n\r"]
        fresh = words.difference(lines, marked)
        fresh.update(w[:-1] for w in marked)
        fresh = [w for w in fresh if w not in known]
        known.update(zip(fresh, self._after(" ", fresh)))
        known.update((w, known[w[:-1]] + marks[w[-1]]) for w in marked)
        # a text's first word is as one after a line feed, without that
        known.update((w, ids if w[0] == "\n" else ids[4:]) for w, ids in zip(lines, self._after("\n", [w[1:] for w in lines])))

    def encode(self, texts: list[str]) -> list[bytes]:
        """Ids as little-endian unsigned 32-bit integers."""
        if len(self.known) > self.most // 2:
            self.old, self.known = self.known, {}
        cut: list[list[str] | None] = []
        wanted: set[str] = set()
        for t in texts:
            if not t or t[-1] in " \n" or t[0] in " \n" or "  " in t or " \n" in t or "\n " in t or "\n\n" in t or _OTHER.search(t) or self.added.search(t):
                cut.append(None)
                continue
            # a space goes with the word after it; the first word and the first of a line have none
            words = t.replace("\n", " \n").split(" ")
            words[0] = "\r" + words[0]
            wanted.update(words)
            cut.append(words)
        wanted = wanted.difference(self.known)
        if wanted:
            self._learn(wanted)
        get = self.known.__getitem__
        whole = iter(self._library([t for t, c in zip(texts, cut) if c is None and t]))
        return [b"".join(map(get, c)) if c is not None else next(whole) if t else b"" for t, c in zip(texts, cut)]


def batches(texts, most_chars: int = 200_000):
    """Slices of ``texts`` of bounded size together, small enough for a processor's cache."""
    begin, size = 0, 0
    for i, t in enumerate(texts):
        if i > begin and size + len(t) > most_chars:
            yield begin, i
            begin, size = i, 0
        size += len(t)
    if begin < len(texts):
        yield begin, len(texts)
