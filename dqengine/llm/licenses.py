"""Licence scans: an Aho-Corasick automaton over words, and licence expressions by operator precedence.

Texts are brought to lower case, marks become spaces, and one pass of the automaton over the words finds all notice
phrases and identifier tags.  The expression after a tag is parsed with two stacks (with binds before and, and before
or) and evaluated: which licences it names, and whether permissive ones alone can satisfy it.

Scores: 1 for a valid expression; else notices of weight w each leave (1 - w) of the doubt.

Defined cases: null and empty texts have no words and no label; repeated places count each; an expression that does
not parse, or names what is no licence, names nothing; a very long text is one pass; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame

from .shared import in_worker, worker_table

# Phrases of the base, then the scan's own; each with its label and weight.
BASE = {
    "gnu general public license": "gpl",
    "apache license": "apache",
    "cc by": "cc-by",
    "mit license": "mit",
}
OWN = {
    "gnu lesser general public license": ("lgpl", 0.8),
    "gnu affero general public license": ("agpl", 0.8),
    "gnu general public license version 2": ("gpl-2.0", 0.9),
    "gnu general public license version 3": ("gpl-3.0", 0.9),
    "apache license version 2 0": ("apache-2.0", 0.9),
    "mozilla public license": ("mpl", 0.8),
    "eclipse public license": ("epl", 0.8),
    "bsd license": ("bsd", 0.7),
    "2 clause bsd license": ("bsd-2-clause", 0.9),
    "3 clause bsd license": ("bsd-3-clause", 0.9),
    "isc license": ("isc", 0.7),
    "boost software license": ("bsl-1.0", 0.8),
    "creative commons attribution": ("cc-by", 0.7),
    "cc by nc": ("cc-by-nc", 0.8),
    "cc by sa": ("cc-by-sa", 0.8),
    "cc by nd": ("cc-by-nd", 0.8),
    "cc by nc sa": ("cc-by-nc-sa", 0.9),
    "cc by nc nd": ("cc-by-nc-nd", 0.9),
    "cc0 1 0": ("cc0-1.0", 0.8),
    "released into the public domain": ("public-domain", 0.8),
    "all rights reserved": ("all-rights-reserved", 0.5),
}
TAG = "spdx license identifier"
PERMISSIVE = {"mit", "apache-2.0", "bsd-2-clause", "bsd-3-clause", "isc", "bsl-1.0", "cc0-1.0", "cc-by-4.0", "unlicense", "zlib", "0bsd"}
# Families of licence identifiers, before their versions and variants.
FAMILIES = set(
    "0bsd aal afl agpl apache apsl artistic blueoak-1.0.0 bsd bsl bzip2 cc-by cc-by-nc cc-by-nd cc-by-sa cc-by-nc-nd cc-by-nc-sa cc0 cddl cecill cpl curl "
    "ecl efl epl eupl fsfap ftl gfdl gpl hpnd icu ijg imagemagick ipl isc json lgpl libpng libtiff lppl mit mit-0 mpl ms-pl ms-rl mulanpsl ncsa ncl "
    "odbl ofl oldap openssl osl pddl php postgresql psf python qpl ruby sgi-b sissl sleepycat sspl unicode unicode-dfs unlicense upl vim w3c watcom wtfpl "
    "x11 xfree86 zend zlib zpl".split()
)
_VERSION = re.compile(r"(?:-v?[0-9][0-9.]*[a-z]?\+?|-only|-or-later|-(?:no-)?clause|-clear|-patent|-lbnl|-modification|-igo|-invariants|-cmu|-advertising|-enna|-feh|\+)(?=-|$)")
BINDS = {"or": 1, "and": 2, "with": 3}
BASE_WEIGHT = 0.6

_TAG_LINE = re.compile(r"spdx-license-identifier\s*:?[ \t]*([^\r\n]*)", re.I)
_TERM = re.compile(r"\(|\)|[A-Za-z0-9][A-Za-z0-9.:+-]*")
_LOWER = bytes(c + 32 if 65 <= c <= 90 else c if c >= 128 or 48 <= c <= 57 or 97 <= c <= 122 else 32 for c in range(256))

RESULT = "doc_id long, n_words long, n_base long, first_word long, last_word long, base_labels string, labels string, score double, permissive boolean, spans array<struct<label:string,word:long>>"


def words_of(text: str) -> list[bytes]:
    return text.encode().translate(_LOWER).split()


def postfix(expression: str) -> list[str] | None:
    """The terms of a licence expression in postfix order; None if it does not parse.

    Terms end where a comment closer or other text makes no sense as a next term.
    """
    out: list[str] = []
    waiting: list[str] = []
    operand_next, depth = True, 0
    for term in (t.lower() for t in _TERM.findall(expression)):
        if term == "(" and operand_next:
            waiting.append(term)
            depth += 1
        elif term == ")" and not operand_next and depth:
            while waiting[-1] != "(":
                out.append(waiting.pop())
            waiting.pop()
            depth -= 1
        elif term in BINDS and not operand_next:
            while waiting and waiting[-1] != "(" and BINDS[waiting[-1]] >= BINDS[term]:
                out.append(waiting.pop())
            waiting.append(term)
            operand_next = True
        elif term not in BINDS and term not in "()" and operand_next:
            out.append(term)
            operand_next = False
        elif operand_next or depth:
            return None
        else:
            break
    if operand_next or depth:
        return None
    return out + waiting[::-1]


def is_licence(name: str) -> bool:
    """Whether a name is of a known family, whatever its version, or a reference to a licence of one's own."""
    name = name.lower()
    return name.startswith(("licenseref-", "documentref-")) or name in FAMILIES or _VERSION.sub("", name) in FAMILIES


def evaluate(expression: str) -> tuple[set[str], bool] | None:
    """(licences named, whether permissive ones can satisfy it); None for what does not parse or names something else."""
    terms = postfix(expression)
    if terms is None:
        return None
    values: list[tuple[set[str], bool, str]] = []
    for k, term in enumerate(terms):
        exempt = term not in BINDS and k + 1 < len(terms) and terms[k + 1] == "with"
        if term not in BINDS and not (is_licence(term) or exempt):
            return None
        if term not in BINDS:
            values.append(({term}, term in PERMISSIVE, term))
            continue
        (rn, rok, rid), (ln, lok, lid) = values.pop(), values.pop()
        if term == "with":
            if len(ln) != 1 or len(rn) != 1:
                return None
            name = f"{lid}-with-{rid}"
            values.append(({name}, lok, name))
        else:
            values.append((ln | rn, lok and rok if term == "and" else lok or rok, ""))
    names, ok, _ = values[0]
    return names, ok


class Scanner:
    def __init__(self):
        import ahocorasick

        self.automaton = ahocorasick.Automaton()
        marks: dict[str, list[tuple[str, float, bool]]] = {}
        for phrase, label in BASE.items():
            marks.setdefault(phrase, []).append((label, BASE_WEIGHT, True))
        for phrase, (label, weight) in OWN.items():
            marks.setdefault(phrase, []).append((label, weight, False))
        marks[TAG] = []
        for phrase, found in marks.items():
            self.automaton.add_word(f" {phrase} ", (phrase, found))
        self.automaton.make_automaton()

    def scan(self, text: str | None) -> dict:
        words = words_of(text or "")
        line = " " + b" ".join(words).decode() + " " if words else ""
        base, labels, spans, doubt, tagged = [], set(), [], 1.0, False
        at, before = 0, 0
        for end, (phrase, found) in self.automaton.iter(line):
            begin = end - len(phrase) - 1
            # ends only grow, begins may step back by less than a phrase
            if begin >= at:
                before += line.count(" ", at, begin)
                at, word = begin, before
            else:
                word = before - line.count(" ", begin, at)
            tagged |= phrase == TAG
            for label, weight, is_base in found:
                spans.append((label, word))
                labels.add(label)
                doubt *= 1 - weight
                if is_base:
                    base.append((word, label))
        permissive = None
        if tagged:
            for m in _TAG_LINE.finditer(text):
                value = evaluate(m[1])
                if value:
                    labels |= value[0]
                    permissive = value[1] if permissive is None else permissive and value[1]
                    doubt = 0.0
        return {
            "n_words": len(words),
            "n_base": len(base),
            "first_word": min((w for w, _ in base), default=None),
            "last_word": max((w for w, _ in base), default=None),
            "base_labels": ",".join(sorted({x for _, x in base})),
            "labels": ",".join(sorted(labels)),
            "score": 1.0 - doubt,
            "permissive": permissive,
            "spans": [{"label": a, "word": w} for a, w in spans],
        }


def scan_licenses(df: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """One row a document: see ``RESULT``."""

    def scan(frames):
        import pyarrow as pa

        scanner = worker_table("licenses", "scanner", Scanner)
        for frame in frames:
            rows = [scanner.scan(t) | {"doc_id": k} for k, t in zip(frame.column(0).to_pylist(), frame.column(1).to_pylist())]
            yield pa.RecordBatch.from_pylist(rows, schema=_arrow())

    return df.select(df[key].cast("long").alias("doc_id"), df[text]).mapInArrow(in_worker("licenses", scan), RESULT)


def _arrow():
    import pyarrow as pa

    return pa.schema(
        [("doc_id", pa.int64()), ("n_words", pa.int64()), ("n_base", pa.int64()), ("first_word", pa.int64()), ("last_word", pa.int64())]
        + [("base_labels", pa.string()), ("labels", pa.string()), ("score", pa.float64()), ("permissive", pa.bool_())]
        + [("spans", pa.list_(pa.struct([("label", pa.string()), ("word", pa.int64())])))]
    )
