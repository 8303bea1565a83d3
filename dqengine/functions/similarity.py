"""Similarity metrics as columns, their lossless filters, and the registry that queries name them by."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column
from pyspark.sql import functions as F

Metric = Callable[[Column, Column], Column]


def _percent(theta: float) -> int:
    return round(theta * 100)


def lev_sim(a: Column, b: Column) -> Column:
    """1 - distance / longer length; two empty strings are equal."""
    longer = F.greatest(F.length(a), F.length(b))
    return F.when(longer == 0, 1.0).otherwise(1 - F.levenshtein(a, b) / longer)


def lev_match(a: Column, b: Column, theta: float, strict: bool = True) -> Column:
    """Whether the edit similarity is above ``theta``.  In whole numbers: 100 d < (100 - 100 theta) longer.

    The length filter costs no distance; the distance itself stops at the largest that can match.
    """
    slack = 100 - _percent(theta)
    longer = F.greatest(F.length(a), F.length(b))
    room = longer * slack
    apart = F.abs(F.length(a) - F.length(b)) * 100
    # levenshtein with a bound returns -1 beyond it; the bound must be a constant, so it is applied by comparison
    d = F.levenshtein(a, b) * 100
    if strict:
        return (apart < room) & (d < room)
    return (apart <= room) & (d <= room)


def grams(x: Column, q: int) -> Column:
    """Different q-grams of a string; a shorter string stands for itself."""
    n = F.length(x)
    every = F.transform(F.sequence(F.lit(1), F.greatest(n - q + 1, F.lit(1))), lambda i: F.substring(x, i, F.lit(q)))
    return F.when(n < q, F.array(x)).otherwise(F.array_distinct(every))


def words(x: Column) -> Column:
    return F.array_distinct(F.array_remove(F.split(F.lower(x), r"\s+"), ""))


def jaccard(a: Column, b: Column) -> Column:
    """Of two arrays taken as sets; two empty ones are equal."""
    union = F.size(F.array_union(a, b))
    return F.when(union == 0, 1.0).otherwise(F.size(F.array_intersect(a, b)) / union)


def euclidean(a: Column, b: Column) -> Column:
    squares = F.zip_with(a, b, lambda x, y: (x.cast("double") - y.cast("double")) * (x.cast("double") - y.cast("double")))
    return F.sqrt(F.aggregate(squares, F.lit(0.0), lambda s, x: s + x))


def euclid_sim(a: Column, b: Column) -> Column:
    return 1 / (1 + euclidean(a, b))


def cosine(a: Column, b: Column) -> Column:
    def dot(x, y):
        return F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q.cast("double")), F.lit(0.0), lambda s, v: s + v)

    return dot(a, b) / F.sqrt(dot(a, a) * dot(b, b))


def hamming_sim(a: Column, b: Column) -> Column:
    """Share of equal places; strings of different length are compared up to the shorter."""
    n = F.greatest(F.length(a), F.length(b))
    same = F.aggregate(F.zip_with(F.split(a, ""), F.split(b, ""), lambda x, y: F.when(x == y, 1).otherwise(0)), F.lit(0), lambda s, v: s + F.coalesce(v, F.lit(0)))
    return F.when(n == 0, 1.0).otherwise(same / n)


def soundex_sim(a: Column, b: Column) -> Column:
    return F.when(F.soundex(a) == F.soundex(b), 1.0).otherwise(0.0)


def exact(a: Column, b: Column) -> Column:
    return F.when(a.eqNullSafe(b), 1.0).otherwise(0.0)


_METRICS: dict[str, Metric] = {
    "lev": lev_sim,
    "levenshtein": lev_sim,
    "ld": lev_sim,
    "jaccard": lambda a, b: jaccard(words(a), words(b)),
    "jaccard_grams": lambda a, b: jaccard(grams(a, 3), grams(b, 3)),
    "euclidean": euclid_sim,
    "cosine": cosine,
    "hamming": hamming_sim,
    "soundex": soundex_sim,
    "exact": exact,
}


def register_metric(name: str, fn: Metric) -> None:
    _METRICS[name.lower()] = fn


def metric(name: str) -> Metric:
    if name.lower() not in _METRICS:
        raise ValueError(f"no metric {name}")
    return _METRICS[name.lower()]


def matches(name: str, a: Column, b: Column, theta: float, strict: bool = True) -> Column:
    if name.lower() in ("lev", "levenshtein", "ld"):
        return lev_match(a, b, theta, strict)
    value = metric(name)(a, b)
    return value > theta if strict else value >= theta


def record_text(columns: list[str], side: str = "", mode: str = "concat") -> Column:
    """Several attributes as one text."""
    cols = [F.col(f"{side}.{c}" if side else c).cast("string") for c in columns]
    return cols[0] if len(cols) == 1 else F.concat_ws("|", *cols)


def record_sim(columns: list[str], left: str, right: str, name: str = "lev", mode: str = "concat") -> Column:
    """Similarity of records: of the joined attributes, or the mean over attributes."""
    if mode == "concat":
        return metric(name)(record_text(columns, left), record_text(columns, right))
    sims = [metric(name)(F.col(f"{left}.{c}").cast("string"), F.col(f"{right}.{c}").cast("string")) for c in columns]
    total = sims[0]
    for s in sims[1:]:
        total = total + s
    return total / len(sims)
