"""Monoids: a zero, a unit and an associative merge, each with the Spark aggregate that computes it.

The Python forms serve the interpreter and the law tests; plans use ``spark``.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Monoid:
    name: str
    zero: object
    unit: Callable
    merge: Callable
    commutative: bool = True
    idempotent: bool = False
    collection: bool = False
    spark: Callable[[Column], Column] | None = None

    def fold(self, items) -> object:
        return reduce(self.merge, (self.unit(x) for x in items), self.zero)


def _freeze(x):
    if isinstance(x, dict):
        return tuple(sorted((k, _freeze(v)) for k, v in x.items()))
    if isinstance(x, (list, tuple)):
        return tuple(_freeze(v) for v in x)
    return x


def _bag_merge(a, b):
    return sorted((*a, *b), key=repr)


def _group_merge(inner: Monoid):
    def merge(a, b):
        out = dict(a)
        for k, v in b.items():
            out[k] = inner.merge(out[k], v) if k in out else v
        return out

    return merge


SUM = Monoid("sum", 0, lambda x: x, lambda a, b: a + b, spark=lambda c: F.coalesce(F.sum(c), F.lit(0)))
PRODUCT = Monoid("product", 1, lambda x: x, lambda a, b: a * b, spark=lambda c: F.coalesce(F.product(c), F.lit(1.0)))
COUNT = Monoid("count", 0, lambda x: 1, lambda a, b: a + b, spark=lambda c: F.count(F.lit(1)))
#: Over numbers that are not negative, as its zero is 0.
MAX = Monoid("max", 0, lambda x: x, max, idempotent=True, spark=lambda c: F.greatest(F.coalesce(F.max(c), F.lit(0)), F.lit(0)))
MIN = Monoid("min", float("inf"), lambda x: x, min, idempotent=True, spark=lambda c: F.min(c))
#: Ends of any ordered values; null is no value and the zero.
LEAST = Monoid("least", None, lambda x: x, lambda a, b: b if a is None else a if b is None else min(a, b), idempotent=True, spark=lambda c: F.min(c))
GREATEST = Monoid("greatest", None, lambda x: x, lambda a, b: b if a is None else a if b is None else max(a, b), idempotent=True, spark=lambda c: F.max(c))
#: Of (distance, value) pairs the nearest; equal distances take the smaller value.
MIN_BY = Monoid("min_by", (float("inf"), None), lambda x: x, lambda a, b: a if b[1] is None or (a[1] is not None and a <= b) else b, idempotent=True, spark=lambda c: F.min(c))
AVG = Monoid("avg", (0, 0), lambda x: (x, 1), lambda a, b: (a[0] + b[0], a[1] + b[1]), spark=lambda c: F.avg(c))
ALL = Monoid("all", True, lambda x: x, lambda a, b: a and b, idempotent=True, spark=lambda c: F.coalesce(F.bool_and(c), F.lit(True)))
SOME = Monoid("some", False, lambda x: x, lambda a, b: a or b, idempotent=True, spark=lambda c: F.coalesce(F.bool_or(c), F.lit(False)))
BAG = Monoid("bag", (), lambda x: (x,), lambda a, b: tuple(_bag_merge(a, b)), collection=True, spark=lambda c: F.collect_list(c))
SET = Monoid("set", frozenset(), lambda x: frozenset([_freeze(x)]), lambda a, b: a | b, idempotent=True, collection=True, spark=lambda c: F.collect_set(c))
LIST = Monoid("list", (), lambda x: (x,), lambda a, b: (*a, *b), commutative=False, collection=True, spark=lambda c: F.collect_list(c))
#: Of (place, value) pairs the values in order of place: what makes an appended list independent of partitions.
ORDERED = Monoid(
    "ordered", (), lambda x: (tuple(x),), lambda a, b: tuple(sorted((*a, *b), key=repr)), collection=True,
    spark=lambda c: F.transform(F.array_sort(F.collect_list(c)), lambda x: x["value"]),
)
VECTOR = Monoid("vector", (), lambda x: tuple(x), lambda a, b: tuple(x + y for x, y in zip(a, b)) if a and b else a or b, spark=None)
COMPOSE = Monoid("compose", lambda s: s, lambda f: f, lambda f, g: lambda s: g(f(s)), commutative=False)

def _group_unit(r):
    return {_freeze(r["key"]): (r["item"],)}


#: The grouping monoid over (key, item) records: groups of equal keys put their items together.
GROUP = Monoid("group", {}, _group_unit, lambda a, b: {k: (*a.get(k, ()), *b.get(k, ())) for k in (*a, *(x for x in b if x not in a))}, collection=True)

MONOIDS = {m.name: m for m in (GROUP, LEAST, GREATEST, SUM, PRODUCT, COUNT, MAX, MIN, MIN_BY, AVG, ALL, SOME, BAG, SET, LIST, VECTOR, COMPOSE)}


def grouping(key: Callable, inner: Monoid = SET) -> Monoid:
    """The grouping monoid: ``key`` gives an element's keys (one, or several for overlapping groups); groups merge by key."""

    def unit(x):
        return {k: inner.unit(x) for k in key(x)}

    return Monoid(f"group_{inner.name}", {}, unit, _group_merge(inner), inner.commutative, inner.idempotent, True)


def exact_key(fn: Callable) -> Callable:
    return lambda x: [fn(x)]


def token_keys(q: int) -> Callable:
    return lambda s: list(dict.fromkeys(s[i : i + q] for i in range(max(1, len(s) - q + 1))))


def center_keys(centers: list[str], distance: Callable, delta: int = 0) -> Callable:
    def keys(s):
        far = [(distance(s, c), c) for c in centers]
        least = min(d for d, _ in far)
        return [c for d, c in far if d <= least + delta]

    return keys


def iterate(n: int, step: Callable, state):
    """The iteration monoid as sugar: n comprehensions that hand on a state."""
    for _ in range(n):
        state = step(state)
    return state
