"""Cleaning clauses as comprehensions, run through calculus and algebra.

Attributes and computed expressions of the clauses become columns of one input, so that fields suffice in the terms and
equal expressions of different clauses are one field.  Each clause is a comprehension over groups of the grouping
monoid: by a record of fields, or by each key that a blocking operator gives a value.  All clauses of a statement are
normalised, translated and optimised together: those that group by the same key share one grouping.

A clause's comprehension yields records with ``entity`` (one, or the two of a pair); the statement's result folds them
by entity, which equals full outer joins of the clauses' results.
"""

from __future__ import annotations

import re
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.similarity import matches, record_text
from ..operators import blocking
from . import algebra as A
from . import comprehension as C

ROWS = "rows"


def _fld(var: str, name: str) -> C.Field:
    return C.Field(C.Var(var), name)


def _group(key: C.Term, item: C.Term, *quals) -> C.Comp:
    return C.Comp("group", C.Record((("key", key), ("item", item))), quals)


@dataclass
class Statement:
    """Columns, tables and functions that the clauses' comprehensions refer to."""

    entity: str
    columns: dict[str, Column] = field(default_factory=dict)
    names: dict[str, str] = field(default_factory=dict)
    tables: dict[str, DataFrame] = field(default_factory=dict)
    functions: dict[str, Callable] = field(default_factory=dict)

    def column(self, text: str, made: Column | None = None) -> str:
        """The column of the rows that holds an expression."""
        key = re.sub(r"\s+", " ", text.strip())
        if key not in self.names:
            self.names[key] = name = f"x{len(self.names)}"
            self.columns[name] = F.expr(text) if made is None else made
        return self.names[key]

    def rows(self, df: DataFrame) -> DataFrame:
        return df.select(F.col(self.entity).alias("entity"), *[c.alias(n) for n, c in self.columns.items()])

    def call(self, name: str, fn: Callable) -> str:
        self.functions[name] = fn
        return name


def _present(*fields: C.Term) -> list[C.Pred]:
    return [C.Pred(C.Call("isnotnull", (f,))) for f in fields]


def _by_fields(names: list[str]) -> C.Comp:
    """Rows grouped by columns; rows without a value are in no group."""
    parts = [_fld("d", n) for n in names]
    key = C.Record(tuple((f"k{i}", p) for i, p in enumerate(parts)))
    return _group(key, C.Var("d"), C.Gen("d", C.Table(ROWS)), *_present(*parts))


def dependency(st: Statement, lhs: list[str], rhs: list[str]) -> C.Comp:
    """Rows of the groups of equal left side with more than one different right side."""
    groups = _by_fields([st.column(e) for e in lhs])
    if len(rhs) == 1:
        right = st.column(rhs[0])
    else:
        parts = [F.expr(e) for e in rhs]
        whole = parts[0].isNotNull()
        for p in parts[1:]:
            whole = whole & p.isNotNull()
        right = st.column("right: " + ", ".join(rhs), F.when(whole, F.struct(*[p.alias(f"r{i}") for i, p in enumerate(parts)])))
    values = C.Comp("set", _fld("q", right), (C.Gen("q", _fld("g", "partition")), *_present(_fld("q", right))))
    several = C.Op(">", C.Call("size", (values,)), C.Const(1))
    return C.Comp("bag", C.Record((("entity", _fld("p", "entity")),)), (C.Gen("g", groups), C.Pred(several), C.Gen("p", _fld("g", "partition"))))


def _key_call(st: Statement, op: str, params: list, centers: list[str] | None) -> str:
    label = f"{op}({', '.join(map(str, params))})"
    if op == "kmeans":
        delta = int(params[1]) if len(params) > 1 else 0
        return st.call(label, lambda v: blocking.nearest_centers(v, centers, delta))
    make = blocking.keys_of(op)
    if make is None:
        raise ValueError(f"{op} has no keys of a single value")
    return st.call(label, lambda v: make(v, *params))


def _similar(metric: str, theta: float) -> Callable:
    """A test of two texts; edit similarity says so, for plans that have a way of their own for it."""
    def near(a: Column, b: Column) -> Column:
        return matches(metric, a, b, theta, True)

    if metric.lower() in ("lev", "levenshtein", "ld"):
        near.edit = (theta, True)
    return near


def duplicates(st: Statement, attrs: list[str], metric: str, theta: float, by: list[str] | None = None, on: str = "", op: str = "", params: list = (), centers: list[str] | None = None) -> C.Comp:
    """Pairs of rows that share a group and are similar; the smaller entity first."""
    text = st.column("text: " + ", ".join(attrs), record_text(attrs))
    if by:
        groups = _by_fields([st.column(e) for e in by])
    else:
        value = _fld("d", st.column(on))
        call = C.Call(_key_call(st, op, list(params), centers), (value,))
        groups = _group(C.Var("k"), C.Var("d"), C.Gen("d", C.Table(ROWS)), *_present(value), C.Gen("k", call))
    near = st.call(f"{metric} > {theta}", _similar(metric, theta))
    a, b, over = C.Var("a"), C.Var("b"), _fld("g", "partition")
    tests = [C.Pred(C.Op(">", _fld("g", "count"), C.Const(1))), C.Gen("a", over), C.Gen("b", over)]
    tests += [C.Pred(C.Op("<", C.Field(a, "entity"), C.Field(b, "entity"))), C.Pred(C.Call(near, (C.Field(a, text), C.Field(b, text))))]
    head = C.Record((("entity", C.Field(a, "entity")), ("other", C.Field(b, "entity"))))
    return C.Comp("set", head, (C.Gen("g", groups), *tests))


def suggestions(st: Statement, term: str, dictionary: str, entry: str, metric: str, theta: float, op: str, params: list, centers: list[str] | None = None) -> C.Comp:
    """Different terms outside the dictionary with the entries that share a key and are similar."""
    own, known = st.column(term), C.Table(dictionary)
    valid = C.Exists(C.Comp("bag", C.Const(1), (C.Gen("v", known), C.Pred(C.Op("=", _fld("v", entry), _fld("t", own))))))
    wrong = C.Comp("set", _fld("t", own), (C.Gen("t", C.Table(ROWS)), *_present(_fld("t", own)), C.Pred(C.Not(valid))))
    keys = _key_call(st, op, list(params), centers)
    left = _group(C.Var("k"), C.Var("x"), C.Gen("x", wrong), C.Gen("k", C.Call(keys, (C.Var("x"),))))
    entries = C.Comp("set", _fld("e", entry), (C.Gen("e", known), *_present(_fld("e", entry))))
    right = _group(C.Var("l"), C.Var("y"), C.Gen("y", entries), C.Gen("l", C.Call(keys, (C.Var("y"),))))
    near = st.call(f"{metric} > {theta}", lambda a, b: matches(metric, a, b, theta, True))
    quals = (
        C.Gen("g", left), C.Gen("h", right), C.Pred(C.Op("=", _fld("g", "key"), _fld("h", "key"))),
        C.Gen("a", _fld("g", "partition")), C.Gen("b", _fld("h", "partition")), C.Pred(C.Call(near, (C.Var("a"), C.Var("b")))),
    )
    return C.Comp("set", C.Record((("term", C.Var("a")), ("suggestion", C.Var("b")))), quals)


def terms(st: Statement, term: str, *rest, **options) -> C.Comp:
    """Rows whose term has a suggestion."""
    found = suggestions(st, term, *rest, **options)
    some = C.Exists(C.Comp("bag", C.Const(1), (C.Gen("s", found), C.Pred(C.Op("=", _fld("s", "term"), _fld("p", st.column(term)))))))
    return C.Comp("bag", C.Record((("entity", _fld("p", "entity")),)), (C.Gen("p", C.Table(ROWS)), C.Pred(some)))


def denial(st: Statement, predicates) -> C.Comp | None:
    """First tuples of the pairs that meet all predicates; None if a side mixes both tuples."""
    def side(text: str) -> C.Term | None:
        who = set(re.findall(r"\b(t[12])\.", text))
        if len(who) > 1:
            return None
        return _fld(who.pop(), st.column(re.sub(r"\bt[12]\.", "", text))) if who else _fld("t1", st.column(text))

    tests = []
    for p in predicates:
        a, b = side(p.left), side(p.right)
        if a is None or b is None or p.op == "<=>":
            return None
        tests.append(C.Pred(C.Op({"!=": "<>"}.get(p.op, p.op), a, b)))
    quals = (C.Gen("t1", C.Table(ROWS)), C.Gen("t2", C.Table(ROWS)), *tests)
    return C.Comp("set", C.Record((("entity", _fld("t1", "entity")),)), quals)


def run(st: Statement, df: DataFrame, comps: dict[str, C.Comp]) -> dict[str, DataFrame]:
    """The records of each clause."""
    tables = {ROWS: st.rows(df), **st.tables}
    found = A.run_all(list(comps.values()), tables, st.functions)
    return {n: f.select("value.*") for n, f in zip(comps, found)}


def run_tagged(st: Statement, df: DataFrame, comps: dict[str, C.Comp]) -> list[DataFrame]:
    """(entity, check) of all clauses.  Clauses that test groups of one grouping flag its rows in one pass."""
    plans, shared = A.plan_all(list(comps.values()))
    ctx = A.Context({ROWS: st.rows(df), **st.tables}, st.functions, needs=A.used_fields(plans), shared=shared, results=A.used_fields(plans, False))
    out, tests = [], {}
    for name, plan in zip(comps, plans):
        match plan:
            case A.Reduce(A.Select(A.Group() as group, test), "bag", head):
                tests.setdefault((group, head), []).append((name, test))
            case _:
                out.append(tagged(name, A.frame(plan, ctx).select("value.*")))
    for (group, head), named in tests.items():
        broken = F.array_compact(F.array(*[F.when(A.column(t, ctx), F.lit(n)) for n, t in named]))
        out.append(A.frame(group, ctx).select(A.column(head, ctx)["entity"].alias("entity"), F.explode(broken).alias("check")))
    return out


def tagged(name: str, found: DataFrame) -> DataFrame:
    """(entity, check): both sides of pairs."""
    sides = F.explode(F.array("entity", "other")) if "other" in found.columns else F.col("entity")
    return found.select(sides.alias("entity"), F.lit(name).alias("check"))
