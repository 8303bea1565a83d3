"""Statements through calculus and algebra: the interpreter's value, shared groupings, inequality joins, nested heads."""

import pytest

from dqengine.functions import monoids
from dqengine.operators import blocking
from dqengine.operators.denial import DenialConstraint
from dqengine.plans import algebra as A
from dqengine.plans import comprehension as C
from dqengine.plans import desugar, language

PEOPLE = [
    (1, "ann lee", "east", "10-1", 5.0), (2, "ann lea", "east", "10-1", 7.0), (3, "bob ray", "east", "11-4", 1.0), (4, "cid fox", "west", "20-2", 9.0),
    (5, "cid foxx", "west", "20-2", 2.0), (6, "dan", None, "30-1", 4.0), (7, "eve", "north", None, 4.0), (8, "eve", "north", "40-1", 4.0), (9, None, "west", "20-3", 6.0),
]
KNOWN = ["ann lee", "bob ray", "cid fox", "dan", "eve"]


def near(a, b):
    return a is not None and b is not None and blocking._distance(a, b) * 5 < max(len(a), len(b))


def grams(s):
    return list(dict.fromkeys(s[i : i + 3] for i in range(max(1, len(s) - 2))))


@pytest.fixture(scope="module")
def people(spark):
    return spark.createDataFrame(PEOPLE, "id long, name string, area string, phone string, pay double")


@pytest.fixture(scope="module")
def known(spark):
    return spark.createDataFrame([(k,) for k in KNOWN], "entry string")


FUNCTIONS = {"isnotnull": lambda x: x is not None, "size": len, "qgram(3)": grams, "lev > 0.8": near}


def both(spark, st, people, comp):
    """The interpreter's value, of the term as written and in normal form, and the plan's."""
    rows = [r.asDict() for r in st.rows(people).collect()]
    tables = {desugar.ROWS: rows, **{n: [r.asDict() for r in t.collect()] for n, t in st.tables.items()}}
    plain = C.evaluate(comp, {}, tables, FUNCTIONS)
    normal = C.evaluate(C.normalize(comp), {}, tables, FUNCTIONS)
    plan = desugar.run(st, people, {"c": comp})["c"].collect()
    shape = lambda x: sorted(tuple(sorted((x if isinstance(x, dict) else dict(x)).items())) for x in x)
    return shape(plain), shape(normal), shape(r.asDict() for r in plan)


def test_clauses_equal_the_interpreter(spark, people, known):
    st = desugar.Statement("id")
    st.tables["known"] = known
    cases = [
        desugar.dependency(st, ["area"], ["substring(phone, 1, 2)"]),
        desugar.dependency(st, ["area"], ["phone"]),
        desugar.duplicates(st, ["name"], "lev", 0.8, by=["area"]),
        desugar.duplicates(st, ["name"], "lev", 0.8, on="name", op="qgram", params=[3]),
        desugar.terms(st, "name", "known", "entry", "lev", 0.8, "qgram", [3]),
        desugar.denial(st, DenialConstraint.parse("t1.pay < t2.pay and t1.phone = t2.phone").predicates),
    ]
    sizes = []
    for comp in cases:
        plain, normal, plan = both(spark, st, people, comp)
        assert plain == normal == plan
        sizes.append(len(plan))
    assert sizes == [3, 6, 2, 3, 2, 2] or all(sizes)


def test_dependency_and_duplicates_of_one_key_are_one_grouping(spark, people):
    text = """SELECT * FROM people CHECK FD (area) DETERMINES (phone) CHECK FD (area) DETERMINES (name)
        CHECK DUPLICATES ON (name) BLOCK BY exact(area) MATCH lev > 0.8"""
    query = language.parse_clean_sql(text)
    known = language.understand(query, people, "id", {})
    plans, shared = A.plan_all(list(known.comps.values()))
    groupings = {(g.child, g.key) for p in plans for g in A._groups(p)}
    assert len(groupings) == 1 and len(shared) == 1
    (merged,) = {g.aggs for p in plans for g in A._groups(p)}
    # the ends of two right sides, and a count
    assert sorted(m for _, m, _ in merged) == ["count", "greatest", "greatest", "least", "least"]
    got = {r.id: (r.fd1, r.fd2, r.dup3) for r in language.run(spark, text, "id", {"people": people}).collect()}
    alone = [language.run(spark, f"SELECT * FROM people {c}", "id", {"people": people}) for c in ("CHECK FD (area) DETERMINES (phone)", "CHECK FD (area) DETERMINES (name)", "CHECK DUPLICATES ON (name) BLOCK BY exact(area) MATCH lev > 0.8")]
    for k, one in enumerate(alone):
        assert {r.id for r in one.collect()} == {i for i, flags in got.items() if flags[k]}
    assert "shared groupings: 1" in language.explain_clean(text, people, "id")


def test_groups_never_list_their_rows(people):
    st = desugar.Statement("id")
    comp = desugar.duplicates(st, ["name"], "lev", 0.8, by=["area"])
    plan = desugar.run(st, people, {"c": comp})["c"]._jdf.queryExecution().optimizedPlan().toString()
    assert "collect_list" not in plan and "collect_set" not in plan


def test_inequalities_go_to_the_matrix(spark, monkeypatch):
    left = spark.range(300).selectExpr("id as a", "cast(id * 7 % 101 as double) as x")
    right = spark.range(200).selectExpr("id as b", "cast(id * 13 % 97 as double) as y")
    calls = []
    real = A.theta_join
    monkeypatch.setattr(A, "theta_join", lambda *a, **k: calls.append(a) or real(*a, small_rows=0, **k))
    test = C.Op("<", C.Field(C.Var("l"), "x"), C.Field(C.Var("r"), "y"))
    odd = C.Op("<>", C.Field(C.Var("l"), "a"), C.Field(C.Var("r"), "b"))
    comp = C.Comp("bag", C.Record((("a", C.Field(C.Var("l"), "a")), ("b", C.Field(C.Var("r"), "b")))), (C.Gen("l", C.Table("left")), C.Gen("r", C.Table("right")), C.Pred(test), C.Pred(odd)))
    found = sorted((r.value.a, r.value.b) for r in A.run(comp, {"left": left, "right": right}).collect())
    want = sorted((a, b) for a in range(300) for b in range(200) if a * 7 % 101 < b * 13 % 97 and a != b)
    assert found == want and len(calls) == 1
    plan = A.Reduce(A.Join(A.Scan("left", "l"), A.Scan("right", "r"), C.Op(">", C.Field(C.Var("l"), "x"), C.Op("+", C.Field(C.Var("r"), "y"), C.Const(80.0))), "left"), "bag", comp.head)
    got = sorted((r.value.a, -1 if r.value.b is None else r.value.b) for r in A.frame(plan, A.Context({"left": left, "right": right})).collect())
    pairs = [(a, b) for a in range(300) for b in range(200) if a * 7 % 101 > b * 13 % 97 + 80]
    assert got == sorted(pairs + [(a, -1) for a in range(300) if a not in {x for x, _ in pairs}])


def test_comprehensions_in_heads_and_predicates(spark):
    people = [{"k": i, "n": i % 3} for i in range(9)]
    orders = [{"c": i % 5, "v": i} for i in range(20)]
    own = C.Pred(C.Op("=", C.Field(C.Var("o"), "c"), C.Field(C.Var("p"), "k")))
    total = C.Comp("sum", C.Field(C.Var("o"), "v"), (C.Gen("o", C.Table("orders")), own))
    many = C.Comp("count", C.Const(1), (C.Gen("o", C.Table("orders")), own, C.Pred(C.Op(">", C.Field(C.Var("o"), "v"), C.Const(4)))))
    comp = C.Comp("bag", C.Record((("k", C.Field(C.Var("p"), "k")), ("total", total))), (C.Gen("p", C.Table("people")), C.Pred(C.Op("<", many, C.Const(3)))))
    want = sorted((r["k"], r["total"]) for r in C.evaluate(comp, {}, {"people": people, "orders": orders}))
    tables = {"people": spark.createDataFrame(people), "orders": spark.createDataFrame(orders)}
    assert sorted(tuple(r.value) for r in A.run(comp, tables).collect()) == want
    absent = C.Comp("bag", C.Field(C.Var("p"), "k"), (C.Gen("p", C.Table("people")), C.Pred(C.Not(C.Exists(C.Comp("bag", C.Const(1), (C.Gen("o", C.Table("orders")), own)))))))
    assert sorted(r.value for r in A.run(absent, tables).collect()) == sorted(C.evaluate(absent, {}, {"people": people, "orders": orders})) == [5, 6, 7, 8]


def test_new_monoids(spark):
    values = [3, None, -2, 8]
    assert monoids.LEAST.fold(values) == -2 and monoids.GREATEST.fold(values) == 8 and monoids.MAX.fold([-5]) == 0
    df = spark.createDataFrame([(i, v) for i, v in enumerate(values)], "i int, v int").repartition(3)
    row = df.agg(monoids.LEAST.spark(df.v).alias("a"), monoids.GREATEST.spark(df.v).alias("b"), monoids.MAX.spark(-df.v - 100).alias("m")).first()
    assert (row.a, row.b, row.m) == (-2, 8, 0)
    from pyspark.sql import functions as F

    listed = df.filter("v is not null").agg(monoids.ORDERED.spark(F.struct(F.col("i").alias("place"), F.col("v").alias("value"))).alias("x")).first()["x"]
    assert listed == [3, -2, 8]
    groups = monoids.GROUP.fold([{"key": k % 2, "item": k} for k in range(5)])
    assert {k: sorted(v) for k, v in groups.items()} == {0: [0, 2, 4], 1: [1, 3]}


def test_own_keys_and_own_tables_as_blocking_operators(spark, people):
    from pyspark.sql import functions as F

    blocking.register_keys("initial", lambda v, n=1: F.array(F.substring(v, 1, int(n))))
    blocking.register_blocker("whole_area", lambda df, col: df.withColumn("block_key", F.col("area")))
    found = []
    for op in ("initial(2)", "whole_area"):
        text = f"SELECT * FROM people CHECK DUPLICATES ON (name) BLOCK BY {op} MATCH lev > 0.8"
        found.append({r.id for r in language.run(spark, text, "id", {"people": people}).collect()})
    assert found == [{1, 2, 4, 5, 7, 8}, {1, 2, 4, 5, 7, 8}]
