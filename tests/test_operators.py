"""Operators on hand-made rows, equality of methods, plan shapes, and trends."""

import random

import pytest
from pyspark.sql import functions as F

from dqengine import registry
from dqengine.functions import similarity as S
from dqengine.operators import baselines as B
from dqengine.operators import blocking as K
from dqengine.operators import measures as E
from dqengine.operators import pairs as P
from dqengine.operators import theta as T
from dqengine.operators import transforms as X
from dqengine.operators.denial import DenialConstraint, check_dc, exists_violation, order_violators
from dqengine.operators.dependency import check_cfd, check_fd, holds, two_level
from dqengine.operators.duplicates import dedup
from dqengine.operators.terms import apply_repairs, comparisons, kmeans_block, validate_terms
from dqengine.operators.unified import FD, Dedup, clean, separate_outer_joins, standalone
from dqengine.sources.tables import load


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


def rows(df):
    return sorted(map(tuple, df.collect()), key=repr)


def test_dependency_and_nulls(spark):
    df = spark.createDataFrame([("a", 1), ("a", 2), ("b", 3), ("b", 3), (None, 4), (None, 5)], "l string, r int")
    assert rows(check_fd(df, ["l"], ["r"])) == [("a", 2, 2, "1,2")]
    assert check_fd(df, ["l"], ["r"], nulls="group").count() == 2
    assert check_fd(df, ["l"], ["r"], "rows").count() == 2 and check_fd(df, ["l"], ["r"], "rows", "group").count() == 4
    assert not holds(df, ["l"], ["r"]) and holds(df.filter("l = 'b'"), ["l"], ["r"])
    none = spark.createDataFrame([("a", None), ("a", 1), ("b", None)], "l string, r int")
    assert check_fd(none, ["l"], ["r"]).count() == 0
    assert rows(check_fd(df.limit(0), ["l"], ["r"], "count")) == [(0, 0)]
    assert rows(check_cfd(df, "l = 'a'", [], [], {"r": "1"})) == [("a", 2)]
    assert rows(two_level(df.filter("l is not null"), ["l"], "r").select("l", "n_rows", "values")) == [("a", 2, [1, 2]), ("b", 2, [3])]


def test_dependency_plan_aggregates_before_shuffling(spark, sf):
    p = plan_of(check_fd(load(spark, sf, "lineitem"), ["l_orderkey", "l_linenumber"], ["l_suppkey"], "count"))
    assert "partial_min" in p and p.index("partial_min") > p.index("Exchange")
    raw = plan_of(B.fd_hash_blocks(load(spark, sf, "lineitem"), ["l_orderkey", "l_linenumber"], "l_suppkey"))
    assert raw.count("Exchange") == 1 and raw.rindex("Exchange") > raw.rindex("partial_collect_set")
    scan = plan_of(check_fd(load(spark, sf, "lineitem"), ["l_orderkey"], ["l_suppkey"], "count"))
    assert "l_extendedprice" not in scan


@pytest.mark.parametrize("op", ["<", "<=", ">", ">="])
def test_matrix_join_equals_cross_product(spark, op):
    left = spark.range(300).select(F.col("id").alias("a"), (F.col("id") * 7 % 50).cast("double").alias("x"))
    heavy = F.when(F.col("id") % 10 != 0, 25.0).otherwise((F.col("id") % 60).cast("double"))
    right = spark.range(400).select(F.col("id").alias("b"), heavy.alias("y"))
    found = T.matrix_join(left, "x", op, right, "y", "a <> b", regions=12)
    assert rows(found.select("a", "b")) == rows(B.theta_cross(left, right, f"x {op} y and a <> b").select("a", "b"))
    assert rows(B.theta_minmax(left, "x", op, right, "y", "a <> b").select("a", "b")) == rows(found.select("a", "b"))
    assert "Cartesian" not in plan_of(found) and "NestedLoop" not in plan_of(found)
    assert rows(T.theta_join(left, "x", op, right, "y", "a <> b", "broadcast").select("a", "b")) == rows(found.select("a", "b"))


def test_regions_are_balanced_and_disjoint(spark, sf):
    df = load(spark, sf, "lineitem")
    _, regions = T.plan_regions(df, "l_extendedprice", df, "l_extendedprice", "<", 24)
    assert T.region_balance(regions)[0] < 2
    cells = [(i, j) for r in regions for i in range(r.rows[0], r.rows[1] + 1) for j in range(r.columns[0], r.columns[1] + 1)]
    assert len(cells) == len(set(cells))
    heavy = spark.range(2000).select(F.when(F.col("id") % 10 > 0, 1.0).otherwise(F.col("id") * 1.0).alias("v"))
    _, regions = T.plan_regions(heavy, "v", heavy, "v", "<=", 16)
    assert T.region_balance(regions)[0] < 2.5 and any(r.grid != (1, 1) for r in regions)


def test_theta_edges(spark):
    a = spark.createDataFrame([(1, None), (2, 5.0)], "a int, x double")
    b = spark.createDataFrame([(1, 5.0), (2, None)], "b int, y double")
    assert T.matrix_join(a, "x", "<", b, "y").count() == 0
    assert T.matrix_join(a.limit(0), "x", "<", b, "y").count() == 0
    kept = T.matrix_outer_join(a, "x", "<", b, "y", "a")
    assert rows(kept.select("a", "b")) == [(1, None), (2, None)]


def test_denial_constraints(spark):
    ties = spark.createDataFrame([(i, 5.0, i / 10) for i in range(4)], "id int, p double, d double")
    psi = "t1.p < t2.p and t1.d > t2.d"
    assert check_dc(ties, psi).count() == 0 and not exists_violation(ties, psi)
    df = spark.range(200).select("id", (F.col("id") * 37 % 23).cast("double").alias("p"), (F.col("id") * 11 % 17).cast("double").alias("d"))
    want = rows(check_dc(df, psi, "violators", "broadcast"))
    assert rows(check_dc(df, psi, "violators", "matrix")) == want == rows(order_violators(df, "p", "d").distinct())
    assert check_dc(df, psi, "count", "matrix").first().n == check_dc(df, psi, "count", "broadcast").first().n
    assert check_dc(df, "t1.p > 21", arity=1).count() == df.filter("p > 21").count()
    with pytest.raises(ValueError):
        DenialConstraint.parse("t1.a like 'x'")


def test_violating_pairs_take_little_space(spark, sf, tmp_path, monkeypatch):
    plan = registry.queries()["dc_psi_pairs"](spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    assert "RepartitionByExpression" in plan
    key = F.xxhash64("id").cast("double")
    df = spark.range(20000).select("id", (F.pmod(F.hash("id"), F.lit(11)) / 100).alias("d"), F.when(F.col("id") % 900 > 0, key).alias("p"))
    low = df.approxQuantile("p", [0.015], 0)[0]
    psi = f"t1.p < t2.p and t1.d > t2.d and t1.p < {low!r}"
    size = {}
    for how in ("auto", "runs"):
        check_dc(df, psi, "pairs", how).write.parquet(f"{tmp_path}/{how}")
        size[how] = sum(f.stat().st_size for f in (tmp_path / how).glob("*.parquet"))
    found = spark.read.parquet(f"{tmp_path}/runs")
    assert 1_000_000 < found.count() == spark.read.parquet(f"{tmp_path}/auto").count() and found.exceptAll(spark.read.parquet(f"{tmp_path}/auto")).isEmpty()
    assert 2 * size["runs"] < size["auto"], size
    monkeypatch.setattr(T, "RUN_ROWS", 7)  # many runs, the last one short
    few = df.filter("id < 300")
    for psi in ("t1.p < t2.p and t1.d > t2.d", "t1.p >= t2.p and t1.id <> t2.id and t1.d < t2.d", "t1.p < t2.p and t1.p < -1e300"):
        assert rows(check_dc(few, psi, "pairs", "runs")) == rows(check_dc(few, psi, "pairs", "matrix"))


def test_grams_and_metrics(spark):
    df = spark.createDataFrame([("", "x"), ("a", "a"), ("ab", "ba"), ("ñandú", "nandu"), ("abcd", "abxd")], "a string, b string")
    assert [r.g for r in df.select(S.grams(F.col("a"), 3).alias("g")).collect()] == [[""], ["a"], ["ab"], ["ñan", "and", "ndú"], ["abc", "bcd"]]
    sims = [round(r.s, 6) for r in df.select(S.lev_sim(F.col("a"), F.col("b")).alias("s")).collect()]
    assert sims == [0.0, 1.0, 0.0, 0.6, 0.75]
    assert [r.m for r in df.select(S.lev_match(F.col("a"), F.col("b"), 0.75).alias("m")).collect()] == [False, True, False, False, False]
    assert df.filter(S.lev_match(F.col("a"), F.col("b"), 0.75, False)).count() == 2
    v = spark.createDataFrame([([0.0, 3.0], [4.0, 0.0])], "a array<double>, b array<double>")
    assert v.select(S.euclidean(F.col("a"), F.col("b")).alias("d")).first().d == 5.0
    assert v.select(S.cosine(F.col("a"), F.col("b")).alias("d")).first().d == 0.0
    assert df.select(S.metric("hamming")(F.col("a"), F.col("b")).alias("h")).collect()[4].h == 0.75
    S.register_metric("same_head", lambda a, b: F.when(F.substring(a, 1, 1) == F.substring(b, 1, 1), 1.0).otherwise(0.0))
    assert df.filter(S.matches("same_head", F.col("a"), F.col("b"), 0.5)).count() == 2


def test_centers_and_kmeans(spark):
    df = spark.createDataFrame([(x,) for x in ("aa", "ab", "zz", "zy", None)], "t string")
    assert [tuple(r) for r in K.pick_centers_step(df, "t", 2).orderBy("ordinal").collect()] == [(2, "ab"), (4, "zz")]
    assert K.pick_centers_step(df, "t", 9).count() == 4  # fewer values than centers
    assert K.pick_centers_sample(df, "t", 3, 1).count() == 3
    strict = K.block_onepass_kmeans(df, "t", ["ab", "zz"])
    assert rows(strict) == [("aa", "ab"), ("ab", "ab"), ("zy", "zz"), ("zz", "zz")]
    assert K.block_onepass_kmeans(df, "t", ["ab", "zz"], 1).count() >= 4
    assert K.block_onepass_kmeans(df, "t", []).count() == 0
    blocks, centers = K.block_kmeans_iter(df, "t", 2, 3)
    assert len(centers) == 2 and blocks.count() == 4
    blocks, centers = K.block_canopy(df, "t", 1, 1)
    assert blocks.select("t").distinct().count() == 4
    K.register_blocker("head", lambda d, c: K.block_prefix(d, c, 1))
    assert K.blocker("head")(df, "t").select("block_key").distinct().count() == 2


def test_large_blocks_are_split_and_pairs_meet_once(spark):
    df = spark.range(100).select(F.col("id").alias("r"), F.lit("k").alias("block_key"), F.col("id").alias("v"))
    keep = [F.col("a.r").alias("id_a"), F.col("b.r").alias("id_b")]
    whole = rows(P.pairs_in_blocks(df, "r", F.lit(True), keep, skew=False))
    assert rows(P.pairs_in_blocks(df, "r", F.lit(True), keep, cap=7)) == whole and len(whole) == 100 * 99 // 2
    cells = P.cells(df, "r", 7).groupBy("_lo", "_hi").count()
    assert cells.agg(F.max("count")).first()[0] < 40


def test_closure_density_pivots_levels(spark):
    pairs = spark.createDataFrame([(1, 2, 0.1), (2, 3, 0.3), (4, 5, 0.2)], "id_a long, id_b long, dist double")
    ids = spark.range(1, 7).withColumnRenamed("id", "rec_id")
    assert rows(P.components(pairs)) == [(1, 1), (2, 1), (3, 1), (4, 4), (5, 4)]
    chain = spark.createDataFrame([(i, i + 1) for i in range(100)], "id_a long, id_b long")
    assert {r.cluster_id for r in P.components(chain).collect()} == {0}
    assert P.components(pairs.limit(0)).count() == 0
    assert rows(P.density_clusters(pairs, 2)) == [(1, 2), (2, 2), (3, 2)]
    got = P.correlation_clusters(pairs, ids)
    assert got.count() == 6 and got.select("rec_id").distinct().count() == 6
    assert rows(P.hierarchical_single(pairs, ids, 0.2)) == [(1, 1), (2, 1), (3, 3), (4, 4), (5, 4), (6, 6)]
    assert P.hierarchical_levels(pairs, ids, [0.15, 0.5]).filter("level = 1").select("cluster_id").distinct().count() == 3
    df = spark.createDataFrame([(1, None), (2, "x"), (4, "y"), (5, "y")], "rec_id long, v string")
    clusters = P.components(pairs)
    assert rows(P.survivors(df, "rec_id", clusters).select("rec_id")) == [(1,), (4,)]
    assert rows(P.survivors(df, "rec_id", clusters, "complete", ["v"]).select("rec_id")) == [(2,), (4,)]


def test_blocked_duplicates_are_those_of_the_cross_product(spark, sf):
    df = load(spark, sf, "cust_dups").filter("truth_id % 3 = 0")
    blocked = dedup(K.block_exact(df, ["address"]), "rec_id", ["name", "phone"])
    every = B.sim_cross(df, "rec_id", ["name", "phone"], 0.8)
    assert set(rows(blocked.select("id_a", "id_b"))) <= set(rows(every.select("id_a", "id_b")))
    same = every.join(df.select(F.col("rec_id").alias("id_a"), F.col("address").alias("x")), "id_a").join(df.select(F.col("rec_id").alias("id_b"), F.col("address").alias("y")), "id_b").filter("x = y")
    assert rows(same.select("id_a", "id_b")) == rows(blocked.select("id_a", "id_b"))


def test_term_edges(spark):
    words = spark.createDataFrame([("hello",), ("help",), ("world",)], "w string")
    df = spark.createDataFrame([(1, "helo"), (2, "world"), (3, None), (4, "zzzz"), (5, "helo")], "id int, t string")
    grams = lambda d, c: K.block_qgram(d, c, 2)
    best = validate_terms(df, "t", words, "w", grams, theta=0.7, mode="best")
    assert rows(best.select("term", "suggestion")) == [("helo", "hello")]
    assert rows(apply_repairs(df, "t", best).select("id", "repaired")) == [(1, "hello"), (2, "world"), (3, None), (4, "zzzz"), (5, "hello")]
    assert validate_terms(df, "t", words.limit(0), "w", grams).count() == 0
    assert validate_terms(df.limit(0), "t", words, "w", grams).count() == 0
    tie = spark.createDataFrame([("heb",), ("hea",)], "w string")
    assert validate_terms(spark.createDataFrame([("hec",)], "t string"), "t", tie, "w", grams, theta=0.5, mode="best").first().suggestion == "hea"


def test_trends_on_words(spark, sf):
    """Larger q and k need fewer comparisons; k-means loses matches as k grows; an overlap brings them back."""
    df, words = load(spark, sf, "word_dirty"), load(spark, sf, "word_dict")
    got = {q: comparisons(df, "dirty_word", words, "word", lambda d, c, q=q: K.block_qgram(d, c, q), 0.7) for q in (2, 3, 4)}
    assert got[2][0] > got[3][0] > got[4][0] and got[2][2] >= got[3][2] >= got[4][2]
    means = {}
    for k, delta in ((5, 0), (20, 0), (20, 1)):
        centers = [r.center for r in K.pick_centers_step(words, "word", k).orderBy("ordinal").collect()]
        means[k, delta] = comparisons(df, "dirty_word", words, "word", kmeans_block(centers, delta), 0.7)
    assert means[5, 0][0] > means[20, 0][0] and means[5, 0][2] >= means[20, 0][2]
    assert means[20, 1][2] > means[20, 0][2]
    assert max(got[3][0], got[4][0]) < means[20, 0][0] < got[2][0]
    assert E.completeness(got[3][2], got[2][2]) > 0.95


def test_accuracy_measures(spark):
    truth = spark.createDataFrame([("aX", "a"), ("b", "b"), ("cX", "c"), ("dX", "d")], "dirty_name string, clean_name string")
    fixes = spark.createDataFrame([("aX", "a"), ("cX", "q")], "term string, suggestion string")
    r = E.accuracy(fixes, truth).first()
    assert (r.errors, r.updates, r.correct, r.precision, r.recall, r.f1) == (3, 2, 1, 0.5, 0.333333, 0.4)
    r = E.accuracy(fixes.limit(0), truth.filter("dirty_name = 'b'")).first()
    assert (r.precision, r.recall) == (1.0, 1.0)
    assert E.reduction(25, 10, 10) == 0.75 and E.completeness(0, 0) == 1.0


def test_timing_and_slowdown(spark, sf):
    t = E.timed(lambda: load(spark, sf, "region"))
    assert t.status == "done" and t.total > 0
    split = E.timed_parts(lambda: K.block_exact(load(spark, sf, "cust_dups"), ["address"]), lambda b: dedup(b, "rec_id", ["name"]))
    assert split.blocking > 0 and split.verify > 0
    slow = E.timed(lambda: B.theta_cross(spark.range(200_000).toDF("a"), spark.range(200_000).toDF("b"), "a * b % 1000003 = 7"), limit_s=2)
    assert slow.status == "stopped"


def test_transformations(spark, sf):
    df = load(spark, sf, "lineitem_gap")
    ops = [X.split_date("l_shipdate"), X.fill_missing("qty_gap", into="f")]
    assert rows(X.transform(df, ops).select("l_orderkey", "l_partkey", "year", "f")) == rows(X.transform(df, ops, fuse=False).select("l_orderkey", "l_partkey", "year", "f"))
    assert plan_of(X.transform(df, ops)).count("Scan parquet") == 1
    assert X.transform(df.limit(0), ops).count() == 0
    assert X.check_domain(spark.createDataFrame([(1, None), (5, 2)], "a int, b int"), {"b": "b > 3", "a": "a < 4"}).first().broken == "a,b"


def test_unified_equals_separate(spark, sf):
    df = load(spark, sf, "cust_dups")
    ops = [FD("f1", ("address",), ("substring(phone, 1, 2)",)), FD("f2", ("address",), ("c_nationkey",)), Dedup("d", ("address",), ("name", "phone"))]
    one = clean(df, ops, "rec_id")
    assert rows(one) == rows(separate_outer_joins(df, ops, "rec_id"))
    assert set(standalone(df, ops, "rec_id")) == {"f1", "f2", "d"}
    fds = clean(df, ops[:2], "rec_id")
    both = separate_outer_joins(df, ops[:2], "rec_id")
    assert plan_of(fds).count("Scan parquet") < plan_of(both).count("Scan parquet")
    assert clean(df.limit(0), ops, "rec_id").count() == 0


def test_complete_linkage(spark):
    draw = random.Random(4)
    points = {i: (draw.random(), draw.random()) for i in range(40)}
    dist = lambda a, b: ((points[a][0] - points[b][0]) ** 2 + (points[a][1] - points[b][1]) ** 2) ** 0.5
    pairs = [(a, b, dist(a, b)) for a in points for b in points if a < b]
    clusters = {i: [i] for i in points}
    while True:
        far = lambda a, b: max(dist(x, y) for x in clusters[a] for y in clusters[b])
        best = min(((far(a, b), a, b) for a in clusters for b in clusters if a < b), default=None)
        if best is None or best[0] > 0.3:
            break
        clusters[best[1]] += clusters.pop(best[2])
    want = {x: min(c) for c in clusters.values() for x in c}
    df = spark.createDataFrame(pairs, "id_a long, id_b long, dist double")
    got = P.hierarchical_complete(df, spark.createDataFrame([(i,) for i in points], "rec_id long"), 0.3)
    assert {r.rec_id: r.cluster_id for r in got.collect()} == want


def test_cross_product_is_guarded(spark):
    with pytest.raises(ValueError):
        K.block_none(spark.range(11), most=10)
    assert K.block_none(spark.range(10), most=10).count() == 10


def test_pivots_by_rounds(spark):
    from pyspark.sql import functions as F

    draw = random.Random(7)
    pairs = sorted({tuple(sorted(draw.sample(range(60), 2))) for _ in range(90)})
    ids = spark.range(64).withColumnRenamed("id", "rec_id")
    rank = {r.rec_id: (r.h, r.rec_id) for r in ids.withColumn("h", F.xxhash64(F.lit(0), "rec_id")).collect()}
    near = {i: {b if a == i else a for a, b in pairs if i in (a, b)} for i in range(64)}
    left, want = set(range(64)), {}
    while left:
        pivots = {i for i in left if all(rank[i] < rank[j] for j in near[i] & left)}
        fresh = {i: i for i in pivots} | {i: min(near[i] & pivots, key=rank.get) for i in left - pivots if near[i] & pivots}
        want |= fresh
        left -= set(fresh)
    got = P.correlation_clusters(spark.createDataFrame(pairs, "id_a long, id_b long"), ids)
    assert {r.rec_id: r.cluster_id for r in got.collect()} == want


def test_moving_centers(spark):
    draw = random.Random(3)
    words = sorted({"".join(draw.choice("abcd") for _ in range(draw.randint(3, 8))) for _ in range(50)})
    df = spark.createDataFrame([(w,) for w in words], "term string")
    centers = [words[max(1, j * len(words) // 4) - 1] for j in range(1, 5)]

    def blocks():
        out = {}
        for w in words:
            least = min(K._distance(w, c) for c in centers)
            for c in centers:
                if K._distance(w, c) == least:
                    out.setdefault(c, []).append(w)
        return out

    for _ in range(4):
        fresh = sorted(min((sum(K._distance(v, w) for w in members), v) for v in members)[1] for members in blocks().values())
        if fresh == sorted(centers):
            break
        centers = fresh
    got, found = K.block_kmeans_iter(df, "term", 4, 4)
    assert sorted(found) == sorted(centers)
    assert sorted((r.block_key, r.term) for r in got.collect()) == sorted((c, w) for c, members in blocks().items() for w in members)
