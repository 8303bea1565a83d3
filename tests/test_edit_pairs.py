"""Bit-parallel distances and the cells they are used in, against brute force."""

import random

import numpy as np
import pytest

from dqengine.operators.blocking import _distance
from dqengine.operators.edit_pairs import near_in_blocks, near_rows
from dqengine.operators.pairs import cells_of_meeting


def some_texts(n, seed, longest=40):
    rng = random.Random(seed)
    out = ["", "a", "same", "same"]
    while len(out) < n:
        t = rng.choice(["Customer#0001", "", "é漢😀"]) + "".join(rng.choice("01é😀") for _ in range(rng.randint(0, longest)))
        out += [t, t[:-1] + "x" if rng.random() < 0.5 else t]
    return out[:n]


def near(a, b, slack, strict=True):
    d, room = 100 * _distance(a, b), slack * max(len(a), len(b))
    return d < room if strict else d <= room


@pytest.mark.parametrize("longest, strict", [(10, True), (40, True), (40, False), (90, True)])
@pytest.mark.parametrize("common", ["", "begin "])
def test_near_rows_are_all_pairs(longest, strict, common):
    texts = [common + t for t in some_texts(60, longest, longest)]
    found = [(min(i, j), max(i, j), d) for x, y, ds in near_rows(texts, np.zeros(60), 30, strict) for i, j, d in zip(x, y, ds)]
    want = [(i, j, _distance(a, b)) for i, a in enumerate(texts) for j, b in enumerate(texts) if i < j and near(a, b, 30, strict)]
    assert sorted(found) == want and want
    own = np.arange(60) % 2
    found = [(min(i, j), max(i, j)) for x, y, _ in near_rows(texts, own, 30, strict) for i, j in zip(x, y)]
    assert sorted(found) == [(i, j) for i, j, _ in want if own[i] != own[j]]


@pytest.mark.parametrize("few, chunk", [(2, 7), (2, 1000), (1000, 7)])
def test_large_and_small_blocks(spark, few, chunk):
    texts = some_texts(90, 3) + [None, "y" * 70, "y" * 69 + "x"]
    rows = [(i, "ab"[i % 7 > 4], t) for i, t in enumerate(texts)] + [(200, "c", "1234567890"), (201, "c", "123456789"), (201, "c", "1234567891")]
    df = spark.createDataFrame(rows, "rec long, block_key string, t string")
    found = sorted((r.a, r.b, round(r.score, 9)) for r in near_in_blocks(df, "rec", None, "t", 0.7, few=few, chunk=chunk).collect())
    kept = [r for r in rows if r[2] is not None]
    want = sorted((i, j, round(1 - _distance(x, y) / max(len(x), len(y)), 9)) for i, k, x in kept for j, m, y in kept if i < j and k == m and near(x, y, 30))
    assert found == want


@pytest.mark.parametrize("cap", [3, 1000])
def test_blocks_that_meet_share_one_cell(spark, cap):
    rows = [(i, "abcd"[min(i % 9, 3)]) for i in range(40)]
    blocks = spark.createDataFrame(rows, "_item long, block_key string")
    meet = {("a", "a"), ("a", "b"), ("b", "b"), ("d", "d"), ("b", "d")}
    made = cells_of_meeting(blocks, spark.createDataFrame(sorted(meet), "x string, y string"), cap).collect()
    seen = []
    for x in made:
        seen += [(x._item, y._item) for y in made if x._item < y._item and (x._lo, x._hi) == (y._lo, y._hi) and (x._own != y._own or x._lo == x._hi)]
    assert len(seen) == len(set(seen))
    assert set(seen) >= {(i, j) for i, k in rows for j, m in rows if i < j and ((k, m) in meet or (m, k) in meet)}
    assert cap > 3 or len({(x._lo, x._hi) for x in made}) > 10


def test_token_blocks_do_not_send_a_row_once_a_gram(spark, sf):
    """The plan of old made a row for each gram and chunk of a record, which Spark took for small and broadcast."""
    from dqengine import registry

    df = registry.queries()["dup_customer_qgram"](spark, sf)
    plan = df._jdf.queryExecution().optimizedPlan().toString()
    assert "explode(CASE WHEN (length(address" not in plan and "FlatMapGroupsInArrow" in plan


@pytest.mark.parametrize("name", ["lang_dedup_calculus", "lang_dedup", "unified_standalone", "unified_baseline_outerjoin"])
def test_statements_take_distances_of_a_cell_together(spark, sf, name):
    from dqengine import registry

    plan = registry.queries()[name](spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    assert "FlatMapGroupsInArrow" in plan


def test_a_partition_keeps_one_edge_a_record(spark):
    from dqengine.operators.pairs import components, forest

    rng = random.Random(1)
    edges = [(rng.randrange(g, g + 30), rng.randrange(g, g + 30)) for g in (0, 100, 200) for _ in range(300)] + [(500, 500), (602, 601), (603, 602)]
    df = spark.createDataFrame(edges, "id_a long, id_b long").repartition(3)
    slim = forest(df.toDF("u", "v"))
    records = {x for e in edges for x in e}
    assert slim.count() <= 3 * len(records) < len(edges)
    label = {x: x for x in records}
    for _ in records:
        for x, y in edges:
            label[x] = label[y] = min(label[x], label[y])
    assert {(r.rec_id, r.cluster_id) for r in components(df).collect()} == set(label.items())


@pytest.mark.parametrize("few, cap", [(1, 7), (1, 2000), (1000, 7)])
def test_word_sets_of_large_and_small_blocks(spark, few, cap):
    from dqengine.operators.duplicates import dedup_words

    rng = random.Random(5)
    texts = ["", "  ", None, "one"]
    while len(texts) < 80:
        held = [f"w{rng.randrange(40)}é" for _ in range(rng.randint(1, 30))]
        texts += [" ".join(held), " ".join(held[:-1] + ["other"])]
    rows = [(i, "ab"[i % 5 > 3], t) for i, t in enumerate(texts)]
    df = spark.createDataFrame(rows, "doc_id long, block_key string, t string")
    found = sorted((r.id_a, r.id_b, round(r.score, 9)) for r in dedup_words(df, "doc_id", "t", 0.8, cap, few).collect())
    sets = [(i, k, set(t.split())) for i, k, t in rows if t is not None]
    score = lambda x, y: len(x & y) / len(x | y) if x | y else 1.0
    assert found == sorted((i, j, round(score(x, y), 9)) for i, k, x in sets for j, m, y in sets if i < j and k == m and score(x, y) > 0.8)


def test_titles_of_many_documents_are_compared_by_cells(spark, sf):
    from dqengine import registry

    for name in ("dup_docs_jaccard", "dup_pub_csv", "dup_pub_flat_parquet", "dup_pub_json", "dup_pub_nested_parquet"):
        assert "FlatMapGroupsInArrow" in registry.queries()[name](spark, sf)._jdf.queryExecution().optimizedPlan().toString()


def test_cross_product_is_compared_by_cells(spark):
    from dqengine.operators.baselines import sim_cross

    rng = random.Random(11)
    held = [("".join(rng.choice("ab") for _ in range(rng.randrange(9))), rng.choice(["x", "xy", None])) for _ in range(60)]
    rows = [(i, a, b) for i, (a, b) in enumerate(held)]
    found = sim_cross(spark.createDataFrame(rows, "rec_id long, name string, phone string"), "rec_id", ["name", "phone"], 0.6)
    # as rows of one join they do not finish at six times sf0.1
    assert "FlatMapGroupsInArrow" in found._jdf.queryExecution().optimizedPlan().toString()
    texts = [a if b is None else f"{a}|{b}" for _, a, b in rows]
    want = [(i, j) for j in range(60) for i in range(j) if near(texts[i], texts[j], 40)]
    assert sorted((r.id_a, r.id_b) for r in found.collect()) == sorted(want)


def test_runs_of_sorted_rows_are_compared_across_batches(spark):
    from dqengine.operators.word_pairs import alike_in_runs

    rng = random.Random(8)
    rows = []
    for i in range(150):
        held = sorted({f"w{rng.randrange(9)}é" for _ in range(rng.randint(0, 9))})
        rows.append((i, rng.choice("aab"), rng.choice(["x", "y", "y", "z" * i]), held))
    df = spark.createDataFrame(rows, "doc_id long, j string, t string, w array<string>").repartition(3, "j", "t").sortWithinPartitions("j", "t")
    score = lambda x, y: len(x & y) / len(x | y) if x | y else 1.0
    want = [(i, j, round(score(set(w), set(v)), 9)) for i, *k, w in rows for j, *m, v in rows if i < j and k == m and score(set(w), set(v)) > 0.7]
    was = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    try:
        for size in (1, 4, 10_000):
            spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", size)
            found = alike_in_runs(df, ["j", "t"], "doc_id", "w", 0.7, most=5)
            assert sorted((r.id_a, r.id_b, round(r.score, 9)) for r in found.collect()) == sorted(want)
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", was)


def test_sorted_titles_are_not_joined_row_by_row(spark, sf):
    from dqengine import registry

    plan = registry.queries()["dup_pub_sorted_baseline"](spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    assert "Join" not in plan and "Sort" in plan


@pytest.mark.parametrize("form", ["csv", "flat_parquet", "json"])
def test_publications_are_parsed_and_made_sets_once(spark, sf, form):
    from dqengine import registry

    plan = registry.queries()[f"dup_pub_{form}"](spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    scans = [x for x in plan.splitlines() if "Relation" in x]
    assert scans and all(x.rstrip().endswith("parquet") for x in scans)
    assert "lower(" not in plan and "collect_list" not in plan


def numbered(n, seed):
    """Texts of a common beginning that differ in digits, some of them near."""
    rng = random.Random(seed)
    out = []
    while len(out) < n:
        t = f"Name#{rng.randrange(10**5):05d}|{rng.randrange(10, 35)}-{rng.randrange(10**6):06d}"
        out += [t, t[:-2] + rng.choice(["é", "", "00"]), "".join(rng.sample(t, len(t)))]
    return out[:n]


@pytest.mark.parametrize("grams, seed", [(192, 1), (192, 2), (20, 3)])
@pytest.mark.parametrize("texts", [numbered, some_texts])
def test_bounds_of_all_pairs_lose_none(monkeypatch, texts, grams, seed):
    from dqengine.operators import edit_pairs

    # shared columns loosen a bound, and must not lose a pair either
    monkeypatch.setattr(edit_pairs, "GRAMS", grams)
    monkeypatch.setattr(edit_pairs, "BOUNDED", (50, 70))
    rows = texts(240, seed)
    for own in (np.zeros(240), np.arange(240) % 2):
        for slack, strict in ((20, True), (20, False), (45, True)):
            found = [(*sorted((i, j)), d) for x, y, ds in near_rows(rows, own, slack, strict) for i, j, d in zip(x, y, ds)]
            monkeypatch.setattr(edit_pairs, "WORTH", float("inf"))
            every = [(*sorted((i, j)), d) for x, y, ds in near_rows(rows, own, slack, strict) for i, j, d in zip(x, y, ds)]
            monkeypatch.setattr(edit_pairs, "WORTH", 1)
            assert sorted(found) == sorted(every) and every


def test_distances_are_taken_of_few_pairs_of_a_large_cell(monkeypatch):
    """Before, of every pair: 10,000 by 10,000 texts took 11 s, and a million against each other hours."""
    from dqengine.operators import edit_pairs

    taken = []
    listed, every = edit_pairs._listed_distances, edit_pairs._distances
    monkeypatch.setattr(edit_pairs, "_listed_distances", lambda p, x, *rest: taken.append(len(x)) or listed(p, x, *rest))
    monkeypatch.setattr(edit_pairs, "_distances", lambda p, t, n: taken.append(len(p) * len(t)) or every(p, t, n))
    rng = random.Random(3)
    rows = [f"Customer#{rng.randrange(10**6):09d}|{rng.randrange(10, 35)}-{rng.randrange(10**7):07d}" for _ in range(2000)]
    list(near_rows(rows, np.arange(2000) % 2, 20))
    assert 0 < sum(taken) < 1000 * 1000 / 10


def test_a_cross_product_of_any_size_is_not_refused(spark, monkeypatch):
    from dqengine.operators import baselines, blocking

    monkeypatch.setattr(blocking.block_none, "__defaults__", (3,))
    df = spark.createDataFrame([(i, f"Customer#{i:09d}", "1") for i in range(40)], "rec_id long, name string, phone string")
    assert baselines.sim_cross(df, "rec_id", ["name", "phone"], 0.8).count() == 40 * 39 / 2


def test_keys_that_do_not_meet_are_not_compared():
    rng = random.Random(4)
    rows = [f"Customer#{rng.randrange(100):09d}" for _ in range(200)]
    keys = np.array([rng.randrange(4) for _ in rows])
    meet = np.array([[1, 1, 0, 0], [1, 1, 0, 0], [0, 0, 0, 1], [0, 0, 1, 1]], bool)
    for own in (np.zeros(200), np.arange(200) % 2):
        found = sorted(tuple(sorted((i, j))) for x, y, _ in near_rows(rows, own, 20, True, keys, meet) for i, j in zip(x.tolist(), y.tolist()))
        alone = len(set(own)) == 1
        assert found == [(i, j) for i in range(200) for j in range(i + 1, 200) if meet[keys[i], keys[j]] and (alone or own[i] != own[j]) and near(rows[i], rows[j], 20)]


def test_values_share_grams():
    import pyarrow as pa

    from dqengine.operators.edit_pairs import shared_grams

    values = ["abcd", "xbcd", "ab", "ab", "xab", "né-", "é-z", ""] * 2
    keys, meet = shared_grams(pa.array(values), 3, least=1)
    grams = [{v[i : i + 3] for i in range(len(v) - 2)} or {v} for v in values]
    for i, a in enumerate(grams):
        for j, b in enumerate(grams):
            # grams of bytes may be common where those of characters are not, never the other way
            assert meet[keys[i], keys[j]] or not a & b
    assert not meet[keys[0], keys[4]] and shared_grams(pa.array(values), 3) == (None, None)


def test_rows_visit_a_bounded_number_of_cells(spark):
    from dqengine.operators.pairs import chunk_rows

    assert all(n / chunk_rows(n) <= 51 for n in (1, 16_875, 101_250, 1_000_000)) and chunk_rows(10**9) == 20_000
    rows = spark.range(6000).selectExpr("id as _item", "cast(id % 300 as string) as block_key")
    meet = spark.range(300).selectExpr("cast(id as string) as x", "cast(id as string) as y")
    assert cells_of_meeting(rows, meet).groupBy("_item").count().agg({"count": "max"}).first()[0] <= 4
