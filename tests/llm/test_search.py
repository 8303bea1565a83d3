"""Near duplicates, language models, nearest vectors and the pipeline against brute force."""

import itertools
import random
import re

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from dqengine.llm import kd_search, language_id, order_minhash as om
from tests.llm.conftest import prose


def edit(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        last, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
    return row[-1]


def grams(text):
    w = re.findall("[^\x20\x09-\x0d]+", text or "")
    return [tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))] if w else []


def linked(s, t):
    """Four fifths of the shingles in common, or at most a fifth of the words to edit."""
    a, b = grams(s), grams(t)
    v, w = s.split(), t.split()
    longer = max(len(v), len(w))
    count = lambda x: {(g, i) for i, g in enumerate_same(x)}
    common = len(count(a) & count(b))
    return common >= 0.8 * (len(a) + len(b) - common) - 1e-9 or abs(len(v) - len(w)) <= 0.2 * longer and edit(v, w) <= 0.2 * longer + 1e-9


def enumerate_same(x):
    seen = {}
    for g in x:
        seen[g] = seen.get(g, -1) + 1
        yield seen[g], g


def classes_of(rows):
    """Brute force over all pairs."""
    texts = sorted({t for _, t in rows if grams(t)})
    least = {t: min(i for i, u in rows if u == t) for t in texts}
    group = {t: t for t in texts}

    def top(t):
        while group[t] != t:
            t = group[t]
        return t

    for a, b in itertools.combinations(texts, 2):
        if linked(a, b):
            x, y = top(a), top(b)
            if x != y:
                group[x] = y
    low = {}
    for t in texts:
        low[top(t)] = min(low.get(top(t), 1 << 60), least[t])
    return {(i, t): low[top(t)] if t in group else i for i, t in rows}


@pytest.fixture(scope="module")
def families():
    """Families of near copies, two of them large, one so loose that not all its pairs are linked, exact copies, and lone texts."""
    draw, rows = random.Random(5), []
    for f, (n, size, edits) in enumerate(((40, 60, 1), (5, 200, 5), (2, 30, 1), (30, 100, 12))):
        base = [f"w{draw.randint(0, 10**6)}" for _ in range(size)]
        for i in range(n):
            copy = list(base)
            for _ in range(draw.randint(edits // 2, edits)):
                copy[draw.randrange(len(copy))] = f"e{draw.randint(0, 10**6)}"
            rows.append((1000 * f + i, " ".join(copy)))
    rows += [(5000 + i, " ".join(f"u{draw.randint(0, 10**7)}" for _ in range(draw.randint(3, 90)))) for i in range(60)]
    rows += [(6000 + i, rows[i][1]) for i in range(0, 40, 3)] + [(7000, "a b c"), (7001, "a b c"), (7002, "a b d")]
    return rows


def test_classes_equal_brute_force(spark, families):
    df = spark.createDataFrame(families, "doc_id long, text string").repartition(4)
    want = {i: c for (i, _), c in classes_of(families).items()}
    # small chunks cut the large families into many cells
    for options in ({}, {"chunk": 8}, {"chunk_words": 500}):
        assert {r.doc_id: r.class_id for r in om.near_duplicates(df, **options).collect()} == want


def test_cells_connect_what_hubs_do_not():
    draw = random.Random(9)
    base = [f"w{i}" for i in range(100)]
    texts = [" ".join(f"e{draw.random()}" if draw.random() < share else w for w in base) for share in [0.1] * 30 + [0.9] * 10]
    words = [(om.word_hashes(t) >> np.uint64(32)).astype("<u4").tobytes() for t in texts]
    names = [b"%03d" % i for i in range(40)]
    group = {n: n for n in names}
    for a, b in itertools.combinations(range(40), 2):
        if linked(texts[a], texts[b]):
            x, y = sorted((group[names[a]], group[names[b]]))
            group = {n: x if g == y else g for n, g in group.items()}
    cell = om.Cell(names, [3] * 40, [[0]] * 40, words, 0, 0.8, 5)
    assert dict((b, a) for a, b in cell.links()) == {n: g for n, g in group.items() if n != g}


def test_classes_of_few_links_take_one_task(spark, monkeypatch):
    """Equal to the rounds of joins, with names that end in zeros; and without those rounds' jobs."""
    draw = random.Random(8)
    names = [bytes(draw.randrange(256) for _ in range(14)) + (b"\0\0" if i % 3 else b"\0\xff") for i in range(120)]
    links = [(draw.choice(names), draw.choice(names)) for _ in range(70)]
    df = spark.createDataFrame(links, "a binary, b binary").repartition(5)
    jobs = []
    settled = om.settled
    monkeypatch.setattr(om, "settled", lambda x: (jobs.append(1), settled(x))[1])
    one = {(bytes(r[0]), bytes(r[1])) for r in om.components(df).collect()}
    assert len(jobs) == 1
    monkeypatch.setattr(om, "ONE_WORKER_LINKS", 0)
    assert one == {(bytes(r[0]), bytes(r[1])) for r in om.components(df).collect()}
    assert om.components(df.limit(0)).count() == 0


def test_odd_rows(odd, odd_rows, none):
    rows = om.near_duplicates(odd).collect()
    assert len(rows) == len(odd_rows)
    by = {r.doc_id: r for r in rows}
    assert by[1].class_id == by[2].class_id == by[3].class_id == 1 and by[1].class_size == 4
    assert all(by[i].class_id == i and by[i].kept for i in (4, 5, 7, 8, 9, 14))
    assert by[None].kept and by[None].class_id is None
    assert om.near_duplicates(none).count() == om.keep_one(none).count() == 0
    left = om.keep_one(odd)
    assert left.columns == odd.columns and sorted(str(r.doc_id) for r in left.collect()) == sorted(str(r.doc_id) for r in rows if r.kept)


def test_rows_are_named_by_their_text(spark):
    draw = random.Random(12)
    a, b, c, d = (prose(draw, 90, [f"v{k}{i}" for i in range(400)]) for k in range(4))
    near = a + " changed"
    rows = [(3, near), (5, a), (5, b), (1, c), (1, c), (1, c), (None, d), (None, d), (8, None), (8, " ")]
    df = spark.createDataFrame([(i, t, "x") for i, t in rows], "doc_id long, text string, lang string").repartition(3)
    left = sorted((str(r.doc_id), str(r.text)) for r in om.keep_one(df).collect())
    assert left == sorted((str(i), str(t)) for i, t in [(3, near), (5, b), (1, c), (None, d), (8, None), (8, " ")])
    found = sorted((str(r.doc_id), str(r.class_id), r.class_size, r.kept) for r in om.near_duplicates(df).collect())
    want = [("3", "3", 2, True), ("5", "3", 2, False), ("5", "5", 1, True), *[("1", "1", 3, k) for k in (True, False, False)]]
    want += [("None", "None", 2, True), ("None", "None", 2, False), ("8", "8", 1, True), ("8", "8", 1, True)]
    assert found == sorted(want)


def test_banded_distance_and_bounds():
    rng = np.random.default_rng(2)
    for _ in range(200):
        a = rng.integers(0, 12, rng.integers(1, 30)).astype(np.uint32)
        b = a.copy()
        for _ in range(rng.integers(0, 8)):
            k = rng.integers(0, len(b) + 1)
            b = np.insert(b, k, rng.integers(0, 12)) if rng.random() < 0.4 else np.delete(b, k) if k < len(b) > 1 else b
        b = b.astype(np.uint32)
        d = edit(a.tolist(), b.tolist())
        x, y = om.Text(a.tobytes(), 3), om.Text(b.tobytes(), 3)
        _, i, j = np.intersect1d(x.shingles, y.shingles, return_indices=True)
        assert om.anchored_bound(len(a), len(b), i, j, 3) >= d
        assert om.similar(x, y, 0.8, 3) or d > 0.2 * max(len(a), len(b))
        for most in (d - 1, d, d + 3):
            if most >= 0:
                third = rng.integers(0, 12, rng.integers(1, 30)).astype(np.uint32)
                e = edit(a.tolist(), third.tolist())
                assert om.banded_distances(a, [b, third, a], most).tolist() == [min(d, most + 1), min(e, most + 1), 0]


def test_word_hashes_split_long_texts(monkeypatch):
    text = " ".join(f"word{i}é" for i in range(3000))
    whole = om.word_hashes(text)
    monkeypatch.setattr(om, "SLICE", 500)
    assert (om.word_hashes(text) == whole).all() and len(set(whole.tolist())) == 3000


def test_order_matters_to_sketches():
    x = np.arange(1, 200, dtype=np.uint64)
    seeds = om.seeds_of(64, 1)
    same = lambda y: float((om.sketches(x, seeds, 2) == om.sketches(y, seeds, 2)).mean())
    assert same(x.copy()) == 1.0
    assert same(x[::-1].copy()) < 0.2  # the same shingles in opposite order


def kneser_ney(texts, order, alphabet):
    """Probabilities by the textbook recursion, from tables of strings."""
    from collections import Counter, defaultdict

    full = [" " * (order - 2) + "".join(chr(c) for c in language_id.letters(t)) for t in texts]
    joined = "".join(full)
    grams = {n: Counter() for n in range(1, order + 1)}
    for i in range(order - 1, len(joined)):
        grams[order][joined[i - order + 1 : i + 1]] += 1
    for n in range(order - 1, 0, -1):
        # the n-grams at the counted places, each with its number of different longer forms
        longer = {joined[i - n : i + 1] for i in range(order - 1, len(joined))}
        for g in longer:
            grams[n][g[1:]] += 1
    stats = {}
    for n in grams:
        once = sum(c == 1 for c in grams[n].values())
        twice = sum(c == 2 for c in grams[n].values())
        totals, kinds = defaultdict(int), defaultdict(int)
        for g, c in grams[n].items():
            totals[g[:-1]] += c
            kinds[g[:-1]] += 1
        stats[n] = (once / (once + 2 * twice) if once else 0.5, totals, kinds)

    def p(ctx, c):
        n = len(ctx) + 1
        d, totals, kinds = stats[n]
        lower = p(ctx[1:], c) if n > 1 else 1 / alphabet
        if not totals[ctx]:
            return lower
        return max(grams[n][ctx + c] - d, 0) / totals[ctx] + d * kinds[ctx] / totals[ctx] * lower

    return p


def test_entropy_equals_the_recursion():
    draw = random.Random(8)
    texts = [prose(draw, 40) for _ in range(4)]
    model = language_id.fit({"en": texts, "xx": [t[::-1] for t in texts]}, order=3)
    p = kneser_ney(texts, 3, model.alphabet)
    for t in ("the of in", "zebra", texts[0], "q"):
        s = " " + "".join(chr(c) for c in language_id.letters(t))
        want = -sum(np.log(p(s[i - 2 : i], s[i])) for i in range(2, len(s))) / (len(s) - 2)
        got = model.entropies([language_id.letters(t)])[0, model.languages.index("en")]
        assert abs(got - want) < 2e-3


def test_language_of_odd_rows(spark, odd, odd_rows, none, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    model = language_id.train(docs, ~language_id.not_learned())
    rows = {r.doc_id: r for r in language_id.predict(odd, model).collect()}
    assert all(rows[i].lang_pred == "und" and not rows[i].accepted and rows[i].score == 0 for i in (4, 5, 7, 11))
    assert all(rows[i].lang_pred == "en" and 0 <= rows[i].score <= 1 for i in (1, 8, 9, 14))
    assert language_id.predict(none, model).count() == 0
    assert {r.lang_pred for r in language_id.predict(odd, language_id.train(none)).collect()} == {"und"}


def test_held_out_accuracy(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    found = language_id.predict(docs, language_id.train(docs, ~language_id.not_learned())).join(docs.select("doc_id", "lang"), "doc_id").filter(language_id.not_learned())
    assert found.filter("lang = lang_pred").count() / found.count() > 0.98
    assert found.filter("accepted").count() / found.count() > 0.98


def test_unlearned_language_is_rejected(spark, sf):
    """Each language in turn left out of training: its documents are turned away, the others' stay."""
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    for left in ("de", "fr", "es", "en"):
        model = language_id.train(docs, ~language_id.not_learned() & (F.col("lang") != left))
        found = language_id.predict(docs, model).join(docs.select("doc_id", "lang"), "doc_id").filter(language_id.not_learned())
        rows = found.groupBy(F.col("lang") == left).agg(F.avg(F.col("accepted").cast("int")).alias("kept")).collect()
        kept = {r[0]: r["kept"] for r in rows}
        assert kept[True] < 0.1 and kept[False] > 0.98, (left, kept)


def test_slices_of_long_texts(monkeypatch):
    draw = random.Random(8)
    model = language_id.fit({"en": [prose(draw, 40) for _ in range(8)], "xx": [prose(draw, 40)[::-1] for _ in range(8)]})
    text = prose(draw, 900) + " 123 " + "unbroken" * 300 + "\n\n" + prose(draw, 50)
    whole, n = model.of_texts([text, ""])
    direct = model.entropies([language_id.letters(text)])
    monkeypatch.setattr(language_id, "SLICE", 700)
    cut, m = model.of_texts([text, ""])
    assert (n == m).all() and n[0] == len(language_id.letters(text)) - 1 and n[1] == 0
    assert np.allclose(whole, cut, atol=1e-6) and np.allclose(whole[0], direct[0], atol=1e-6)


def brute_top(rows, asked, k):
    ok = [(i, np.floor(1024 * np.array(v, float)).astype(object)) for i, v in rows if i is not None and v and all(x is not None and np.isfinite(x) for x in v)]
    out = []
    for q, x in ok:
        if q in asked:
            held = lambda s: max(-(2**63), min(2**63 - 1, s))
            scored = sorted((-held(sum(int(a) * int(b) for a, b in zip(x, y))), i) for i, y in ok if i != q and len(y) == len(x))
            out += [(q, r + 1, i, -s) for r, (s, i) in enumerate(scored[:k])]
    return sorted(out)


def test_top_k_with_ties_nulls_and_repeats(spark):
    draw = random.Random(4)
    rows = [(i, [draw.choice([-1.0, 0.0, 0.5, 1.0]) for _ in range(6)]) for i in range(400)]
    rows += [(400 + i, [0.5] * 6) for i in range(300)]  # one vector, many times
    rows += [(900, None), (901, [1.0, None, 0.0, 0.0, 0.0, 0.0]), (902, [float("nan")] * 6), (903, [float("inf")] + [0.0] * 5), (904, []), (None, [1.0] * 6), (905, [1.0, 2.0])]
    rows += [(906, [3e9, 2e9, -1e9, 5.0, 1.0, 1.0])]  # sums beyond doubles
    rows += [(907, [1e18, 0.0, 0.0, 1.0, 0.0, 0.0]), (908, [-1e18, 1e17, 0.0, 1.0, 0.0, 0.0])]  # scores beyond 64 bits
    rows += [(7, rows[7][1]), (450, [0.25] * 6), (29, rows[29][1])]  # queries and candidates that stand twice
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").repartition(5)
    asked = {0, 7, 100, 450, 902, 904, 905, 906, 907, 908}
    got = kd_search.top_k(df, df.filter(F.col("vec_id").isin(asked)), k=10, shard_rows=120).collect()
    assert sorted((r.query_id, r["rank"], r.vec_id, r.score) for r in got) == brute_top(rows, asked, 10)
    blocks = kd_search.top_k(df, df.filter(F.col("vec_id").isin(asked)), k=10, shard_rows=120, block_rows=2).collect()
    assert sorted(map(tuple, blocks)) == sorted(map(tuple, got))
    assert kd_search.top_k(df.limit(0), df.limit(0)).count() == 0


def test_tree_passes_over_nodes():
    rng = np.random.default_rng(0)
    points = np.repeat(np.arange(-50, 50), 40)[:, None] * np.ones((1, 3)) * 1.0 + rng.integers(0, 2, (4000, 3))
    tree = kd_search.BoxTree(np.arange(4000), points, leaf=32)
    seen = []
    real = tree._top
    tree._top = lambda *a: seen.append(1) or real(*a)
    tree.search(np.array([1.0, 1.0, 1.0]), -1, 10, [])
    assert len(seen) < 0.1 * sum(k == (-1, -1) for k in tree.kids)


def test_pipeline_on_odd_rows(spark, odd, none, tmp_path):
    docs = odd.select("doc_id", "text", "lang", "source", "n_chars")
    for rows in (docs, none.select(docs.columns)):
        d = str(tmp_path / f"n{rows.count()}")
        rows.write.parquet(f"{d}/documents.parquet")
        held = spark.read.parquet(f"{d}/documents.parquet")
        for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
            out = stage(spark, held, d)
            if k < 4:
                assert out.columns == docs.columns
            out.write.parquet(f"{d}/{k}")
            held = spark.read.parquet(f"{d}/{k}")
        ids = {r.doc_id for r in held.collect()}
        assert ids == ({1, 8, 12, 13, 14, None} if rows is docs else set())


def test_pipeline_keeps_clean_documents(spark, sf):
    from dqengine.llm import host_rules

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    kept = {r.doc_id for r in corpus_pipeline.run(spark, sf).select("doc_id").distinct().collect()}
    good = host_rules.judge(docs).filter("kept").select("doc_id")
    classes = om.near_duplicates(docs.join(good, "doc_id", "left_semi")).collect()
    alone = {r.doc_id for r in classes if r.class_size == 1}
    assert len(alone - kept) <= 0.01 * len(alone)
    assert not kept & {r.doc_id for r in classes if not r.kept}
