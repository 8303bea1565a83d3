"""Sharding, host rules and secret scans against brute force."""

import re
from collections import Counter

import pytest
from pyspark.sql import functions as F

from dqengine.llm import host_rules, secret_scan, sharding


def test_shards_move_into_the_new_one_only(spark):
    rows = sharding.shard_rows(spark.range(4000).withColumnRenamed("id", "doc_id"), sharding.spread(16), sharding.spread(17)).collect()
    assert all(r.grown_shard in (r.shard, 16) for r in rows)
    sizes = Counter(r.shard for r in rows)
    assert len(sizes) == 16 and max(sizes.values()) < 1.5 * min(sizes.values())
    assert 100 < sum(r.grown_shard == 16 for r in rows) < 400


def test_weight_change_moves_rows_into_the_changed_subtree(spark):
    tree = sharding.spread(16)
    heavier = [sharding.Leaf(x.region, x.rack, x.shard, 3.0 if x.shard == 5 else x.weight) for x in tree]
    rows = sharding.shard_rows(spark.range(3000).withColumnRenamed("id", "doc_id"), tree, heavier).collect()
    moved = [r for r in rows if r.shard != r.grown_shard]
    assert moved
    region = {x.shard: x.region for x in tree}
    # whoever leaves another region enters the grown one; other regions exchange nothing
    assert all(region[r.grown_shard] == 1 for r in moved)
    assert all(region[r.shard] == region[r.grown_shard] == 1 or region[r.grown_shard] == 1 for r in moved)


def test_unequal_weights_are_followed(spark):
    tree = [sharding.Leaf(0, 0, 0, 1.0), sharding.Leaf(0, 0, 1, 3.0), sharding.Leaf(1, 1, 2, 4.0), sharding.Leaf(1, 1, 3, 0.0)]
    sizes = Counter(r.shard for r in sharding.shard_rows(spark.range(8000).withColumnRenamed("id", "doc_id"), tree).collect())
    assert 3 not in sizes
    assert abs(sizes[0] - 1000) < 150 and abs(sizes[1] - 3000) < 250 and abs(sizes[2] - 4000) < 250
    with pytest.raises(ValueError):
        sharding.tree_shard(F.lit("a"), [sharding.Leaf(0, 0, 0, 0.0)])


def test_slots_are_gapless(odd, none):
    placed = sharding.shard_rows(odd.select("doc_id", "text", "shard", "slot", "cell"), sharding.spread(3))
    slots = {}
    for r in sharding.with_slots(placed, ["doc_id", "text"]).collect():
        slots.setdefault(r.shard, []).append(r.slot)
    assert sum(map(len, slots.values())) == odd.count()
    assert all(sorted(v) == list(range(len(v))) for v in slots.values())
    assert sharding.with_slots(sharding.shard_rows(none, sharding.spread(3)), ["doc_id"]).count() == 0


def brute_counts(t):
    t = t or ""
    w = re.findall("[^\x20\x09-\x0d]+", t)
    seen = {}
    for k in range(len(w) - 2):
        seen.setdefault(tuple(w[k : k + 3]), []).append(k)
    covered = {p + q for v in seen.values() if len(v) > 1 for p in v for q in range(3)}
    lines = [x for x in t.split("\n") if re.search("[^\x20\x09-\x0d]", x)]
    return len(w), sum(map(len, w)), len(re.findall("[#*$%&|<>]", t)), len(lines) - len(set(lines)), len(covered)


def test_counts_of_texts(odd, odd_rows):
    got = Counter(tuple(r[1:]) for r in host_rules.text_counts(odd.select("doc_id", "text")).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words").collect())
    assert got == Counter(brute_counts(r[1]) for r in odd_rows)


def test_base_failures_are_never_kept(odd, odd_rows, none):
    rows = host_rules.judge(odd).collect()
    assert len(rows) == len(odd_rows)
    assert all(not r.kept for r in rows if r.base_failed)
    assert all(r.kept for r in rows if r.doc_id in (1, 8, 14))
    assert host_rules.judge(none).count() == 0


def test_prior_shrinks_small_hosts(spark):
    hosts = spark.createDataFrame([(f"h{i}", 100, 10 + (i % 5) * 4) for i in range(40)] + [("tiny", 1, 1)], "source string, host_docs long, host_failed long")
    a, b = host_rules.beta_prior(hosts)
    assert 0.1 < a / (a + b) < 0.25
    assert (1 + a) / (1 + a + b) < 0.5  # one bad document does not make a bad host


def test_bad_host_goes_and_good_host_stays(spark):
    good = " ".join(f"word{i}" for i in range(80))
    rows = [(i, "bad", "junk") for i in range(60)] + [(100, "bad", good)] + [(200 + i, "good", good + str(i)) for i in range(60)]
    docs = spark.createDataFrame([(i, t, s) for i, s, t in rows], "doc_id long, text string, source string")
    kept = {r.doc_id for r in host_rules.judge(docs).filter("kept").collect()}
    assert kept == set(range(200, 260))


def test_host_rates_act_on_documents(spark):
    good, marked = " ".join(f"word{i}" for i in range(80)), " ".join(f"word{i} #" for i in range(80))
    # junk is spread over all hosts, a sixth of each and half of a hot one; only the clean host is forgiven its one failure
    rows = [(100 * h + i, marked if i % 6 == 0 else f"{good} {i}", f"h{h}") for h in range(40) for i in range(60)]
    rows += [(5000 + i, marked if i % 2 else f"{good} {i}", "hot") for i in range(60)]
    rows += [(6000 + i, marked if i == 0 else f"{good} {i}", "clean") for i in range(200)]
    rows += [(7000, marked, None), (7001, good, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string")
    judged = host_rules.judge(docs).collect()
    assert not any(r.base_failed or r.host_rejected for r in judged)
    assert {r.doc_id for r in judged if not r.kept} == {i for i, t, s in rows if t == marked and s != "clean"}


def test_forest_in_sql_equals_forest_in_python(odd):
    rows = secret_scan.findings(odd).collect()
    assert [r.doc_id for r in rows if r.is_secret] == [12]
    for r in rows:
        f = secret_scan.finding_features(r.word, r.between, r.candidate, r.after)
        assert abs(secret_scan.vote(secret_scan.default_forest(), f) - r.score) < 1e-9
        assert all(abs(f[n] - r[n]) < 1e-9 for n in secret_scan.FEATURES)


def test_candidates_equal_a_brute_scan(odd, odd_rows):
    want = Counter()
    for r in odd_rows:
        for token in re.split("[^A-Za-z0-9+/_=-]+", r[1] or ""):
            run = re.match("[A-Za-z0-9+/_-]*", token)[0]
            if len(run) >= 16 and re.search("[0-9]", run) and re.search("[A-Za-z]", run):
                want[r[0], re.match("[A-Za-z0-9+/_-]*={0,2}", token)[0]] += 1
    got = Counter((r.doc_id, r.candidate) for r in secret_scan.candidates(odd).collect())
    assert got == want and want


KEPT = ["commit 9233a8ecf7c5b09fe5949719b6b82bc439e9329b by", "id 123e4567-e89b-12d3-a456-426614174000", "see key: value_of_the_field", "plainwordsthatarelong 4929963689861572"]
HIDDEN = {
    'password: "hunter2!x" then': "hunter2!x",
    "secret=qWeRtYuIoPaSdFgHjKlZ here": "qWeRtYuIoPaSdFgHjKlZ",
    "api_token = 04dbebab91ab85687d33eeaaf9ac699e1188f962 thhantou": "04dbebab91ab85687d33eeaaf9ac699e1188f962",
    "Bearer: abcDEF123_abcDEF123.eyJhbGciOiJIUzI1NiJ9abcdefGHIJ.sflKxwRJSMeKKF2QT4fwpMeJf36 x": "abcDEF123_abcDEF123.eyJhbGciOiJIUzI1NiJ9abcdefGHIJ.sflKxwRJSMeKKF2QT4fwpMeJf36",
}


def test_secrets_of_all_kinds(spark):
    df = spark.createDataFrame([(i, t) for i, t in enumerate([*KEPT, *HIDDEN])], "doc_id long, text string")
    rows = {r.doc_id: r.text for r in secret_scan.redact(df).collect()}
    for i, t in enumerate(KEPT):
        assert rows[i] == t
    for i, (t, hidden) in enumerate(HIDDEN.items(), len(KEPT)):
        assert rows[i] == t.replace(hidden, secret_scan.MASK)
    # a longer token that holds a secret's characters stays
    both = "token = 04dbebab91ab85687d33eeaaf9ac699e1188f962 and path/04dbebab91ab85687d33eeaaf9ac699e1188f962/index_of_the_file"
    got = secret_scan.redact(spark.createDataFrame([(1, both)], "doc_id long, text string")).first().text
    assert got == both.replace(" 04dbebab91ab85687d33eeaaf9ac699e1188f962", " " + secret_scan.MASK)


def test_planted_secrets(spark):
    """Every planted key of the documents is found, and nothing else is called a secret."""
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    rows = secret_scan.findings(docs.select("doc_id", "text")).collect()
    planted = sum(len(re.findall('(?i:token) = "[0-9a-f]{40}"', r.text)) for r in docs.collect())
    assert planted and sum(r.is_secret for r in rows) == planted


def test_corpus_words(spark):
    docs = spark.createDataFrame([(i, f"alpha beta{i} Alpha gamma_x alphabet {'rarely' if i < 10 else ''}") for i in range(50)], "doc_id long, text string")
    assert secret_scan.corpus_words(docs) == ["alpha", "alphabet"]
    assert secret_scan.corpus_words(docs, most=1) == ["alpha"] and secret_scan.corpus_words(docs.limit(0)) == []


def test_forest_on_findings_it_has_not_seen():
    forest = secret_scan.default_forest()
    fresh = secret_scan.labelled_findings(60, seed=99)
    right = sum((secret_scan.vote(forest, secret_scan.finding_features(*x[:4])) >= 0.5) == bool(x[4]) for x in fresh)
    assert right / len(fresh) > 0.95


def test_redaction(odd, odd_rows, none):
    rows = {r.doc_id: r for r in secret_scan.redact(odd).collect()}
    assert secret_scan.MASK in rows[12].text and "9233a8ec" not in rows[12].text and rows[12].n_chars == len(rows[12].text)
    texts = {r[0]: r[1] for r in odd_rows}
    assert all(rows[i].text == texts[i] for i in rows if i != 12)
    assert secret_scan.redact(odd).columns == odd.columns
    assert secret_scan.redact(none).count() == secret_scan.findings(none).count() == 0
