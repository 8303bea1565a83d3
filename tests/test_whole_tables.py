"""Queries against brute force over the whole smallest tables, without SQL."""

from collections import defaultdict

import pyarrow.parquet as pq
import pytest

from dqengine import registry

QUERIES = registry.queries()


def rows_of(sf, name, *columns):
    held = pq.read_table(f"{sf}/{name}.parquet", columns=list(columns)).to_pydict()
    return list(zip(*(held[c] for c in columns)))


def got(spark, sf, name, *columns):
    return sorted(tuple(r[c] for c in columns) for r in QUERIES[name](spark, sf).collect())


@pytest.mark.parametrize("name", ["theta_matrix", "theta_cross_baseline", "theta_minmax_baseline"])
def test_theta_joins_every_order(spark, sf, name):
    suppliers, orders = rows_of(sf, "supplier", "s_suppkey", "s_acctbal"), rows_of(sf, "orders", "o_orderkey", "o_totalprice")
    pairs = [(s, o) for s, b in suppliers for o, p in orders if b * 40 < p]
    assert got(spark, sf, name, "n", "s_keys", "o_keys") == [(len(pairs), sum(s for s, _ in pairs), sum(o for _, o in pairs))]


def test_outer_theta_joins_every_order(spark, sf):
    orders, want = rows_of(sf, "orders", "o_orderkey", "o_totalprice"), []
    for (r,) in rows_of(sf, "region", "r_regionkey"):
        want += [(r, o) for o, p in orders if r * 120000.0 < p] or [(r, -1)]
    found = QUERIES["theta_outer"](spark, sf).fillna(-1, "o_orderkey").collect()
    assert sorted((r.r_regionkey, r.o_orderkey) for r in found) == sorted(want)


def distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        last, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
    return row[-1]


def test_cross_product_compares_every_record(spark, sf):
    from dqengine.sources.tables import load

    texts = sorted((r.rec_id, f"{r.name}|{r.phone}") for r in load(spark, sf, "cust_dups").collect())
    near = lambda a, b: 5 * distance(a, b) < max(len(a), len(b))
    want = [(i, j) for n, (i, a) in enumerate(texts) for j, b in texts[n + 1 :] if near(a, b)]
    assert got(spark, sf, "dup_crossproduct_baseline", "id_a", "id_b") == want


def test_lateral_join_of_every_order(spark, sf):
    lines, want = defaultdict(list), []
    for o, n, p, s, e in rows_of(sf, "lineitem", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice"):
        lines[o].append((-e, p, n, s))
    for (o,) in rows_of(sf, "orders", "o_orderkey"):
        want += [(o, n, p) for _, p, n, _ in sorted(lines[o])[:2]]
    assert got(spark, sf, "join_lateral", "o_orderkey", "l_linenumber", "l_partkey") == sorted(want)


def test_concatenation_of_every_order(spark, sf):
    groups = defaultdict(list)
    for o, n, s in rows_of(sf, "lineitem", "l_orderkey", "l_linenumber", "l_suppkey"):
        groups[o, n].append(s)
    want = sorted((*k, len(v), len(set(v))) for k, v in groups.items() if len(set(v)) > 1)
    assert got(spark, sf, "udaf_concat", "l_orderkey", "l_linenumber", "n_rows", "n_rhs") == want


@pytest.mark.parametrize("name, flag", [("lang_term", "term1"), ("lang_all", "term3"), ("unified_running_example", "term")])
def test_clean_names_are_not_misspelt(spark, sf, name, flag):
    from dqengine.sources.tables import load

    clean = {n for (n,) in rows_of(sf, "customer", "c_name")}
    grams = lambda x: {x[i : i + 6] for i in range(len(x) - 5)}
    near = lambda a, b: 5 * distance(a, b) < max(len(a), len(b)) and grams(a) & grams(b)
    records = load(spark, sf, "cust_dups").select("rec_id", "name").collect()
    want = sorted(r.rec_id for r in records if r.name not in clean and any(near(r.name, c) for c in clean))
    assert sorted(r.rec_id for r in QUERIES[name](spark, sf).collect() if r[flag]) == want


@pytest.mark.parametrize("name, most", [("dup_docs_prefix", None), ("dup_docs_uniform", 10)])
def test_titles_of_every_script_are_blocked(spark, sf, name, most):
    blocks, want = defaultdict(list), []
    for i, t, n in rows_of(sf, "documents", "doc_id", "text", "n_chars"):
        blocks[t[:30]].append((i, n))
    for title, held in blocks.items():
        if most is None or len(held) <= most:
            want += [(i, j, title) for i, a in held for j, b in held if i < j and 10 * min(a, b) > 8 * max(a, b)]
    assert any(not t.isascii() for _, _, t in want)
    assert got(spark, sf, name, "id_a", "id_b") == sorted((i, j) for i, j, _ in want)
