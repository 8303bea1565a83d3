"""Queries against their DuckDB counterparts on the smallest tables."""

import datetime
import decimal
import glob
import os

import duckdb
import pytest

from dqengine import registry

QUERIES, ORACLES = registry.queries(), registry.oracles()
#: Minutes long together; the driver compares them at a larger size.
LONG = {"dup_customer_qgram", "term_accuracy", "term_comparisons", "theta_outer", "st_interval_join", "lang_all", "lang_term", "unified_running_example", "term_accuracy_by_noise", "term_words_accuracy"}


def plain(x):
    if isinstance(x, bool) or x is None:
        return x
    if isinstance(x, decimal.Decimal):
        x = float(x)
    if isinstance(x, float):
        return round(x, 8)
    if isinstance(x, (datetime.date, datetime.datetime)):
        return str(x)
    return x


def table(columns, rows):
    order = sorted(range(len(columns)), key=lambda i: columns[i])
    return sorted(repr(tuple(plain(r[i]) for i in order)) for r in rows)


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for f in glob.glob(f"{sf}/*.parquet"):
        con.sql(f"create view {os.path.basename(f)[:-8]} as select * from '{f}'")
    return con


@pytest.mark.parametrize("name", sorted(set(ORACLES) - LONG))
def test_against_duckdb(spark, sf, duck, name):
    df = QUERIES[name](spark, sf)
    want = duck.sql(ORACLES[name])
    assert sorted(df.columns) == sorted(want.columns)
    assert table(df.columns, df.collect()) == table(want.columns, want.fetchall())


def test_names_are_unique():
    assert len(QUERIES) == sum(len(g.QUERIES) for g in registry._groups())
    assert set(ORACLES) <= set(QUERIES)


def test_queries_are_listed_without_a_session():
    import subprocess
    import sys

    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    done = subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; assert len(e.queries()) >= len(e.oracle_sql()) > 150"], cwd=root, capture_output=True, text=True)
    assert done.returncode == 0, done.stderr
