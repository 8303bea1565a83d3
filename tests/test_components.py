"""Clusters made a component at a time against the same by rounds of joins, and counts made where pairs are found."""

import random

import pytest

from dqengine.operators import pairs as P
from dqengine.operators.measures import pair_accuracy


@pytest.fixture(scope="module")
def graph(spark):
    draw = random.Random(5)
    near = {tuple(sorted(draw.sample(range(g * 20, g * 20 + 12), 2))) for g in range(6) for _ in range(9 + 4 * g)}
    df = spark.createDataFrame([(a, b, draw.choice([0.05, 0.1, 0.12, 0.3])) for a, b in sorted(near)], "id_a long, id_b long, dist double")
    return df.repartition(4).cache(), spark.createDataFrame([(i,) for i in range(130)], "rec_id long")


def rows(df):
    return sorted(map(tuple, df.select("rec_id", "cluster_id").collect()))


@pytest.mark.parametrize("method", ["density", "correlation", "complete"])
def test_components_alone_equal_rounds(graph, monkeypatch, method):
    pairs, ids = graph
    run = {
        "density": lambda: P.density_clusters(pairs, 3),
        "correlation": lambda: P.correlation_clusters(pairs, ids),
        "complete": lambda: P.hierarchical_complete(pairs, ids, 0.2),
    }[method]
    got = rows(run())
    assert len({c for _, c in got}) > 3
    monkeypatch.setattr(P, "ALONE", 8)
    assert got == rows(run())
    for most in (9, 0):
        monkeypatch.setattr(P, "COMPONENT", most)
        assert got == rows(run())


def test_found_pairs_are_counted_without_a_shuffle(spark):
    found = spark.createDataFrame([(i, i + 1) for i in range(50)], "id_a long, id_b long")
    true = spark.createDataFrame([(i, i + 1) for i in range(40, 60)] + [(41, 42)], "id_a long, id_b long")
    once = pair_accuracy(found, true, once=True)
    assert once.collect() == pair_accuracy(found, true).collect()
    plan = once._jdf.queryExecution().optimizedPlan().toString()
    assert "FullOuter" not in plan and "LeftOuter" in plan
