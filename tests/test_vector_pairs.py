"""Pairs of near vectors by cells, against brute force."""

import math
import random
from decimal import ROUND_HALF_UP, Decimal

import pytest

from dqengine import registry
from dqengine.operators.duplicates import dedup_vectors


@pytest.mark.parametrize("cap", [7, 1000])
def test_near_vectors_are_all_pairs(spark, cap):
    rng = random.Random(4)
    rows = [(i, "ab"[i % 7 > 4], [rng.choice([0.1, 0.7, -1.5, 1e3]) for _ in range(rng.choice([2, 3, 3]))]) for i in range(150)]
    rows += [(200, "a", None), (201, "a", [0.1, None, 0.7]), (202, "a", [math.nan] * 3), (203, "a", [math.inf] * 3), (204, "a", []), (205, "a", []), (206, "c", [1.0])]
    df = spark.createDataFrame(rows, "vec_id long, block_key string, v array<double>")

    def distance(x, y):
        if x is None or y is None or len(x) != len(y) or None in x + y:
            return math.nan
        total = 0.0
        for p, q in zip(x, y):
            total += (p - q) * (p - q)
        return math.sqrt(total)

    want = [(i, j, distance(x, y)) for i, k, x in rows for j, m, y in rows if i < j and k == m and distance(x, y) < 1.7]
    for once in (True, False):
        found = dedup_vectors(df.repartition(3), "vec_id", "v", 1.7, cap, once)
        assert sorted((r.id_a, r.id_b, r.dist) for r in found.collect()) == want
    twice = dedup_vectors(df.unionAll(df), "vec_id", "v", 1.7, cap, once=True)
    assert twice.count() == len(want)


def test_vectors_are_compared_by_cells(spark, sf):
    assert "FlatMapGroupsInArrow" in registry.queries()["dup_embeddings_euclid"](spark, sf)._jdf.queryExecution().optimizedPlan().toString()


def test_distances_are_rounded_as_decimals(spark):
    from pyspark.sql import functions as F

    from dqengine.registry.dups import four_digits

    rng = random.Random(2)
    held = [0.0, 5.99995, 1.00005, 0.00005, 2.00015, 3.12345, 4.99994999999] + [rng.randrange(60_000) / 1e4 + 5e-5 for _ in range(500)] + [rng.random() * 6 for _ in range(500)]
    df = spark.createDataFrame([(x,) for x in held], "x double").select("x", four_digits(F.col("x")).alias("r"))
    for r in df.collect():
        assert r.r == float(Decimal(repr(r.x)).quantize(Decimal("0.0001"), ROUND_HALF_UP))
