"""Streams with late rows and sinks; measures over logs and files; file formats."""

import json

from pyspark.sql import functions as F

from dqengine.operators import measures as E
from dqengine.operators.theta import plan_regions
from dqengine.registry import streams
from dqengine.sources import formats
from dqengine.sources.tables import load
from dqengine.streaming import checks as S


def test_late_rows_are_dropped_and_counted(spark, sf):
    dropped = streams.st_late(spark, sf).first().dropped
    path = streams.split_events(spark, sf, late=True)
    query = S.drain(S.tumbling(S.read_events(spark, path)), "late_out")
    kept = spark.table("late_out").agg(F.sum("n")).first()[0]
    assert dropped > 0 and S.late_rows(query) == dropped
    # windows still open at the end are not put out in append mode
    assert kept + dropped <= load(spark, sf, "events").count()


def test_batches_and_parquet_sink(spark, sf, tmp_path):
    seen = []
    path = streams.split_events(spark, sf)
    S.each_batch(S.running_fd(S.read_events(spark, path), "user_id", "event_type"), lambda df, i: seen.append((i, df.count())), f"file://{tmp_path}/c1")
    assert len(seen) >= 2
    out = f"file://{tmp_path}/out"
    words = spark.createDataFrame([("click",)], "entry string")
    S.to_parquet(S.known_terms(S.read_events(spark, path), words, "event_type", "entry").select("event_id", "valid"), out, f"file://{tmp_path}/c2")
    back = spark.read.parquet(out)
    assert back.count() == load(spark, sf, "events").count()
    assert back.filter("valid").count() == load(spark, sf, "events").filter("event_type = 'click'").count()


def test_shuffle_profile(spark, tmp_path):
    log = tmp_path / "log"
    task = lambda stage, size, ms: json.dumps({"Event": "SparkListenerTaskEnd", "Stage ID": stage, "Task Metrics": {"Executor Run Time": ms, "Shuffle Write Metrics": {"Shuffle Bytes Written": size, "Shuffle Records Written": 2}}})
    log.write_text("\n".join([json.dumps({"Event": "Other"}), task(0, 10, 5), task(0, 30, 15), task(1, 1, 7)]))
    assert [tuple(r) for r in E.shuffle_profile(spark, str(log)).collect()] == [(0, 40, 4, 15, 10.0), (1, 1, 2, 7, 7.0)]


def test_region_rows(spark, sf):
    df = load(spark, sf, "orders")
    _, regions = plan_regions(df, "o_totalprice", df, "o_totalprice", "<", 8)
    assert E.region_balance_rows(spark, regions).count() == len(regions)


def test_formats_keep_awkward_text(spark, tmp_path):
    rows = [(1, 1, "user", 'say "hi", twice\nand go'), (1, 2, "bot", "a,b;c"), (2, 1, "user", "é < & >")]
    flat = spark.createDataFrame(rows, formats.FLAT)
    nested = formats.nest_turns(flat)
    for kind in ("json", "orc", "parquet", "xml"):
        path = f"file://{tmp_path}/{kind}"
        formats.write(nested, path, kind)
        assert sorted(map(tuple, formats.flat_turns(formats.read(spark, path, kind, formats.NESTED)).collect())) == rows
    path = f"file://{tmp_path}/csv"
    formats.write(flat, path, "csv")
    assert sorted(map(tuple, formats.read(spark, path, "csv", formats.FLAT).collect())) == rows
    assert E.format_sizes({"csv": str(tmp_path / "csv")})["csv"] > 0
    empty = spark.createDataFrame([(3, [])], formats.NESTED)
    assert formats.flat_turns(empty).count() == 0 and formats.flat_turns(empty, True).count() == 1
