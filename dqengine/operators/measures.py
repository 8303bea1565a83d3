"""Cost and accuracy measures."""

from __future__ import annotations

import json
import time
import uuid
from collections.abc import Callable
from dataclasses import dataclass
from pathlib import Path
from statistics import median

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .lineage import settled


@dataclass
class Timing:
    """Seconds in all, for making blocks, for the rest; status is done, failed or stopped."""

    total: float
    blocking: float = 0.0
    verify: float = 0.0
    status: str = "done"


def timed(make: Callable[[], DataFrame], path: str | None = None, limit_s: float | None = None) -> Timing:
    """Reads, cleans and stores: into ``path`` as Parquet, else into the noop sink.

    With ``limit_s`` its jobs are cancelled at that age and the status is ``stopped``.
    """
    import threading

    began = time.perf_counter()
    stopped = threading.Event()
    timer = None
    try:
        df = make()
        context = df.sparkSession.sparkContext
        if limit_s is not None:
            group = f"timed-{uuid.uuid4().hex}"
            context.setJobGroup(group, "stopped at an age", interruptOnCancel=True)
            timer = threading.Timer(limit_s, lambda: (stopped.set(), context.cancelJobGroup(group)))
            timer.start()
        writer = df.write.mode("overwrite")
        writer.parquet(path) if path else writer.format("noop").save()
        status = "done"
    except Exception:
        if limit_s is None and not stopped.is_set():
            raise
        status = "stopped" if stopped.is_set() else "failed"
    finally:
        if timer:
            timer.cancel()
            context.setLocalProperty("spark.jobGroup.id", None)
    return Timing(time.perf_counter() - began, status=status)


def timed_parts(blocks: Callable[[], DataFrame], verify: Callable[[DataFrame], DataFrame]) -> Timing:
    """The time to make blocks, then the time to verify over them."""
    began = time.perf_counter()
    made = settled(blocks())
    middle = time.perf_counter()
    verify(made).write.format("noop").mode("overwrite").save()
    end = time.perf_counter()
    return Timing(end - began, middle - began, end - middle)


def slowdown(make: Callable[[], DataFrame], baseline: Callable[[], DataFrame]) -> float:
    return timed(make).total / max(1e-9, timed(baseline).total)


def _rates(errors, updates, correct) -> list:
    """precision, recall, f1; 1 where there was nothing to suggest or nothing wrong."""
    p = F.when(updates == 0, 1.0).otherwise(correct / updates)
    r = F.when(errors == 0, 1.0).otherwise(correct / errors)
    f = F.when(p + r == 0, 0.0).otherwise(2 * p * r / (p + r))
    return [F.round(p, 6).alias("precision"), F.round(r, 6).alias("recall"), F.round(f, 6).alias("f1")]


def accuracy(repairs: DataFrame, truth: DataFrame, dirty: str = "dirty_name", clean: str = "clean_name") -> DataFrame:
    """One row: errors, updates, correct, precision, recall, f1.  ``repairs``: (term, suggestion), ``truth``: rows with
    the dirty and the clean value."""
    fix = repairs.select(F.col("term").alias("_term"), "suggestion")
    both = truth.join(fix, truth[dirty] == fix["_term"], "left")
    wrong = F.col(dirty) != F.col(clean)
    counts = both.agg(
        F.count_if(wrong).alias("errors"), F.count_if(F.col("suggestion").isNotNull()).alias("updates"), F.count_if(F.col("suggestion") == F.col(clean)).alias("correct")
    )
    return counts.select("*", *_rates(F.col("errors"), F.col("updates"), F.col("correct")))


#: Most true pairs that are sent to every executor; beyond it found and true pairs are joined by shuffle.
BROADCAST_PAIRS = 200_000


def pair_accuracy(pairs: DataFrame, truth: DataFrame, once: bool = False) -> DataFrame:
    """One row over (id_a, id_b): errors (true pairs), updates (found), correct, and the rates.

    ``once``: no pair is found twice; then found pairs are counted where they are made, if few are true.
    """
    true = truth.select("id_a", "id_b").distinct().withColumn("true", F.lit(1))
    if once:
        true = settled(true)
    if once and (n := true.count()) <= BROADCAST_PAIRS:
        both = pairs.select("id_a", "id_b").join(F.broadcast(true), ["id_a", "id_b"], "left")
        counts = both.agg(F.lit(n).cast("long").alias("errors"), F.count(F.lit(1)).alias("updates"), F.count("true").alias("correct"))
    else:
        found = pairs.select("id_a", "id_b").distinct().withColumn("found", F.lit(1))
        counts = found.join(true, ["id_a", "id_b"], "full").agg(
            F.count("true").alias("errors"), F.count("found").alias("updates"), F.count_if(F.col("true").isNotNull() & F.col("found").isNotNull()).alias("correct")
        )
    return counts.select("*", *_rates(F.col("errors"), F.col("updates"), F.col("correct")))


def block_stats(blocks: DataFrame) -> DataFrame:
    """One row: n_blocks, max_block, avg_block, comparisons (pairs inside blocks)."""
    n = F.col("n")
    return blocks.groupBy("block_key").agg(F.count(F.lit(1)).alias("n")).agg(
        F.count(F.lit(1)).alias("n_blocks"), F.max(n).alias("max_block"), F.round(F.avg(n), 6).alias("avg_block"), F.sum((n * (n - 1) / 2).cast("long")).alias("comparisons")
    )


def reduction(candidates: int, left: int, right: int) -> float:
    """Share of the cross product that blocking spares; negative where pairs meet more often than there are pairs."""
    return 1 - candidates / max(1, left * right)


def completeness(found: int, all_matches: int) -> float:
    return 1.0 if not all_matches else found / all_matches


def shuffle_profile(spark: SparkSession, event_log: str) -> DataFrame:
    """(stage, write_bytes, records, max_task_ms, median_task_ms) from an event log file."""
    stages: dict[int, list] = {}
    for line in Path(event_log).open(errors="replace"):
        e = json.loads(line)
        if e.get("Event") == "SparkListenerTaskEnd" and e.get("Task Metrics"):
            m = e["Task Metrics"]
            w = m.get("Shuffle Write Metrics", {})
            stages.setdefault(e["Stage ID"], []).append((w.get("Shuffle Bytes Written", 0), w.get("Shuffle Records Written", 0), m.get("Executor Run Time", 0)))
    rows = [(k, sum(x[0] for x in v), sum(x[1] for x in v), max(x[2] for x in v), float(median(x[2] for x in v))) for k, v in sorted(stages.items())]
    return spark.createDataFrame(rows, "stage int, write_bytes long, records long, max_task_ms long, median_task_ms double")


def region_balance_rows(spark: SparkSession, regions) -> DataFrame:
    rows = [(r.number, int(r.weight), r.grid[0] * r.grid[1]) for r in regions]
    return spark.createDataFrame(rows, "region int, weight long, parts int")


def format_sizes(paths: dict[str, str]) -> dict[str, int]:
    """Bytes of each written form, in whatever store it lies."""
    spark = SparkSession.getActiveSession()
    conf, path = spark.sparkContext._jsc.hadoopConfiguration(), spark.sparkContext._jvm.org.apache.hadoop.fs.Path
    return {k: int(path(p).getFileSystem(conf).getContentSummary(path(p)).getLength()) for k, p in paths.items()}
