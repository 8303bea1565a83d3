"""Cleaning on streams.  A monoid's merge is a state update, so the batch aggregates run unchanged as states."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.query import StreamingQuery

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def read_events(spark: SparkSession, folder: str, files_per_trigger: int = 1) -> DataFrame:
    """A stream of Parquet files with declared schema; ``ts`` becomes the event time."""
    found = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger).parquet(folder)
    return found.withColumn("ts", F.col("ts").cast("timestamp"))


def tumbling(events: DataFrame, width: str = "1 hour", late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.window("ts", width), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("window.start").alias("start"), "event_type", "n")


def sliding(events: DataFrame, width: str = "1 hour", step: str = "15 minutes", late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.window("ts", width, step), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("window.start").alias("start"), "event_type", "n")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap), "user_id").agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("session_window.start").alias("start"), "n")


def deduplicated(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """The first event of each (user, type, hour) within the watermark."""
    hourly = events.withColumn("hour", F.date_trunc("hour", "ts"))
    return hourly.withWatermark("ts", late).dropDuplicatesWithinWatermark(["user_id", "event_type", "hour"]).select("user_id", "event_type", "hour")


def running_fd(events: DataFrame, lhs: str, rhs: str) -> DataFrame:
    """Left values with more than one right value so far: a minimum and a maximum for each key."""
    states = events.groupBy(lhs).agg(F.min(rhs).alias("lo"), F.max(rhs).alias("hi"), F.count(F.lit(1)).alias("n_rows"))
    return states.filter("lo < hi")


def known_terms(events: DataFrame, dictionary: DataFrame, term: str, entry: str) -> DataFrame:
    """Stream rows with ``valid``: whether a static dictionary holds the term."""
    known = dictionary.select(F.col(entry).alias("_entry")).distinct()
    return events.join(known, F.col(term) == F.col("_entry"), "left").withColumn("valid", F.col("_entry").isNotNull()).drop("_entry")


def followed_by(first: DataFrame, second: DataFrame, within: str = "10 minutes", late: str = "10 minutes") -> DataFrame:
    """Pairs of events of one user, the second at most ``within`` after the first; state is kept for that horizon."""
    a = first.select(F.col("event_id").alias("a_id"), F.col("user_id").alias("a_user"), F.col("ts").alias("a_ts")).withWatermark("a_ts", late)
    b = second.select(F.col("event_id").alias("b_id"), F.col("user_id").alias("b_user"), F.col("ts").alias("b_ts")).withWatermark("b_ts", late)
    return a.join(b, F.expr(f"a_user = b_user and b_ts > a_ts and b_ts <= a_ts + interval {within}")).select("a_user", "a_id", "b_id")


def violation_counts(events: DataFrame, rule: str, key: str = "user_id") -> DataFrame:
    """A custom state for each key: how many of its rows broke ``rule``."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def update(k, frames, state: GroupState):
        n = state.get[0] if state.exists else 0
        for f in frames:
            n += int(f["_bad"].sum())
        state.update((n,))
        yield pd.DataFrame({key: [k[0]], "n_bad": [n]})

    rows = events.select(key, F.when(F.expr(rule), 0).otherwise(1).alias("_bad"))
    return rows.groupBy(key).applyInPandasWithState(update, f"{key} long, n_bad long", "n long", "update", GroupStateTimeout.NoTimeout)


def drain(df: DataFrame, name: str, mode: str = "append") -> StreamingQuery:
    """Runs over all that is available into a table in memory; waits for the end."""
    query = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    query.awaitTermination()
    return query


def to_parquet(df: DataFrame, path: str, checkpoint: str) -> StreamingQuery:
    query = df.writeStream.format("parquet").option("path", path).option("checkpointLocation", checkpoint).outputMode("append").trigger(availableNow=True).start()
    query.awaitTermination()
    return query


def each_batch(df: DataFrame, fn, checkpoint: str, mode: str = "update") -> StreamingQuery:
    """``fn(batch, id)`` on every micro-batch; with an idempotent write by id, effects are exactly once."""
    query = df.writeStream.foreachBatch(fn).option("checkpointLocation", checkpoint).outputMode(mode).trigger(availableNow=True).start()
    query.awaitTermination()
    return query


def late_rows(query: StreamingQuery) -> int:
    """Rows the watermark dropped in all batches."""
    return sum(int(op.get("numRowsDroppedByWatermark", 0)) for p in query.recentProgress for op in p["stateOperators"])
