"""Streaming queries: the events as a file stream, drained, against the batch result of the same rows."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.lineage import scratch
from ..sources.tables import load
from ..streaming import checks as S

STEPS = 4


def split_events(s, d, late: bool = False, order: bool = True) -> str:
    """The events in ``STEPS`` folders' files by time; with ``late`` every fiftieth event goes to the last file."""
    path = scratch(s, "events")
    df = load(s, d, "events")
    t = F.unix_micros(F.col("ts").cast("timestamp"))
    lo, hi = df.agg(F.min(t), F.max(t)).first()
    width = max(1, (hi - lo) // STEPS + 1)
    part = ((t - F.lit(lo)) / width).cast("int")
    if late:
        part = F.when(F.col("event_id") % 50 == 0, STEPS - 1).otherwise(part)
    rows = df.withColumn("_part", part)
    for i in range(STEPS):
        rows.filter(F.col("_part") == i).drop("_part").coalesce(1).write.mode("append").parquet(path)
    return path


def table_of(s, stream: DataFrame, mode: str = "append") -> DataFrame:
    """What a stream puts out, a folder a batch, so that a batch run again replaces itself; nothing is held in the driver.
    ``complete`` has it all in the last batch."""
    path, batches = scratch(s, "stream"), []

    def store(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/part-{number}")
        batches.append(number)

    S.each_batch(stream, store, scratch(s, "stream-progress"), mode)
    wanted = sorted(set(batches))[-1:] if mode == "complete" else sorted(set(batches))
    return s.read.schema(stream.schema).parquet(*[f"{path}/part-{n}" for n in wanted]) if wanted else s.createDataFrame([], stream.schema)


def events(s, d) -> DataFrame:
    return S.read_events(s, split_events(s, d))


def closed(df: DataFrame) -> DataFrame:
    return df.withColumn("start", F.col("start").cast("timestamp_ntz"))


def st_fd(s, d):
    """The last state of each key; a key is put out again whenever its state changes."""
    out = table_of(s, S.running_fd(events(s, d), "user_id", "event_type"), "update")
    return out.groupBy("user_id").agg(F.max_by(F.struct("lo", "hi"), "n_rows").alias("x"), F.max("n_rows").alias("n_rows")).select("user_id", "x.lo", "x.hi", "n_rows")


def counted(s, stream: DataFrame) -> DataFrame:
    """Windows as they last stood; state behind the watermark is given up."""
    return closed(table_of(s, stream, "update").groupBy("start", "event_type").agg(F.max("n").alias("n")))


def st_term_static(s, d):
    dictionary = s.createDataFrame([("click",), ("view",)], "entry string")
    return table_of(s, S.known_terms(events(s, d), dictionary, "event_type", "entry")).select("event_id", "event_type", "valid")


def st_interval_join(s, d):
    ev = lambda kind: S.read_events(s, path).filter(F.col("event_type") == kind)
    path = split_events(s, d)
    return table_of(s, S.followed_by(ev("click"), ev("purchase"), "10 minutes"))


def st_late(s, d):
    """(dropped): rows behind the watermark, counted by the state operator."""
    stream = S.tumbling(S.read_events(s, split_events(s, d, late=True)))
    query = S.each_batch(stream, lambda batch, _: batch.write.format("noop").mode("append").save(), scratch(s, "stream-progress"), "append")
    return s.createDataFrame([(S.late_rows(query),)], "dropped long")


def st_custom_state(s, d):
    out = table_of(s, S.violation_counts(events(s, d), "value >= 10"), "update")
    return out.groupBy("user_id").agg(F.max("n_bad").alias("n_bad"))


QUERIES = {
    "st_tumbling": lambda s, d: counted(s, S.tumbling(events(s, d))),
    "st_sliding": lambda s, d: counted(s, S.sliding(events(s, d))),
    "st_session": lambda s, d: closed(table_of(s, S.sessions(events(s, d)), "complete")),
    "st_dedup": lambda s, d: table_of(s, S.deduplicated(events(s, d), "1 day")).select("user_id", "event_type", F.col("hour").cast("timestamp_ntz").alias("hour")),
    "st_fd": st_fd,
    "st_term_static": st_term_static,
    "st_interval_join": st_interval_join,
    "st_late": st_late,
    "st_custom_state": st_custom_state,
}
ORACLES = {
    "st_tumbling": "select date_trunc('hour', ts) as start, event_type, count(*) as n from events group by all",
    "st_sliding": "select time_bucket(interval 15 minutes, ts) - o * interval 15 minutes as start, event_type, count(*) as n from events, range(0, 4) t(o) group by all",
    "st_session": "with g as (select user_id, ts, case when ts < lag(ts) over w + interval 30 minutes then 0 else 1 end as fresh from events window w as (partition by user_id order by ts)), n as (select user_id, ts, sum(fresh) over (partition by user_id order by ts rows unbounded preceding) as k from g) select user_id, min(ts) as start, count(*) as n from n group by user_id, k",
    "st_dedup": "select distinct user_id, event_type, date_trunc('hour', ts) as hour from events",
    "st_fd": "select user_id, min(event_type) as lo, max(event_type) as hi, count(*) as n_rows from events group by user_id having min(event_type) < max(event_type)",
    "st_term_static": "select event_id, event_type, event_type in ('click', 'view') as valid from events",
    "st_interval_join": "select a.user_id as a_user, a.event_id as a_id, b.event_id as b_id from events a join events b on a.user_id = b.user_id and a.event_type = 'click' and b.event_type = 'purchase' and b.ts > a.ts and b.ts <= a.ts + interval 10 minutes",
    "st_custom_state": "select user_id, count(*) filter (where not (value >= 10)) as n_bad from events group by user_id",
}
