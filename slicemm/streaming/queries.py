"""Streaming queries on the events table, each run to its end, with SQL over the rows that it accepts."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..sources.io import read_table
from ..sources.scratch import scratch
from ..workloads import EVENT_TYPES, definition
from . import products as st

QUERIES: dict = {}
SQL: dict[str, str] = {}


def add(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return keep


WEIGHTS = [(t, k, float((i + 1) * (k + 1))) for i, t in enumerate(EVENT_TYPES) for k in range(3)]
add("S1_stream_times_static", "select user_id as \"row\", col, sum(w) as v from events join (values " + ", ".join(f"('{t}', {k}::bigint, {w}::double)" for t, k, w in WEIGHTS) + ") s(event_type, col, w) using (event_type) group by 1, 2")(
    lambda s, d: st.run(st.stream_times_static(st.events_stream(s, d), s.createDataFrame(WEIGHTS, "event_type string, col bigint, w double")), "complete")
)


def _hourly(df, where="true"):
    return df.where(where).select(F.col("user_id").alias("row"), F.expr("(unix_seconds(ts) - 1704067200) div 3600").alias("col")).groupBy("row", "col").agg(F.count(F.lit(1)).cast("double").alias("v"))


add("S2_maintained_product", f'with m as ({definition("UH", "duck")}) select a."row" as "row", b."row" as col, sum(a.v * b.v) as v from m a join m b on a.col = b.col group by 1, 2')(lambda s, d: st.maintain_product(s, st.drops(s, d), _hourly))
add("S3_tumbling_window", "select user_id, cast(epoch(date_trunc('hour', ts)) as bigint) as at, count(*) as v from events group by 1, 2")(lambda s, d: st.run(st.tumbling(st.events_stream(s, d)), "complete"))
add("S4_sliding_window", """select event_type, at_hour as "at", count(*) as v from (select event_type, unnest([cast(epoch(date_trunc('hour', ts)) as bigint), cast(epoch(date_trunc('hour', ts)) as bigint) - 3600]) as at_hour from events) t group by 1, 2""")(lambda s, d: st.run(st.sliding(st.events_stream(s, d)), "complete"))
add(
    "S5_session_window",
    "select user_id, min(us) as at, count(*) as v from (select user_id, us, sum(fresh) over (partition by user_id order by us, event_id) as s from (select user_id, event_id, epoch_us(ts) as us, case when epoch_us(ts) - lag(epoch_us(ts)) over (partition by user_id order by ts, event_id) < 1800000000 then 0 else 1 end as fresh from events)) group by user_id, s",
)(lambda s, d: st.run(st.sessions(st.events_stream(s, d)), "complete"))


def _late(s, d):
    """A last drop of rows from before the first event: too late for the watermark, so not counted."""
    old = read_table(s, d, "events").where("event_id < 50").withColumn("event_id", F.col("event_id") + 10**9).withColumn("ts", F.expr("cast(ts as timestamp) - interval 400 days"))
    stream = st.stream_drops(s, st.drops(s, d, extra=old)).withWatermark("ts", "2 hours")
    return st.run(st.tumbling(stream, "1 day"), "update")


def _watermark(s, d):
    newest = _late(s, d).groupBy("user_id", "at").agg(F.max("v").alias("v"))
    first = read_table(s, d, "events").agg(F.min(F.unix_seconds(F.col("ts").cast("timestamp")))).first()[0]
    return newest.where(F.col("at") < first - 86400).agg(F.count(F.lit(1)).alias("late_windows"))


add("S6_watermark", "select cast(0 as bigint) as late_windows")(_watermark)
add("S7_stream_stream_join", "select a.event_id as click_id, b.event_id as error_id from events a join events b on a.user_id = b.user_id and a.event_type = 'click' and b.event_type = 'error' and b.ts between a.ts - interval 1 hour and a.ts + interval 1 hour")(lambda s, d: st.run(st.interval_join(st.events_stream(s, d)), "append"))
add("S8_custom_state", "select user_id, count(*) as events, round(sum(value), 4) as total from events group by 1")(lambda s, d: st.run(st.running_rows(st.stream_drops(s, st.drops(s, d)).select("user_id", "value")), "update").groupBy("user_id").agg(F.max("events").alias("events"), F.round(F.max_by("total", "events"), 4).alias("total")))


def _replayed(s, d):
    """One of the drops comes twice; ids are kept once."""
    again = read_table(s, d, "events").where("event_id % 4 = 3").withColumn("ts", F.col("ts").cast("timestamp"))
    stream = st.stream_drops(s, st.drops(s, d, extra=again)).withWatermark("ts", "2000 days").dropDuplicatesWithinWatermark(["event_id"])
    return st.run(stream.select("event_id", "event_type"), "append").groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))


add("S9_dedup_within_watermark", "select event_type, count(*) as n from events group by 1")(_replayed)


def _restarted(s, d):
    """The same checkpoint is run twice with a new drop between; the state goes on."""
    path, checkpoint, out = st.drops(s, d, 2), scratch(s, "state"), scratch(s, "out")
    count = lambda: st.stream_drops(s, path).groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))
    st.run(count(), "complete", checkpoint, out)
    read_table(s, d, "events").withColumn("ts", F.col("ts").cast("timestamp")).coalesce(1).write.mode("append").parquet(path)
    return st.run(count(), "complete", checkpoint, out)


add("S10_restart", "select event_type, 2 * count(*) as n from events group by 1")(_restarted)
add("S3_batch_matrix", definition("UH", "duck"))(lambda s, d: read_table(s, d, "events").select(F.col("user_id").alias("row"), F.expr("(unix_seconds(cast(ts as timestamp)) - 1704067200) div 3600").alias("col")).groupBy("row", "col").agg(F.count(F.lit(1)).cast("double").alias("v")))
