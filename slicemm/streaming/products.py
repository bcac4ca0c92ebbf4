"""Products and matrices over streams of increments."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators.matrix import RelMatrix
from ..operators.multiply import multiply
from ..sources.io import read_table
from ..sources.scratch import scratch

COUNTED = "user_id bigint, events bigint, total double"


def events_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a stream; event time as a zoned timestamp, which watermarks need."""
    schema = read_table(spark, sf_dir, "events").schema
    raw = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def drops(spark: SparkSession, sf_dir: str, parts: int = 4, extra: DataFrame | None = None) -> str:
    """The events dealt over `parts` files by id, and `extra` rows as one more file that comes last."""
    path = scratch(spark, "drops")
    events = read_table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    for k in range(parts):
        events.where(f"event_id % {parts} = {k}").coalesce(1).write.mode("append").parquet(path)
    if extra is not None:
        extra.select(*events.columns).coalesce(1).write.mode("append").parquet(path)
    return path


def stream_drops(spark: SparkSession, path: str) -> DataFrame:
    return spark.readStream.schema(spark.read.parquet(path).schema).option("maxFilesPerTrigger", 1).parquet(path)


def run(df: DataFrame, mode: str, checkpoint: str | None = None, out: str | None = None) -> DataFrame:
    """Run a stream over what is there, to its end.  complete: the last result; append and update: all emitted rows."""
    spark = df.sparkSession
    out, checkpoint = out or scratch(spark, "out"), checkpoint or scratch(spark, "state")

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={number}")  # a repeated batch replaces itself

    query = df.writeStream.outputMode(mode).trigger(availableNow=True).option("checkpointLocation", checkpoint).foreachBatch(keep).start()
    query.awaitTermination()
    if not (query.recentProgress or query.lastProgress):
        return spark.createDataFrame([], df.schema)
    rows = spark.read.option("basePath", out).parquet(out)
    if mode == "complete":
        last = rows.agg(F.max("batch")).first()[0]
        rows = rows.where(F.col("batch") == last)
    return rows.drop("batch")


def stream_times_static(events: DataFrame, static: DataFrame) -> DataFrame:
    """Increments (user, type) times a static matrix (event_type, col, w): one aggregate per user and column."""
    return events.join(F.broadcast(static), "event_type").groupBy(F.col("user_id").alias("row"), "col").agg(F.sum("w").alias("v"))


def maintain_product(spark: SparkSession, source: str, cells: Callable[[DataFrame], DataFrame], checkpoint: str | None = None) -> DataFrame:
    """Keep C = A times A transposed while increments D arrive: C gains D A', A D' and D D'.

    The state after batch n is written as version n+1 from version n, so a batch that is repeated writes the same version.
    """
    state = scratch(spark, "product")
    done = []

    def step(batch: DataFrame, number: int) -> None:
        delta = RelMatrix(cells(batch))
        if number == 0:
            a, c = delta, multiply(delta, delta, mode="spgemm")
        else:
            old = RelMatrix(spark.read.parquet(f"{state}/a/{number - 1}"))
            was = spark.read.parquet(f"{state}/c/{number - 1}")
            cross = multiply(delta, old, mode="spgemm")
            both = cross.union(cross.select("col", "row", "v")).union(multiply(delta, delta, mode="spgemm")).union(was)
            a = RelMatrix(old.df.union(delta.df).groupBy("row", "col").agg(F.sum("v").alias("v")))
            c = both.groupBy("row", "col").agg(F.sum("v").alias("v"))
        a.df.write.mode("overwrite").parquet(f"{state}/a/{number}")
        c.write.mode("overwrite").parquet(f"{state}/c/{number}")
        done.append(number)

    query = stream_drops(spark, source).writeStream.trigger(availableNow=True).option("checkpointLocation", checkpoint or scratch(spark, "state")).foreachBatch(step).start()
    query.awaitTermination()
    return spark.read.parquet(f"{state}/c/{max(done)}")


def running_rows(events: DataFrame) -> DataFrame:
    """Custom state: events and sum of values of each user so far."""

    def update(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n, total = state.get if state.exists else (0, 0.0)
        for f in frames:
            n, total = n + len(f), total + float(f["value"].sum())
        state.update((n, total))
        yield pd.DataFrame({"user_id": [key[0]], "events": [n], "total": [total]})

    return events.groupBy("user_id").applyInPandasWithState(update, COUNTED, "events bigint, total double", "update", GroupStateTimeout.NoTimeout)


def tumbling(events: DataFrame, size: str = "1 hour") -> DataFrame:
    w = F.window("ts", size)
    return events.groupBy("user_id", w.alias("w")).agg(F.count(F.lit(1)).alias("v")).select("user_id", F.unix_seconds("w.start").alias("at"), "v")


def sliding(events: DataFrame, size: str = "2 hours", every: str = "1 hour") -> DataFrame:
    return events.groupBy("event_type", F.window("ts", size, every).alias("w")).agg(F.count(F.lit(1)).alias("v")).select("event_type", F.unix_seconds("w.start").alias("at"), "v")


def sessions(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    return events.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count(F.lit(1)).alias("v")).select("user_id", F.unix_micros("w.start").alias("at"), "v")


def interval_join(events: DataFrame, late: str = "2 hours") -> DataFrame:
    """Clicks and errors of a user at most an hour apart."""
    clicks = events.where("event_type = 'click'").select(F.col("user_id").alias("u"), F.col("event_id").alias("click_id"), F.col("ts").alias("ct")).withWatermark("ct", late)
    errors = events.where("event_type = 'error'").select("user_id", F.col("event_id").alias("error_id"), F.col("ts").alias("et")).withWatermark("et", late)
    return clicks.join(errors, F.expr("u = user_id and et between ct - interval 1 hour and ct + interval 1 hour")).select("click_id", "error_id")
