"""Streams of events: windows with watermarks, the star join on a stream, deduplication, stream joins, own state, snapshots by batch.

Sources are folders of Parquet files. run_available() works off what is there and ends; the same frames run continuously with
another trigger.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from starpass.model import StarQuery, StarSchema
from starpass.operators.star_join import probe
from starpass.plans.planner import choose_probe_order, estimate, plan_strategy
from starpass.schemas import schema_of
from starpass.session import scratch_path
from starpass.sources import snapshots


def read_events(spark: SparkSession, path: str, *, files_per_batch: int = 1) -> DataFrame:
    """Events with a timestamp that a watermark takes (one with a time zone)."""
    raw = spark.readStream.schema(schema_of("events")).option("maxFilesPerTrigger", files_per_batch).parquet(path)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def event_folder(spark: SparkSession, events: DataFrame, parts: int, order: str = "ts") -> str:
    """Events as files in the order of a column: what a stream would have brought. A file source goes by the files' times, so these are set a second apart."""
    path = scratch_path(spark, "event-files")
    events.repartitionByRange(parts, order).sortWithinPartitions(order).write.parquet(path)
    folder = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    fs = folder.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    files = sorted((f.getPath() for f in fs.listStatus(folder) if f.getPath().getName().startswith("part-")), key=lambda p: p.getName())
    for k, f in enumerate(files):
        fs.setTimes(f, (1_700_000_000 + k) * 1000, -1)
    return path


def run_available(df: DataFrame, mode: str = "append") -> DataFrame:
    """Work off all input into Parquet files (append) or, for updated results, into the last version of a table (complete), and read it."""
    spark = df.sparkSession
    out, checkpoint = scratch_path(spark, "stream-out"), scratch_path(spark, "stream-state")
    writer = df.writeStream.option("checkpointLocation", checkpoint).trigger(availableNow=True)
    if mode == "append":
        query = writer.outputMode("append").format("parquet").option("path", out).start()
    else:
        query = writer.outputMode(mode).foreachBatch(lambda batch, _: batch.write.mode("overwrite").parquet(out)).start()
    query.awaitTermination()
    return spark.read.schema(df.schema).parquet(out)


def tumbling(events: DataFrame, length: str = "1 hour", late: str = "10 minutes") -> DataFrame:
    w = events.withWatermark("ts", late).groupBy(F.window("ts", length), "event_type")
    return w.agg(F.count("*").alias("n")).select(F.col("window.start").alias("window_start"), "event_type", "n")


def sliding(events: DataFrame, length: str = "2 hours", slide: str = "1 hour", late: str = "10 minutes") -> DataFrame:
    w = events.withWatermark("ts", late).groupBy(F.window("ts", length, slide))
    return w.agg(F.count("*").alias("n")).select(F.col("window.start").alias("window_start"), "n")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "10 minutes") -> DataFrame:
    w = events.withWatermark("ts", late).groupBy(F.session_window("ts", gap), "user_id")
    return w.agg(F.count("*").alias("n")).select("user_id", F.col("session_window.start").alias("session_start"), "n")


def star_enrich(events: DataFrame, schema: StarSchema, q: StarQuery) -> DataFrame:
    """The single-pass star join on a stream: static dimension tables, checked against the budget, probed by each micro-batch."""
    stats = estimate(schema, q)
    if not plan_strategy(stats).single_pass:
        raise MemoryError("the dimensions do not fit: join them before the stream")
    return probe(events, schema, q, choose_probe_order(stats))


def deduplicated(events: DataFrame, late: str = "10 minutes") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def interval_pairs(left: DataFrame, right: DataFrame, seconds: int, late: str = "10 minutes") -> DataFrame:
    """Clicks of a user and what follows within so many seconds, both streams."""
    a = left.withWatermark("ts", late).select("event_id", "user_id", "ts")
    b = right.withWatermark("ts", late).select(F.col("event_id").alias("next_id"), F.col("user_id").alias("next_user"), F.col("ts").alias("next_ts"))
    near = (F.col("user_id") == F.col("next_user")) & (F.col("next_ts") > F.col("ts")) & (F.col("next_ts") <= F.col("ts") + F.make_dt_interval(F.lit(0), F.lit(0), F.lit(0), F.lit(seconds)))
    return a.join(b, near).select("event_id", "next_id")


def running_totals(events: DataFrame) -> DataFrame:
    """Events and sum of each user so far, in state of our own; a row for each user and batch."""

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n, cents = state.get if state.exists else (0, 0)
        for f in frames:
            n += len(f)
            cents += int((f["value"] * 100).round().sum())
        state.update((n, cents))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "cents": [cents]})

    kept = events.select("user_id", "value")
    return kept.groupBy("user_id").applyInPandasWithState(step, "user_id long, n long, cents long", "n long, cents long", "append", GroupStateTimeout.NoTimeout)


def publish_batches(df: DataFrame, root: str, name: str, build: Callable[[DataFrame], DataFrame]) -> None:
    """Each micro-batch becomes a new snapshot of a table."""
    checkpoint = scratch_path(df.sparkSession, "stream-state")
    run = df.writeStream.option("checkpointLocation", checkpoint).trigger(availableNow=True)
    run.foreachBatch(lambda batch, _: snapshots.publish_snapshot(build(batch), root, name)).start().awaitTermination()


def append_stream(df: DataFrame, path: str) -> None:
    """Roll-in by stream: new facts appended as files."""
    checkpoint = scratch_path(df.sparkSession, "stream-state")
    df.writeStream.option("checkpointLocation", checkpoint).trigger(availableNow=True).format("parquet").option("path", path).start().awaitTermination()
