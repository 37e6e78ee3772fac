"""Streams worked off over the events table; what a watermark still holds back at the end is not in the results, nor in their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from starpass import catalog
from starpass.model import DimUse, Measure, StarQuery
from starpass.schemas import table
from starpass.session import scratch_path, show_package_to_workers
from starpass.sources import snapshots
from starpass.streaming import event_streams as s

Query = Callable[[SparkSession, str], DataFrame]


def _stream(spark: SparkSession, sf_dir: str, parts: int = 4, order: str = "ts") -> DataFrame:
    show_package_to_workers(spark)
    return s.read_events(spark, s.event_folder(spark, table(spark, sf_dir, "events"), parts, order))


def _start(df: DataFrame, column: str) -> DataFrame:
    """Times as whole seconds."""
    return df.withColumn(column, F.unix_seconds(column))


def st_tumbling(spark, sf_dir):
    return _start(s.run_available(s.tumbling(_stream(spark, sf_dir))), "window_start")


def st_tumbling_complete(spark, sf_dir):
    """All windows, also open ones: complete output."""
    windows = _stream(spark, sf_dir).groupBy(F.window("ts", "1 hour"), "event_type").agg(F.count("*").alias("n"))
    return _start(s.run_available(windows.select(F.col("window.start").alias("window_start"), "event_type", "n"), "complete"), "window_start")


def st_sliding(spark, sf_dir):
    return _start(s.run_available(s.sliding(_stream(spark, sf_dir))), "window_start")


def st_session(spark, sf_dir):
    return _start(s.run_available(s.sessions(_stream(spark, sf_dir))), "session_start")


def st_star_enrich(spark, sf_dir):
    schema = catalog.star(spark, sf_dir)
    q = StarQuery("events", (DimUse("customer", "user_id", "c_custkey", "c_region = 'ASIA'", ("c_nation",)),), (Measure("count", "event_id", "n"),), ("c_nation",))
    enriched = s.run_available(s.star_enrich(_stream(spark, sf_dir), schema, q).select("event_id", "c_nation"))
    return enriched.groupBy("c_nation").agg(F.count("*").alias("n"))


def st_dedup(spark, sf_dir):
    """Every event comes twice in a row of files; one of each is left."""
    show_package_to_workers(spark)
    events = table(spark, sf_dir, "events")
    path = s.event_folder(spark, events.unionAll(events), 4)
    return s.run_available(s.deduplicated(s.read_events(spark, path)).select("event_id", "user_id"))


def st_late(spark, sf_dir):
    """The newest file first: what is older than the watermark is dropped, so only the last windows are whole."""
    show_package_to_workers(spark)
    events = table(spark, sf_dir, "events").withColumn("turn", -F.unix_seconds(F.col("ts").cast("timestamp")))
    path = s.event_folder(spark, events, 4, "turn")
    return _start(s.run_available(s.tumbling(s.read_events(spark, path))), "window_start")


def st_stateful(spark, sf_dir):
    """Each user's last running total."""
    rows = s.run_available(s.running_totals(_stream(spark, sf_dir)))
    return rows.groupBy("user_id").agg(F.max(F.struct("n", "cents")).alias("x")).select("user_id", F.col("x.n").alias("n"), F.col("x.cents").alias("cents"))


def st_stream_join(spark, sf_dir):
    """Events of a user within ten minutes after another, of two streams over the same files."""
    path = s.event_folder(spark, table(spark, sf_dir, "events"), 4)
    show_package_to_workers(spark)
    return s.run_available(s.interval_pairs(s.read_events(spark, path), s.read_events(spark, path), 600))


def st_foreach_snapshot(spark, sf_dir):
    """A snapshot for each batch; the last but one version still reads as it was published."""
    root = scratch_path(spark, "stream-snapshots")
    s.publish_batches(_stream(spark, sf_dir, 2), root, "counts", lambda batch: batch.groupBy("event_type").agg(F.count("*").alias("n")))
    out = None
    for v in snapshots.versions(spark, root, "counts"):
        one = snapshots.read_snapshot(spark, root, "counts", v)
        out = one if out is None else out.unionAll(one)
    return out.groupBy("event_type").agg(F.sum("n").alias("n"))


def st_roll_in(spark, sf_dir):
    """Facts appended by a stream."""
    path = scratch_path(spark, "rolled-in")
    stream = _stream(spark, sf_dir)
    s.append_stream(stream, path)
    return spark.read.schema(stream.schema).parquet(path).groupBy("event_type").agg(F.count("*").alias("n"))


_ALL = (st_tumbling, st_tumbling_complete, st_sliding, st_session, st_star_enrich, st_dedup, st_late, st_stateful, st_stream_join, st_foreach_snapshot, st_roll_in)
#: The stream has ended when its largest time is seen; windows that end later than this, less the delay, stay open.
_SEEN = "(select max(ts) - interval 10 minute from events)"
_HOURS = "select epoch(date_trunc('hour', ts))::bigint as window_start, event_type, count(*) as n from events"


def queries() -> dict[str, Query]:
    return {f.__name__: f for f in _ALL}


def oracle_sql() -> dict[str, str]:
    return {
        "st_tumbling": f"{_HOURS} where date_trunc('hour', ts) + interval 1 hour <= {_SEEN} group by 1, 2",
        "st_tumbling_complete": f"{_HOURS} group by 1, 2",
        "st_sliding": f"select epoch(w)::bigint as window_start, count(*) as n from (select date_trunc('hour', ts) - interval 1 hour * k as w, ts from events, range(0, 2) t(k)) where w + interval 2 hour <= {_SEEN} group by 1",
        "st_session": f"select user_id, floor(epoch(min(ts)))::bigint as session_start, count(*) as n from (select *, sum(fresh) over (partition by user_id order by ts, event_id) as session from (select *, case when lag(ts) over (partition by user_id order by ts, event_id) + interval 30 minute > ts then 0 else 1 end as fresh from events)) group by user_id, session having max(ts) + interval 30 minute <= {_SEEN}",
        "st_star_enrich": "select n_name as c_nation, count(*) as n from events join customer on user_id = c_custkey join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey where r_name = 'ASIA' group by n_name",
        "st_dedup": "select event_id, user_id from events",
        "st_stateful": "select user_id, count(*) as n, sum(round(value * 100)::bigint)::bigint as cents from events group by user_id",
        "st_stream_join": "select a.event_id, b.event_id as next_id from events a join events b on a.user_id = b.user_id and b.ts > a.ts and b.ts <= a.ts + interval 600 second",
        "st_foreach_snapshot": "select event_type, count(*) as n from events group by event_type",
        "st_roll_in": "select event_type, count(*) as n from events group by event_type",
    }
