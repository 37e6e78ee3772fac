"""The paper's experiments as ratios: threads, scale, splits, blocks, storage, stage breakdown. One JSON line for each.

python experiments.py [NAME...]; EXPERIMENT_DIRS, EXPERIMENT_CPUS. A run with other threads is a process of its own.
"""

from __future__ import annotations

import json
import os
import subprocess
import sys
import time

from pyspark.sql import SparkSession

from starpass import catalog
from starpass.operators.baselines import repartition_plan
from starpass.operators.star_join import star_join
from starpass.operators.vector_probe import SHARING, vector_star_join
from starpass.plans import measures as m
from starpass.session import scratch_path, show_package_to_workers
from starpass.sources import storage
from starpass.sources.scan import block_scan, packed_scan, task_count
from starpass.workloads.flights import FLIGHTS

DIRS = os.environ.get("EXPERIMENT_DIRS", "/root/testdata/sf0.001,/root/testdata/sf0.01,/root/testdata/sf0.1").split(",")
CPUS = int(os.environ.get("EXPERIMENT_CPUS", "4"))
Q = FLIGHTS["q2_1"]


def session(threads: int) -> SparkSession:
    spark = (
        SparkSession.builder.master(f"local[{threads}]").appName("starpass-experiments").config("spark.sql.shuffle.partitions", threads).config("spark.ui.enabled", "false")
        .config("spark.driver.memory", "6g").config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    show_package_to_workers(spark)
    return spark


def threads_once(spark: SparkSession) -> dict:
    """Seconds of one query with this session's threads, by where the vector probe's tables live."""
    schema = catalog.star(spark, DIRS[-1])
    star_join(schema, Q).collect()
    return {"single_pass": m.time_query(lambda: star_join(schema, Q))["min"]} | {s: m.time_query(lambda s=s: vector_star_join(schema, Q, sharing=s))["min"] for s in SHARING}


def threads_sweep(_: SparkSession | None) -> dict:
    out = {}
    for n in (1, 2, 4):
        run = subprocess.run([sys.executable, __file__, f"--threads={n}"], capture_output=True, text=True, timeout=600, check=True)
        out[n] = json.loads(run.stdout.strip().splitlines()[-1])
    return out


def scale_sweep(spark: SparkSession) -> dict:
    """The share of a run that goes into the tables falls as the fact grows."""
    out = {}
    for d in DIRS:
        schema = catalog.star(spark, d)
        star_join(schema, Q).collect()
        t = time.perf_counter()
        seen = m.observed_metrics(star_join(schema, Q))
        seconds = time.perf_counter() - t
        out[d.rsplit("/", 1)[-1]] = {"seconds": seconds, "build_share": m.build_share(seen, seconds), "table_bytes": seen.get("BroadcastExchange.dataSize", 0), "scan_bytes": seen.get("Scan.filesSize", 0)}
    return out


def split_sweep(spark: SparkSession) -> dict:
    """The fact in 16 files, with 1 to 8 of them in a task."""
    schema, path = catalog.star(spark, DIRS[-1]), scratch_path(spark, "splits")
    schema.facts["lineorder"].repartition(16).write.parquet(path)
    out = {}
    for k in (1, 2, 4, 8):
        fact = packed_scan(spark, schema.facts["lineorder"], path, k)
        inner = catalog.star(fact.sparkSession, DIRS[-1])
        inner.facts["lineorder"] = fact
        out[k] = {"tasks": task_count(fact), "seconds": m.time_query(lambda s=inner: star_join(s, Q))["min"]}
    return out


def block_sweep(spark: SparkSession) -> dict:
    out = {}
    for n in (1, 64, 1024, 4096, 16384):
        fact = block_scan(spark, catalog.lineorder(spark, DIRS[-1]), catalog.lineorder_path(spark, DIRS[-1]), n)
        inner = catalog.star(fact.sparkSession, DIRS[-1])
        inner.facts["lineorder"] = fact
        out[n] = m.time_query(lambda s=inner: star_join(s, Q))["min"]
    return out


def storage_sweep(spark: SparkSession) -> dict:
    """Bytes and scan times of the fact in each format."""
    schema = catalog.star(spark, DIRS[-1])
    fact, out = schema.facts["lineorder"], {}
    for f in ("parquet", "orc", "csv", "json"):
        path = scratch_path(spark, f"size-{f}")
        storage.write_rows(fact, path, f)
        inner = catalog.star(spark, DIRS[-1])
        inner.facts["lineorder"] = storage.read_rows(spark, path, fact.schema, f)
        out[f] = {"bytes": m.storage_footprint({f: path})[f], "seconds": m.time_query(lambda s=inner: star_join(s, Q))["min"]}
    return out


def stages(spark: SparkSession) -> dict:
    """Rows after each join in the order date, part, supplier, and the whole plan's time against the single pass."""
    schema = catalog.star(spark, DIRS[-1])
    rows = {r["dim"]: r["rows"] for r in m.intermediate_rows(schema, Q).orderBy("stage").collect()}
    return {"rows": rows, "one_at_a_time": m.time_query(lambda: repartition_plan(schema, Q), 2)["min"], "single_pass": m.time_query(lambda: star_join(schema, Q))["min"]}


ALL = {f.__name__: f for f in (threads_sweep, scale_sweep, split_sweep, block_sweep, storage_sweep, stages)}


def main(args: list[str]) -> None:
    if args and args[0].startswith("--threads="):
        print(json.dumps(threads_once(session(int(args[0].split("=")[1])))))
        return
    names = args or list(ALL)
    if "threads_sweep" in names:
        print(json.dumps({"threads_sweep": threads_sweep(None)}), flush=True)
    if rest := [n for n in names if n != "threads_sweep"]:
        spark = session(CPUS)
        for n in rest:
            print(json.dumps({n: ALL[n](spark)}), flush=True)
        spark.stop()


if __name__ == "__main__":
    main(sys.argv[1:])
