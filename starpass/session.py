"""Helpers around a session that somebody else has started."""

from __future__ import annotations

import atexit
import os
import tempfile
import uuid
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

PACKAGE_ROOT = str(Path(__file__).resolve().parent.parent)


def show_package_to_workers(spark: SparkSession) -> None:
    """Let Python workers on this machine import the package; elsewhere it is installed or shipped with --py-files."""
    env = spark.sparkContext.environment
    known = [p for p in env.get("PYTHONPATH", os.environ.get("PYTHONPATH", "")).split(":") if p]
    if PACKAGE_ROOT not in known:
        env["PYTHONPATH"] = ":".join([PACKAGE_ROOT, *known])


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, or, in local mode alone, a folder of our own where that is unset."""
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not folder:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        folder = tempfile.mkdtemp(prefix="starpass-")
        spark.sparkContext.setCheckpointDir(folder)
    return folder.rstrip("/")


_written: list[tuple[SparkSession, str]] = []


def remove_path(spark: SparkSession, path: str) -> None:
    """Delete a folder through the file system that Spark uses for it."""
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def scratch_path(spark: SparkSession, label: str) -> str:
    """A new folder name in the shared folder, deleted when the driver ends."""
    path = f"{shared_folder(spark)}/starpass/{label}-{uuid.uuid4().hex}"
    _written.append((spark, path))
    return path


def release(spark: SparkSession, *paths: str) -> None:
    """Delete scratch folders that nothing reads any more."""
    for path in paths:
        remove_path(spark, path)
        _written[:] = [x for x in _written if x[1] != path]


def trim_executors(spark: SparkSession) -> None:
    """Let the executors collect their garbage and return the heap that finished work has left, by one short task for each core.

    A heap that has grown stays as it is by itself, beside the Python workers of what comes next. Each file that a task opens on a disk of
    this machine also starts a chmod where Hadoop's native library is missing, and until that runs its process shows the whole heap once more.
    """
    n = spark.sparkContext.defaultParallelism
    spark.range(0, n, 1, n).select(F.expr("java_method('java.lang.System', 'gc')").alias("done")).write.format("noop").mode("overwrite").save()


def materialise(df: DataFrame, label: str) -> tuple[DataFrame, str]:
    """Write a frame as Parquet in the shared folder and read it back: short lineage that survives lost executors."""
    spark = df.sparkSession
    path = scratch_path(spark, label)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path), path


@atexit.register
def _clean() -> None:
    for spark, path in _written:
        try:
            remove_path(spark, path)
        except Exception:  # the session is already gone
            return
