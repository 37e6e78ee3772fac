"""Versions of a dimension: each a folder of its own, published by the rename of a small pointer file; readers pin one."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession


def _fs(spark: SparkSession, path: str):
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), p, jvm


def versions(spark: SparkSession, root: str, name: str) -> list[int]:
    """Published versions, oldest first. A folder without its marker is not published."""
    fs, p, _ = _fs(spark, f"{root}/{name}/_published")
    if not fs.exists(p):
        return []
    return sorted(int(s.getPath().getName()) for s in fs.listStatus(p) if s.getPath().getName().isdigit())


def publish_snapshot(df: DataFrame, root: str, name: str) -> int:
    """Write the next version, then publish it by a rename. A writer that loses the race for a number takes the next; a crash before the rename shows nothing."""
    spark = df.sparkSession
    data = f"data-{uuid.uuid4().hex}"
    df.write.parquet(f"{root}/{name}/{data}")
    fs, folder, jvm = _fs(spark, f"{root}/{name}/_published")
    fs.mkdirs(folder)
    draft = jvm.org.apache.hadoop.fs.Path(f"{root}/{name}/_draft-{data}")
    out = fs.create(draft, True)
    out.write(bytearray(data.encode()))
    out.close()
    while True:
        v = (versions(spark, root, name) or [0])[-1] + 1
        goal = jvm.org.apache.hadoop.fs.Path(f"{root}/{name}/_published/{v}")
        if not fs.exists(goal) and fs.rename(draft, goal):
            return v


def snapshot_path(spark: SparkSession, root: str, name: str, version: int | None = None) -> str:
    """The folder of a version, or of the latest: decided now, so later versions do not change a query's answer."""
    have = versions(spark, root, name)
    v = version if version is not None else (have[-1] if have else None)
    if v not in have:
        raise ValueError(f"{name} has no version {version}")
    line = spark.read.text(f"{root}/{name}/_published/{v}").first()
    return f"{root}/{name}/{line[0]}"


def read_snapshot(spark: SparkSession, root: str, name: str, version: int | None = None) -> DataFrame:
    return spark.read.parquet(snapshot_path(spark, root, name, version))


def apply_changes(base: DataFrame, key: str, upserts: DataFrame, deletes: DataFrame | None = None) -> DataFrame:
    """The next version's rows: deleted keys go, upserted ones are replaced or added."""
    gone = upserts.select(key) if deletes is None else upserts.select(key).unionAll(deletes.select(key))
    return base.join(gone.distinct(), key, "left_anti").select(*base.columns).unionAll(upserts.select(*base.columns))
