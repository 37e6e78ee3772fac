"""Reading the fact: blocks of a chosen size, several splits in a task, and the contrasts without these."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def child_session(spark: SparkSession, **conf: str | int | bool) -> SparkSession:
    """A session of the same application with other SQL settings: a frame keeps the settings of the session that plans it."""
    child = spark.newSession()
    for k, v in spark.sparkContext.getConf().getAll():
        if k.startswith("spark.sql.") and child.conf.isModifiable(k):
            child.conf.set(k, v)
    for k in ("spark.sql.shuffle.partitions", "spark.sql.session.timeZone"):
        child.conf.set(k, spark.conf.get(k))
    for k, v in conf.items():
        child.conf.set(k.replace("__", "."), str(v).lower() if isinstance(v, bool) else str(v))
    return child


def block_scan(spark: SparkSession, like: DataFrame, path: str, block_rows: int = 4096) -> DataFrame:
    """The vectorised reader fills blocks of so many rows column by column; 1 turns it off and reads row by row."""
    conf = {"spark__sql__parquet__columnarReaderBatchSize": max(1, block_rows), "spark__sql__parquet__enableVectorizedReader": block_rows > 1}
    return child_session(spark, **conf).read.schema(like.schema).parquet(path)


def packed_scan(spark: SparkSession, like: DataFrame, path: str, splits_per_task: int, readers: int | None = None) -> DataFrame:
    """About so many files or row groups in a task; each task has a reader of its own. readers=1: one reader feeds all tasks."""
    rows = child_session(spark, spark__sql__files__openCostInBytes=0).read.schema(like.schema).parquet(path)
    if readers == 1:
        return rows.coalesce(1).repartition(max(2, rows.sparkSession.sparkContext.defaultParallelism))
    splits = rows.rdd.getNumPartitions()
    return rows.coalesce(max(1, -(-splits // max(1, splits_per_task))))


def task_count(df: DataFrame) -> int:
    """Tasks of the stage that scans."""
    return df.rdd.getNumPartitions()
