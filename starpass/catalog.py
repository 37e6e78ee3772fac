"""The star of one data directory, with its fact table written once for each application."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from starpass.functions import dims
from starpass.model import StarSchema
from starpass.schemas import table
from starpass.session import scratch_path, show_package_to_workers

#: Unique keys, as the generator of the tables makes them; tests verify it.
UNIQUE = frozenset({"date", "customer", "supplier", "part"})

_written: dict[tuple[str, str], tuple[str, object]] = {}


def lineorder_path(spark: SparkSession, sf_dir: str) -> str:
    """Where the fact table of a data directory lies; the first call of an application writes it."""
    key = (spark.sparkContext.applicationId, sf_dir)
    if key not in _written:
        show_package_to_workers(spark)
        path = scratch_path(spark, "lineorder")
        fact = dims.lineorder(spark, sf_dir)
        fact.write.parquet(path)
        _written[key] = (path, fact.schema)
    return _written[key][0]


def lineorder(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = lineorder_path(spark, sf_dir)
    return spark.read.schema(_written[spark.sparkContext.applicationId, sf_dir][1]).parquet(path)


_stats: dict[tuple[str, str], dict] = {}


def star(spark: SparkSession, sf_dir: str) -> StarSchema:
    """Facts lineorder and events; dimensions date, customer, supplier and part."""
    made = {"date": dims.date_dim(spark), "customer": dims.customer_dim(spark, sf_dir), "supplier": dims.supplier_dim(spark, sf_dir), "part": dims.part_dim(spark, sf_dir)}
    facts = {"lineorder": lineorder(spark, sf_dir), "events": table(spark, sf_dir, "events")}
    return StarSchema(facts, made, UNIQUE, sf_dir, _stats.setdefault((spark.sparkContext.applicationId, sf_dir), {}))
