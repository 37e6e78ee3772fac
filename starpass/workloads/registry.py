"""All queries outside the optional part, and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from starpass.workloads import extras, generic, streams, variants

Query = Callable[[SparkSession, str], DataFrame]
PARTS = (variants, extras, generic, streams)


def queries() -> dict[str, Query]:
    return {k: q for part in PARTS for k, q in part.queries().items()}


def oracle_sql() -> dict[str, str]:
    return {k: q for part in PARTS for k, q in part.oracle_sql().items()}
