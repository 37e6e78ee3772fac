"""Joins beyond equality of one key: salted, range by cells, interval, as-of."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def salted_join(left: DataFrame, right: DataFrame, key: str, salts: int = 16) -> DataFrame:
    """Deal each key's left rows out over some tasks, with a copy of the right rows for each: a key with a third of the rows does not make one task wait."""
    dealt = left.withColumn("__salt", F.pmod(F.xxhash64(*left.columns), F.lit(salts)).cast("int"))
    copied = right.withColumn("__salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return dealt.join(copied, [key, "__salt"]).drop("__salt")


def range_join(points: DataFrame, value: str, bands: DataFrame, low: str, high: str, cell: float) -> DataFrame:
    """Rows whose value lies in [low, high): joined on cells of a width near that of a band, then checked. A band names each cell that it touches."""
    at = points.withColumn("__cell", F.floor(F.col(value) / cell).cast("long"))
    named = bands.withColumn("__cell", F.explode(F.sequence(F.floor(F.col(low) / cell).cast("long"), F.floor(F.col(high) / cell).cast("long"))))
    return at.join(named, "__cell").where((F.col(value) >= F.col(low)) & (F.col(value) < F.col(high))).drop("__cell")


def interval_join(left: DataFrame, right: DataFrame, keys: Sequence[str], left_time: str, right_time: str, seconds: int) -> DataFrame:
    """Rows of the same keys at most so many seconds apart: each left row looks into three cells of that length."""
    a = left.withColumn("__cell", F.explode(F.array(*[F.floor(F.unix_seconds(F.col(left_time).cast("timestamp")) / seconds) + d for d in (-1, 0, 1)])))
    b = right.withColumn("__cell", F.floor(F.unix_seconds(F.col(right_time).cast("timestamp")) / seconds))
    near = F.abs(F.unix_micros(F.col(left_time).cast("timestamp")) - F.unix_micros(F.col(right_time).cast("timestamp"))) <= seconds * 1_000_000
    return a.join(b, [*keys, "__cell"]).where(near).drop("__cell")


def asof_join(left: DataFrame, right: DataFrame, keys: Sequence[str], left_time: str, right_time: str, values: Sequence[str]) -> DataFrame:
    """Each left row with the values of the last right row of its keys at or before its time: one shuffle of the union, one pass in time order."""
    held = F.struct(*[F.col(v) for v in values])
    a = left.select(*[F.col(k).alias(f"__k{i}") for i, k in enumerate(keys)], F.col(left_time).alias("__t"), F.lit(1).alias("__side"), F.struct(*left.columns).alias("__left"), F.lit(None).cast(right.select(held.alias("x")).schema["x"].dataType).alias("__right"))
    b = right.select(*[F.col(k).alias(f"__k{i}") for i, k in enumerate(keys)], F.col(right_time).alias("__t"), F.lit(0).alias("__side"), F.lit(None).cast(a.schema["__left"].dataType).alias("__left"), held.alias("__right"))
    order = Window.partitionBy(*[f"__k{i}" for i in range(len(keys))]).orderBy("__t", "__side").rowsBetween(Window.unboundedPreceding, 0)
    last = a.unionByName(b).withColumn("__last", F.last("__right", ignorenulls=True).over(order)).where("__side = 1")
    return last.select("__left.*", *[F.col(f"__last.{v}").alias(f"asof_{v}") for v in values])
