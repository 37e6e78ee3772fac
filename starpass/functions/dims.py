"""Dimensions and the fact table of the star, derived from the base tables."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from starpass.schemas import table


def date_key(ts: str | Column) -> Column:
    """A day as the int yyyymmdd."""
    return F.date_format(ts, "yyyyMMdd").cast("int")


def date_dim(spark: SparkSession, first: str = "1995-01-01", last: str = "2001-12-31") -> DataFrame:
    return _calendar(spark.range(1).select(F.explode(F.sequence(F.lit(first).cast("date"), F.lit(last).cast("date"))).alias("d_date")))


def order_days(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The date dimension of the days on which there are orders."""
    return _calendar(table(spark, sf_dir, "orders").where("o_orderdate is not null").select(F.to_date("o_orderdate").alias("d_date")).distinct())


def _calendar(days: DataFrame) -> DataFrame:
    return days.select(
        date_key("d_date").alias("d_datekey"), "d_date", F.year("d_date").alias("d_year"), F.quarter("d_date").alias("d_quarter"), F.month("d_date").alias("d_month"),
        (F.year("d_date") * 100 + F.month("d_date")).alias("d_yearmonthnum"), F.date_format("d_date", "MMMyyyy").alias("d_yearmonth"),
        (F.floor((F.dayofyear("d_date") - 1) / 7) + 1).cast("int").alias("d_weeknuminyear"), F.dayofweek("d_date").alias("d_dayofweek"),
        F.dayofweek("d_date").isin(1, 7).cast("int").alias("d_weekend"),
    )


def _placed(spark: SparkSession, sf_dir: str, base: DataFrame, nation_key: str) -> DataFrame:
    """A table with its nation's and region's names: 25 and 5 rows by definition, so they may be broadcast."""
    nation, region = table(spark, sf_dir, "nation"), table(spark, sf_dir, "region")
    places = nation.join(F.broadcast(region), nation.n_regionkey == region.r_regionkey).select("n_nationkey", "n_name", "r_name")
    return base.join(F.broadcast(places), base[nation_key] == places.n_nationkey)


def customer_dim(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = _placed(spark, sf_dir, table(spark, sf_dir, "customer"), "c_nationkey")
    city = F.concat("n_name", F.lit("/"), F.pmod("c_custkey", F.lit(10)).cast("string"))
    return c.select("c_custkey", "c_name", city.alias("c_city"), F.col("n_name").alias("c_nation"), F.col("r_name").alias("c_region"), "c_mktsegment")


def supplier_dim(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = _placed(spark, sf_dir, table(spark, sf_dir, "supplier"), "s_nationkey")
    city = F.concat("n_name", F.lit("/"), F.pmod("s_suppkey", F.lit(10)).cast("string"))
    return s.select("s_suppkey", "s_name", city.alias("s_city"), F.col("n_name").alias("s_nation"), F.col("r_name").alias("s_region"))


def part_dim(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = table(spark, sf_dir, "part")
    return p.select("p_partkey", F.col("p_type").alias("p_mfgr"), F.col("p_brand").alias("p_category"), F.concat("p_type", F.lit("/"), "p_brand").alias("p_brand1"), "p_name", "p_size")


def lineorder(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The fact table: line items with what they need of their order and part. An ETL product: write it once, scan it often."""
    items, orders = table(spark, sf_dir, "lineitem"), table(spark, sf_dir, "orders")
    parts = table(spark, sf_dir, "part").select("p_partkey", F.col("p_retailprice").cast("decimal(12,2)").alias("retail"))
    price = F.col("l_extendedprice").cast("decimal(12,2)")
    joined = items.join(orders, items.l_orderkey == orders.o_orderkey).join(parts, items.l_partkey == parts.p_partkey)
    percent = F.round(F.col("l_discount") * 100).cast("int")
    return joined.select(
        F.col("l_orderkey").alias("lo_orderkey"), F.col("l_linenumber").alias("lo_linenumber"), F.col("o_custkey").alias("lo_custkey"),
        F.col("l_partkey").alias("lo_partkey"), F.col("l_suppkey").alias("lo_suppkey"), date_key("o_orderdate").alias("lo_orderdate"), date_key("l_shipdate").alias("lo_shipdate"),
        F.col("o_orderpriority").alias("lo_ordpriority"), F.col("l_quantity").cast("int").alias("lo_quantity"), price.alias("lo_extendedprice"), percent.alias("lo_discount"),
        F.col("o_totalprice").cast("decimal(12,2)").alias("lo_ordtotalprice"), (price * (100 - percent) * F.lit("0.01").cast("decimal(2,2)")).cast("decimal(18,4)").alias("lo_revenue"),
        (F.col("retail") * F.lit("0.60").cast("decimal(2,2)")).cast("decimal(18,4)").alias("lo_supplycost"), F.col("l_tax").cast("decimal(4,2)").alias("lo_tax"),
        F.col("l_returnflag").alias("lo_returnflag"), F.col("l_linestatus").alias("lo_linestatus"),
    )
