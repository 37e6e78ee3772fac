"""Storage, SQL, snapshots, several facts and roles: the workload around the flights."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from starpass import catalog
from starpass.model import DimUse, Measure, StarQuery, StarSchema, required_columns
from starpass.operators.star_join import star_join
from starpass.plans.measures import storage_footprint
from starpass.schemas import table
from starpass.session import scratch_path
from starpass.sources import snapshots, storage
from starpass.sources.sqlfront import star_sql
from starpass.workloads.flights import FLIGHT_SQL, FLIGHTS, VIEWS_SQL

Query = Callable[[SparkSession, str], DataFrame]
Q21 = FLIGHTS["q2_1"]


def _with_fact(schema: StarSchema, fact: DataFrame) -> StarSchema:
    return StarSchema({"lineorder": fact}, schema.dims, schema.unique, schema.snapshot, schema.stats)


def _stored(fmt: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        schema = catalog.star(spark, sf_dir)
        fact, path = schema.facts["lineorder"], scratch_path(spark, f"fact-{fmt}")
        if fmt == "columnfiles":
            columns = required_columns(Q21, fact.columns)
            storage.write_column_files(fact.select(*columns), path)
            return star_join(_with_fact(schema, storage.read_column_files(spark, path, fact.schema, columns)), Q21)
        if fmt == "parquet":
            storage.write_columnar(fact, path, rows_per_file=1_000_000, codec="zstd")
        else:
            storage.write_rows(fact, path, fmt)
        return star_join(_with_fact(schema, storage.read_rows(spark, path, fact.schema, fmt)), Q21)

    return run


def footprint(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bytes of the fact in each format (of this machine's files)."""
    fact = catalog.lineorder(spark, sf_dir)
    paths = {f: scratch_path(spark, f"size-{f}") for f in ("parquet", "orc", "csv", "json")}
    storage.write_columnar(fact, paths["parquet"])
    for f in ("orc", "csv", "json"):
        storage.write_rows(fact, paths[f], f)
    return spark.createDataFrame(list(storage_footprint(paths).items()), "format string, bytes long")


def zone_skip(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A fact sorted by date: the date dimension's range becomes a filter that skips row groups."""
    schema = catalog.star(spark, sf_dir)
    path = scratch_path(spark, "fact-sorted")
    storage.write_columnar(schema.facts["lineorder"], path, sort_by=["lo_orderdate"])
    days = schema.dims["date"].where("d_year = 1997").agg(F.min("d_datekey").alias("a"), F.max("d_datekey").alias("b")).first()
    fact = spark.read.schema(schema.facts["lineorder"].schema).parquet(path).where(F.col("lo_orderdate").between(days["a"], days["b"]))
    return star_join(_with_fact(schema, fact), FLIGHTS["q1_1"])


def partitioned(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A fact in folders by year: only the year's folder is read."""
    schema = catalog.star(spark, sf_dir)
    path = scratch_path(spark, "fact-years")
    fact = schema.facts["lineorder"].withColumn("lo_year", F.floor(F.col("lo_orderdate") / 10000).cast("int"))
    storage.write_columnar(fact, path, partition_by=["lo_year"])
    kept = spark.read.schema(fact.schema).parquet(path).where("lo_year = 1997")
    return star_join(_with_fact(schema, kept), FLIGHTS["q1_1"])


def rolled_in(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The fact in two appends."""
    schema = catalog.star(spark, sf_dir)
    path, fact = scratch_path(spark, "fact-appended"), schema.facts["lineorder"]
    storage.write_columnar(fact.where("lo_orderdate < 19980101"), path)
    storage.append_facts(fact.where("lo_orderdate >= 19980101"), path)
    return star_join(_with_fact(schema, spark.read.schema(fact.schema).parquet(path)), Q21)


def _sql(name: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return star_sql(spark, FLIGHTS[name].to_sql(), catalog.star(spark, sf_dir))

    return run


def sql_passthrough(spark: SparkSession, sf_dir: str) -> DataFrame:
    """No star query: Spark runs it."""
    return star_sql(spark, "SELECT d_year, count(*) AS days FROM date WHERE d_weekend = 1 GROUP BY d_year", catalog.star(spark, sf_dir))


def _published(spark: SparkSession, sf_dir: str) -> tuple[str, StarSchema]:
    """Two versions of the customers: in the second a region has another name, ten are gone and ten are new."""
    schema = catalog.star(spark, sf_dir)
    root, v1 = scratch_path(spark, "snapshots"), schema.dims["customer"]
    snapshots.publish_snapshot(v1, root, "customer")
    base = snapshots.read_snapshot(spark, root, "customer", 1)
    renamed = base.where("c_region = 'ASIA'").withColumn("c_region", F.lit("FAR EAST"))
    new = base.where("c_custkey between 100 and 109").withColumn("c_custkey", F.col("c_custkey") + 10_000_000).withColumn("c_region", F.lit("FAR EAST"))
    gone = base.where("c_custkey < 10").select("c_custkey")
    snapshots.publish_snapshot(snapshots.apply_changes(base, "c_custkey", renamed.where("c_custkey >= 10").unionAll(new), gone), root, "customer")
    return root, schema


def _snapshot(version: int | None, predicate: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        root, schema = _published(spark, sf_dir)
        customer = snapshots.read_snapshot(spark, root, "customer", version)
        q = FLIGHTS["q3_1"]
        uses = tuple(DimUse(u.name, u.fact_fk, u.dim_pk, predicate, u.aux) if u.name == "customer" else u for u in q.dims)
        pinned = StarSchema(schema.facts, schema.dims | {"customer": customer}, schema.unique, f"{root}@{version}")
        return star_join(pinned, StarQuery(q.fact, uses, q.measures, q.group_by))

    return run


def snapshot_changes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers of each region in the latest version."""
    root, _ = _published(spark, sf_dir)
    return snapshots.read_snapshot(spark, root, "customer").groupBy("c_region").agg(F.count("*").alias("customers"))


EVENTS = StarQuery("events", (DimUse("customer", "user_id", "c_custkey", None, ("c_nation",)),), (Measure("count", "event_id", "n_events", "bigint"), Measure("sum", "cast(value as decimal(12,2))", "total")), ("c_nation", "event_type"))


def drill_across(a: DataFrame, b: DataFrame, on: list[str]) -> DataFrame:
    """Two star queries side by side, by the group columns that they share."""
    return a.join(b, on, "full")


def drill_nations(spark: SparkSession, sf_dir: str) -> DataFrame:
    schema = catalog.star(spark, sf_dir)
    sales = StarQuery("lineorder", (DimUse("customer", "lo_custkey", "c_custkey", None, ("c_nation",)),), (Measure("sum", "lo_revenue", "revenue"),), ("c_nation",))
    clicks = StarQuery("events", EVENTS.dims, EVENTS.measures[:1], ("c_nation",))
    return drill_across(star_join(schema, sales), star_join(schema, clicks), ["c_nation"])


def role_playing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The date dimension twice: years of order and of shipping."""
    uses = (DimUse("date", "lo_orderdate", "d_datekey", None, ("d_year",), "ordered"), DimUse("date", "lo_shipdate", "d_datekey", "d_weekend = 0", ("d_year",), "shipped"))
    q = StarQuery("lineorder", uses, (Measure("sum", "lo_revenue", "revenue"),), ("ordered_d_year", "shipped_d_year"))
    return star_join(catalog.star(spark, sf_dir), q)


def doc_overhead(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents with their labels through costly text functions: what a row costs hides what a block saves."""
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    words = F.size(F.split(F.trim(F.regexp_replace("text", "\\s+", " ")), " "))
    digest = F.conv(F.substring(F.sha2("text", 256), 1, 4), 16, 10).cast("long")
    return docs.join(labels, "doc_id").groupBy("lang", "quality").agg(F.count("*").alias("docs"), F.sum(words).cast("long").alias("words"), F.sum(digest).alias("digests"))


def queries() -> dict[str, Query]:
    out: dict[str, Query] = {f"storage_{f}": _stored(f) for f in ("parquet", "csv", "json", "orc", "columnfiles")}
    out |= {f"sql_{k}": _sql(k) for k in FLIGHTS}
    return out | {
        "storage_footprint": footprint, "storage_zone_skip": zone_skip, "storage_partitioned": partitioned, "roll_in_append": rolled_in, "sql_passthrough": sql_passthrough,
        "snapshot_pinned": _snapshot(1, "c_region = 'ASIA'"), "snapshot_latest": _snapshot(None, "c_region = 'FAR EAST'"), "snapshot_upsert_delete": snapshot_changes,
        "drill_across_nation": drill_nations, "role_playing_dates": role_playing, "doc_overhead": doc_overhead,
        "events_star": lambda spark, sf_dir: star_join(catalog.star(spark, sf_dir), EVENTS),
    }




def oracle_sql() -> dict[str, str]:
    out = {f"storage_{f}": FLIGHT_SQL["q2_1"] for f in ("parquet", "csv", "json", "orc", "columnfiles")}
    out |= {f"sql_{k}": FLIGHT_SQL[k] for k in FLIGHTS}
    late = FLIGHT_SQL["q3_1"].replace("c_region = 'ASIA' and s_region", "c_region = 'ASIA' and c_custkey >= 10 and s_region")
    return out | {
        "storage_zone_skip": FLIGHT_SQL["q1_1"], "storage_partitioned": FLIGHT_SQL["q1_1"], "roll_in_append": FLIGHT_SQL["q2_1"], "snapshot_pinned": FLIGHT_SQL["q3_1"], "snapshot_latest": late,
        "sql_passthrough": f"{VIEWS_SQL} select d_year, count(*) as days from date_dim where d_weekend = 1 group by d_year",
        "snapshot_upsert_delete": f"{VIEWS_SQL} select c_region, count(*) as customers from (select case when c_region = 'ASIA' then 'FAR EAST' else c_region end as c_region from customer_dim where c_custkey >= 10 union all select 'FAR EAST' from customer_dim where c_custkey between 100 and 109) group by c_region",
        "events_star": f"{VIEWS_SQL} select c_nation, event_type, count(event_id) as n_events, sum(value::decimal(12, 2))::double as total from events join customer_dim on user_id = c_custkey group by c_nation, event_type",
        "drill_across_nation": f"{VIEWS_SQL} select coalesce(a.c_nation, b.c_nation) as c_nation, revenue, n_events from (select c_nation, sum(lo_revenue)::double as revenue from lineorder join customer_dim on lo_custkey = c_custkey group by c_nation) a full join (select c_nation, count(event_id) as n_events from events join customer_dim on user_id = c_custkey group by c_nation) b on a.c_nation = b.c_nation",
        "role_playing_dates": f"{VIEWS_SQL} select o.d_year as ordered_d_year, s.d_year as shipped_d_year, sum(lo_revenue)::double as revenue from lineorder join date_dim o on lo_orderdate = o.d_datekey join date_dim s on lo_shipdate = s.d_datekey where s.d_weekend = 0 group by 1, 2",
        "doc_overhead": "select lang, quality, count(*) as docs, sum(len(string_split(trim(regexp_replace(text, '\\s+', ' ', 'g')), ' ')))::bigint as words, sum(('0x' || substr(sha256(text), 1, 4))::bigint)::bigint as digests from documents join labels using (doc_id) group by lang, quality",
    }
