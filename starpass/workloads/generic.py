"""General relational operators around the star: each a query and the SQL with the same rows."""

from __future__ import annotations

from collections.abc import Callable

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from starpass import catalog
from starpass.functions import udfs
from starpass.functions.dims import date_key
from starpass.operators import joins
from starpass.schemas import schema_of, table
from starpass.session import scratch_path, show_package_to_workers
from starpass.sources import storage
from starpass.workloads.flights import FLIGHT_SQL, VIEWS_SQL

Query = Callable[[SparkSession, str], DataFrame]
_found: dict[str, tuple[Query, str | None]] = {}


def _query(sql: str | None):
    """Register the function that follows under its name."""

    def add(f: Query) -> Query:
        _found[f.__name__] = (f, sql)
        return f

    return add


def _t(name: str) -> Callable[[SparkSession, str], DataFrame]:
    return lambda spark, sf_dir: table(spark, sf_dir, name)


lineitem, orders, customer, supplier, part, nation, region, events, documents = map(_t, ("lineitem", "orders", "customer", "supplier", "part", "nation", "region", "events", "documents"))


def money(c):
    return F.col(c).cast("decimal(12,2)") if isinstance(c, str) else c.cast("decimal(12,2)")


def total(c, name: str):
    """An exact sum, handed out as a double."""
    return F.sum(money(c)).cast("double").alias(name)


# -- scans and sinks


@_query("select count(*) as rows, sum(l_quantity::int)::bigint as quantity from lineitem")
def scan_parquet(spark, sf_dir):
    return lineitem(spark, sf_dir).agg(F.count("*").alias("rows"), F.sum(F.col("l_quantity").cast("int")).alias("quantity"))


def _round_trip(fmt: str) -> Query:
    def run(spark, sf_dir):
        path, df = scratch_path(spark, f"customer-{fmt}"), customer(spark, sf_dir)
        storage.write_rows(df, path, fmt)
        return storage.read_rows(spark, path, df.schema, fmt)

    return run


for _fmt in ("csv", "json", "orc"):
    _found[f"scan_{_fmt}"] = (_round_trip(_fmt), "select * from customer")


@_query("select l_orderkey, l_suppkey from lineitem")
def scan_projected(spark, sf_dir):
    return lineitem(spark, sf_dir).select("l_orderkey", "l_suppkey")


@_query("select o_orderkey, o_totalprice from orders where o_orderstatus = 'F'")
def scan_partitioned(spark, sf_dir):
    path = scratch_path(spark, "orders-by-status")
    storage.write_columnar(orders(spark, sf_dir), path, partition_by=["o_orderstatus"])
    return spark.read.schema(schema_of("orders")).parquet(path).where("o_orderstatus = 'F'").select("o_orderkey", "o_totalprice")


@_query("select c_custkey, c_name from customer")
def scan_column_files(spark, sf_dir):
    path, df = scratch_path(spark, "customer-columns"), customer(spark, sf_dir)
    storage.write_column_files(df.select("c_custkey", "c_name", "c_nationkey"), path)
    return storage.read_column_files(spark, path, df.schema, ["c_custkey", "c_name"])


@_query("select count(*) as lines from (select unnest(string_split(text, chr(10))) from documents)")
def scan_text_lines(spark, sf_dir):
    path = scratch_path(spark, "lines")
    documents(spark, sf_dir).select("text").where("text is not null").write.text(path)
    return spark.read.text(path).agg(F.count("*").alias("lines"))


@_query("select * from supplier")
def sink_parquet(spark, sf_dir):
    path, df = scratch_path(spark, "sink"), supplier(spark, sf_dir)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


@_query("select * from supplier")
def sink_csv(spark, sf_dir):
    path, df = scratch_path(spark, "sink"), supplier(spark, sf_dir)
    storage.write_rows(df, path, "csv")
    return storage.read_rows(spark, path, df.schema, "csv")


@_query("select event_type, count(*) as n from events group by event_type")
def sink_partitioned(spark, sf_dir):
    path, df = scratch_path(spark, "sink"), events(spark, sf_dir)
    storage.write_columnar(df, path, partition_by=["event_type"])
    return spark.read.schema(df.schema).parquet(path).groupBy("event_type").agg(F.count("*").alias("n"))


@_query("select l_returnflag, count(*) as n from lineitem join orders on l_orderkey = o_orderkey group by l_returnflag")
def sink_bucketed(spark, sf_dir):
    """Both sides bucketed on the join key, so that the join shuffles nothing."""
    names = []
    for t, key in ((lineitem, "l_orderkey"), (orders, "o_orderkey")):
        path = scratch_path(spark, "bucketed")
        names.append("bucketed_" + path.rsplit("-", 1)[1])
        t(spark, sf_dir).write.bucketBy(8, key).sortBy(key).option("path", path).saveAsTable(names[-1])
    a, b = map(spark.table, names)
    return a.join(b.hint("merge"), a.l_orderkey == b.o_orderkey).groupBy("l_returnflag").agg(F.count("*").alias("n"))


@_query("select d_year, p_brand1, revenue, row_number() over (order by d_year, p_brand1) as place from (" + FLIGHT_SQL["q2_1"] + ")")
def sink_single_file_sorted(spark, sf_dir):
    """The result sorted by one task into one file; its order is read back as row numbers."""
    from starpass.operators.star_join import star_join
    from starpass.workloads.flights import FLIGHTS

    path = scratch_path(spark, "sorted")
    out = star_join(catalog.star(spark, sf_dir), FLIGHTS["q2_1"], sort="single")
    out.write.parquet(path)
    return spark.read.schema(out.schema).parquet(path).withColumn("place", (F.col("_metadata.row_index") + 1).cast("long"))


# -- projections and filters


@_query("select l_orderkey, l_linenumber, (l_extendedprice::decimal(12,2) * (100 - round(l_discount * 100)::int) / 100)::double as net from lineitem")
def project_expr(spark, sf_dir):
    net = (money("l_extendedprice") * (100 - F.round(F.col("l_discount") * 100).cast("int"))).cast("double") / 100
    return lineitem(spark, sf_dir).select("l_orderkey", "l_linenumber", F.round(net, 4).alias("net"))


def _filter(name: str, t: str, condition: str, *columns: str) -> None:
    _found[name] = (lambda spark, sf_dir: table(spark, sf_dir, t).where(condition).select(*columns), f"select {', '.join(columns)} from {t} where {condition}")


_filter("filter_range", "part", "p_size > 10 and p_size <= 20", "p_partkey", "p_size")
_filter("filter_in", "part", "p_type in ('ECONOMY', 'PROMO')", "p_partkey", "p_type")
_filter("filter_between", "lineitem", "l_quantity between 49 and 50", "l_orderkey", "l_quantity")
_filter("filter_like", "customer", "c_mktsegment like 'B%'", "c_custkey", "c_mktsegment")
_filter("filter_null", "part", "p_name is null or p_size is not null", "p_partkey")
_filter("filter_or", "part", "p_size = 1 or p_brand = 'Brand#7'", "p_partkey", "p_brand")


@_query("select p_partkey, case when p_size < 10 then 'small' when p_size < 30 then 'medium' else 'large' end as class from part")
def case_when(spark, sf_dir):
    return part(spark, sf_dir).select("p_partkey", F.when(F.col("p_size") < 10, "small").when(F.col("p_size") < 30, "medium").otherwise("large").alias("class"))


@_query(f"{VIEWS_SQL} select count(*) as rows from lineorder join customer_dim on lo_custkey = c_custkey join part_dim on lo_partkey = p_partkey where c_region = 'ASIA' and p_size between 1 and 10 and lo_quantity < 10")
def conjunctive_dims(spark, sf_dir):
    from starpass.model import DimUse, Measure, StarQuery
    from starpass.operators.star_join import star_join

    dims = (DimUse("customer", "lo_custkey", "c_custkey", "c_region = 'ASIA'"), DimUse("part", "lo_partkey", "p_partkey", "p_size between 1 and 10"))
    return star_join(catalog.star(spark, sf_dir), StarQuery("lineorder", dims, (Measure("count", "1", "rows", "bigint"),), (), "lo_quantity < 10"))


# -- joins

_CUSTOMER_ORDERS = "select c_mktsegment, count(*) as n, sum(o_totalprice::decimal(12,2))::double as price from orders join customer on o_custkey = c_custkey group by c_mktsegment"


def _hinted(hint: str) -> Query:
    def run(spark, sf_dir):
        joined = orders(spark, sf_dir).join(customer(spark, sf_dir).hint(hint), F.col("o_custkey") == F.col("c_custkey"))
        return joined.groupBy("c_mktsegment").agg(F.count("*").alias("n"), total("o_totalprice", "price"))

    return run


for _name, _hint in (("join_inner_broadcast", "broadcast"), ("join_sort_merge", "merge"), ("join_shuffle_hash", "shuffle_hash")):
    _found[_name] = (_hinted(_hint), _CUSTOMER_ORDERS)


def _outer(how: str) -> Query:
    def run(spark, sf_dir):
        a = customer(spark, sf_dir).where("c_mktsegment = 'BUILDING'").select("c_custkey", "c_nationkey")
        b = orders(spark, sf_dir).where("o_orderstatus = 'P'").groupBy("o_custkey").agg(F.count("*").alias("n_orders"))
        return a.join(b, F.col("c_custkey") == F.col("o_custkey"), how)

    return run


for _how in ("left", "right", "full"):
    _found[f"join_{_how}_outer"] = (_outer(_how), f"select c_custkey, c_nationkey, o_custkey, n_orders from (select c_custkey, c_nationkey from customer where c_mktsegment = 'BUILDING') {_how} join (select o_custkey, count(*) as n_orders from orders where o_orderstatus = 'P' group by o_custkey) on c_custkey = o_custkey")
for _how, _not in (("left_semi", ""), ("left_anti", "not ")):
    _found[f"join_{_how}"] = (
        lambda spark, sf_dir, how=_how: customer(spark, sf_dir).join(orders(spark, sf_dir).where("o_totalprice > 400000"), F.col("c_custkey") == F.col("o_custkey"), how).select("c_custkey"),
        f"select c_custkey from customer where {_not}exists (select 1 from orders where o_custkey = c_custkey and o_totalprice > 400000)",
    )


@_query("select r_name, n_name from region cross join nation")
def join_cross(spark, sf_dir):
    """Five regions with 25 nations: fixed small tables."""
    return region(spark, sf_dir).crossJoin(nation(spark, sf_dir)).select("r_name", "n_name")


@_query("select a.n_name as a, b.n_name as b from nation a join nation b on a.n_regionkey = b.n_regionkey and a.n_nationkey < b.n_nationkey")
def join_self(spark, sf_dir):
    a, b = nation(spark, sf_dir).alias("a"), nation(spark, sf_dir).alias("b")
    return a.join(b, (F.col("a.n_regionkey") == F.col("b.n_regionkey")) & (F.col("a.n_nationkey") < F.col("b.n_nationkey"))).select(F.col("a.n_name").alias("a"), F.col("b.n_name").alias("b"))


@_query("with x as (select n_nationkey, case when n_regionkey = 1 then null else n_regionkey end as k from nation), y as (select r_name, case when r_regionkey = 1 then null else r_regionkey end as k from region) select n_nationkey, r_name from x join y on x.k is not distinct from y.k")
def join_null_safe(spark, sf_dir):
    a = nation(spark, sf_dir).select("n_nationkey", F.nullif(F.col("n_regionkey"), F.lit(1)).alias("a"))
    b = region(spark, sf_dir).select("r_name", F.nullif(F.col("r_regionkey"), F.lit(1)).alias("b"))
    return a.join(b, F.col("a").eqNullSafe(F.col("b"))).select("n_nationkey", "r_name")


@_query("select a.l_orderkey, a.l_linenumber, count(*) as n from lineitem a join lineitem b on a.l_orderkey = b.l_orderkey and a.l_linenumber = b.l_linenumber group by 1, 2")
def join_multi_key(spark, sf_dir):
    a = lineitem(spark, sf_dir).select("l_orderkey", "l_linenumber")
    return a.join(a.select("*"), ["l_orderkey", "l_linenumber"]).groupBy("l_orderkey", "l_linenumber").agg(F.count("*").alias("n"))


@_query("select s_nationkey, count(*) as n from (select case when l_suppkey % 5 > 0 then 0 else l_suppkey end as k from lineitem) join supplier on k = s_suppkey group by s_nationkey")
def join_skewed_salted(spark, sf_dir):
    """Four fifths of the line items go to one supplier."""
    skewed = lineitem(spark, sf_dir).select("l_orderkey", "l_linenumber", F.when(F.col("l_suppkey") % 5 > 0, 0).otherwise(F.col("l_suppkey")).alias("k"))
    return joins.salted_join(skewed, supplier(spark, sf_dir).withColumnRenamed("s_suppkey", "k"), "k").groupBy("s_nationkey").agg(F.count("*").alias("n"))


@_query("select a.n_nationkey, count(*) as n from nation a join nation b on a.n_nationkey >= b.n_nationkey group by a.n_nationkey")
def join_nested_loop(spark, sf_dir):
    a, b = nation(spark, sf_dir).alias("a"), nation(spark, sf_dir).alias("b")
    return a.join(F.broadcast(b), F.col("a.n_nationkey") >= F.col("b.n_nationkey")).groupBy("a.n_nationkey").agg(F.count("*").alias("n"))


@_query("select band, count(*) as n from part join (select i as band, 900 + i * 50.0 as lo, 950 + i * 50.0 as hi from range(0, 25) t(i)) b on p_retailprice >= lo and p_retailprice < hi group by band")
def join_range_bucketed(spark, sf_dir):
    bands = spark.range(25).select(F.col("id").alias("band"), (900 + F.col("id") * 50.0).alias("lo"), (950 + F.col("id") * 50.0).alias("hi"))
    return joins.range_join(part(spark, sf_dir), "p_retailprice", bands, "lo", "hi", 50.0).groupBy("band").agg(F.count("*").alias("n"))


@_query("select a.event_id, count(*) as near from events a join events b on a.user_id = b.user_id and abs(epoch_us(a.ts) - epoch_us(b.ts)) <= 3600000000 group by a.event_id")
def join_interval(spark, sf_dir):
    a = events(spark, sf_dir).select("event_id", "user_id", "ts")
    b = events(spark, sf_dir).select("user_id", F.col("ts").alias("other"))
    return joins.interval_join(a, b, ["user_id"], "ts", "other", 3600).groupBy("event_id").agg(F.count("*").alias("near"))


@_query("select a.event_id, b.value as asof_value from (select * from events where event_type = 'purchase') a asof left join (select user_id, ts, max(value) as value from events where event_type <> 'purchase' group by user_id, ts) b on a.user_id = b.user_id and a.ts >= b.ts")
def join_asof(spark, sf_dir):
    """Each purchase with the value of its user's last other event."""
    e = events(spark, sf_dir)
    other = e.where("event_type <> 'purchase'").groupBy("user_id", "ts").agg(F.max("value").alias("value"))
    return joins.asof_join(e.where("event_type = 'purchase'"), other, ["user_id"], "ts", "ts", ["value"]).select("event_id", "asof_value")


# -- aggregates


@_query("select l_returnflag, l_linestatus, count(*) as n, sum(l_extendedprice::decimal(12,2))::double as price from lineitem group by all")
def agg_hash(spark, sf_dir):
    return lineitem(spark, sf_dir).groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), total("l_extendedprice", "price"))


@_query("select l_returnflag, max(l_linestatus) as last_status, min(l_linestatus) as first_status from lineitem group by l_returnflag")
def agg_sort(spark, sf_dir):
    """Maxima of strings: Spark groups these by sorting."""
    return lineitem(spark, sf_dir).groupBy("l_returnflag").agg(F.max("l_linestatus").alias("last_status"), F.min("l_linestatus").alias("first_status"))


@_query("select o_custkey, count(*) as n from orders group by o_custkey")
def agg_partial_final(spark, sf_dir):
    return orders(spark, sf_dir).groupBy("o_custkey").agg(F.count("*").alias("n"))


@_query("select o_orderstatus, count(distinct o_custkey) as customers, count(distinct o_orderpriority) as priorities from orders group by o_orderstatus")
def agg_distinct(spark, sf_dir):
    return orders(spark, sf_dir).groupBy("o_orderstatus").agg(F.countDistinct("o_custkey").alias("customers"), F.countDistinct("o_orderpriority").alias("priorities"))


@_query("select o_orderstatus, count(*) filter (where o_totalprice > 100000) as large, count(*) as n from orders group by o_orderstatus")
def agg_filter(spark, sf_dir):
    return orders(spark, sf_dir).groupBy("o_orderstatus").agg(F.count_if(F.col("o_totalprice") > 100000).alias("large"), F.count("*").alias("n"))


@_query("select sum(l_extendedprice::decimal(12,2))::double as price, min(l_quantity) as least, max(l_quantity) as most, round(avg(l_quantity::int), 6) as mean from lineitem")
def agg_global(spark, sf_dir):
    return lineitem(spark, sf_dir).agg(total("l_extendedprice", "price"), F.min("l_quantity").alias("least"), F.max("l_quantity").alias("most"), F.round(F.avg(F.col("l_quantity").cast("int")), 6).alias("mean"))


def _cities(spark, sf_dir) -> DataFrame:
    return catalog.star(spark, sf_dir).dims["customer"]


@_query(f"{VIEWS_SQL} select c_region, c_nation, c_city, count(*) as n from customer_dim group by rollup (c_region, c_nation, c_city)")
def agg_rollup(spark, sf_dir):
    return _cities(spark, sf_dir).rollup("c_region", "c_nation", "c_city").agg(F.count("*").alias("n"))


@_query(f"{VIEWS_SQL} select c_region, c_mktsegment, count(*) as n from customer_dim group by cube (c_region, c_mktsegment)")
def agg_cube(spark, sf_dir):
    return _cities(spark, sf_dir).cube("c_region", "c_mktsegment").agg(F.count("*").alias("n"))


@_query(f"{VIEWS_SQL} select c_region, c_mktsegment, count(*) as n from customer_dim group by grouping sets ((c_region), (c_mktsegment), ())")
def agg_grouping_sets(spark, sf_dir):
    return _cities(spark, sf_dir).groupingSets([["c_region"], ["c_mktsegment"], []], "c_region", "c_mktsegment").agg(F.count("*").alias("n"))


@_query(f"{VIEWS_SQL} select c_region, c_nation, count(*) as n, grouping_id(c_region, c_nation)::bigint as level from customer_dim group by rollup (c_region, c_nation)")
def agg_grouping_id(spark, sf_dir):
    return _cities(spark, sf_dir).rollup("c_region", "c_nation").agg(F.count("*").alias("n"), F.grouping_id("c_region", "c_nation").alias("level"))


@_query("select o_custkey, count(*) as n from orders group by o_custkey having count(*) > 15")
def agg_having(spark, sf_dir):
    return orders(spark, sf_dir).groupBy("o_custkey").agg(F.count("*").alias("n")).where("n > 15")


@_query("select o_orderpriority, count(*) filter (where o_orderstatus = 'F') as f, count(*) filter (where o_orderstatus = 'O') as o, count(*) filter (where o_orderstatus = 'P') as p from orders group by o_orderpriority")
def agg_pivot(spark, sf_dir):
    p = orders(spark, sf_dir).groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count("o_orderkey"))
    return p.select("o_orderpriority", *[F.coalesce(x, F.lit(0)).alias(x.lower()) for x in ("F", "O", "P")])


@_query("select 1::int as within")
def agg_approx_distinct(spark, sf_dir):
    """The sketch's count lies within three standard errors of the exact one."""
    a = orders(spark, sf_dir).agg(F.approx_count_distinct("o_custkey", 0.02).alias("a"), F.countDistinct("o_custkey").alias("e"))
    return a.select((F.abs(F.col("a") - F.col("e")) <= 0.06 * F.col("e")).cast("int").alias("within"))


@_query("select o_orderstatus, quantile_cont(o_totalprice, 0.5) as median, quantile_cont(o_totalprice, 0.9) as p90 from orders group by o_orderstatus")
def agg_percentile(spark, sf_dir):
    return orders(spark, sf_dir).groupBy("o_orderstatus").agg(F.percentile("o_totalprice", F.lit(0.5)).alias("median"), F.percentile("o_totalprice", F.lit(0.9)).alias("p90"))


@_query("select l_returnflag, round(stddev_samp(l_quantity), 6) as sd, round(var_pop(l_quantity), 6) as vp, round(corr(l_quantity, l_extendedprice), 6) as r from lineitem group by l_returnflag")
def agg_stats(spark, sf_dir):
    return lineitem(spark, sf_dir).groupBy("l_returnflag").agg(F.round(F.stddev_samp("l_quantity"), 6).alias("sd"), F.round(F.var_pop("l_quantity"), 6).alias("vp"), F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("r"))


@_query("select n_regionkey, string_agg(n_name, ',' order by n_name) as nations from nation group by n_regionkey")
def agg_collect(spark, sf_dir):
    return nation(spark, sf_dir).groupBy("n_regionkey").agg(F.array_join(F.array_sort(F.collect_list("n_name")), ",").alias("nations"))


# -- windows


def _orders_of(spark, sf_dir) -> DataFrame:
    return orders(spark, sf_dir).select("o_custkey", "o_orderkey", "o_orderdate", money("o_totalprice").alias("price"))


_OF = "(select o_custkey, o_orderkey, o_orderdate, o_totalprice::decimal(12,2) as price from orders)"
def _w():
    return Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")


def _all():
    return _w().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)


_OVER = "over (partition by o_custkey order by o_orderdate, o_orderkey)"


def _window(name: str, columns: Callable[[], dict], sql: str) -> None:
    _found[name] = (lambda spark, sf_dir: _orders_of(spark, sf_dir).select("o_orderkey", *[c.alias(n) for n, c in columns().items()]), f"select o_orderkey, {sql} from {_OF}")


_window("win_row_number", lambda: {"rn": F.row_number().over(_w())}, f"(row_number() {_OVER})::int as rn")
_window("win_rank_dense", lambda: {"r": F.rank().over(Window.partitionBy("o_custkey").orderBy("o_orderdate")), "d": F.dense_rank().over(Window.partitionBy("o_custkey").orderBy("o_orderdate"))}, "(rank() over (partition by o_custkey order by o_orderdate))::int as r, (dense_rank() over (partition by o_custkey order by o_orderdate))::int as d")
_window("win_ntile", lambda: {"q": F.ntile(4).over(_w())}, f"(ntile(4) {_OVER})::int as q")
_window("win_lag_lead", lambda: {"before": F.lag("o_orderkey").over(_w()), "after": F.lead("o_orderkey").over(_w())}, f"lag(o_orderkey) {_OVER} as before, lead(o_orderkey) {_OVER} as after")
_ALL_SQL = "over (partition by o_custkey order by o_orderdate, o_orderkey rows between unbounded preceding and unbounded following)"
_window("win_first_last", lambda: {"first_key": F.first("o_orderkey").over(_all()), "last_key": F.last("o_orderkey").over(_all())}, f"first_value(o_orderkey) {_ALL_SQL} as first_key, last_value(o_orderkey) {_ALL_SQL} as last_key")
_window("win_running_sum", lambda: {"s": F.sum("price").over(_w().rowsBetween(Window.unboundedPreceding, 0)).cast("double")}, "(sum(price) over (partition by o_custkey order by o_orderdate, o_orderkey rows between unbounded preceding and current row))::double as s")
_window("win_range_frame", lambda: {"n": F.count("*").over(Window.partitionBy("o_custkey").orderBy(date_key("o_orderdate")).rangeBetween(-100, 0))}, "count(*) over (partition by o_custkey order by strftime(o_orderdate, '%Y%m%d')::int range between 100 preceding and current row) as n")
_window("win_moving_avg", lambda: {"a": F.round(F.avg("price").over(_w().rowsBetween(-2, 0)).cast("double"), 3)}, "round((sum(price) over (partition by o_custkey order by o_orderdate, o_orderkey rows between 2 preceding and current row))::double / count(*) over (partition by o_custkey order by o_orderdate, o_orderkey rows between 2 preceding and current row), 3) as a")
_window("win_share_of_total", lambda: {"share": F.round(F.col("price").cast("double") / F.sum("price").over(Window.partitionBy("o_custkey")).cast("double"), 6)}, "round(price::double / (sum(price) over (partition by o_custkey))::double, 6) as share")
_window("win_percent_rank", lambda: {"p": F.round(F.percent_rank().over(_w()), 6), "c": F.round(F.cume_dist().over(_w()), 6)}, f"round(percent_rank() {_OVER}, 6) as p, round(cume_dist() {_OVER}, 6) as c")


@_query("select d_year, p_brand1, revenue from (select *, row_number() over (partition by d_year order by revenue desc, p_brand1) as rn from (" + FLIGHT_SQL["q2_1"] + ")) where rn = 1")
def win_top_brand_per_year(spark, sf_dir):
    from starpass.operators.star_join import star_join
    from starpass.workloads.flights import FLIGHTS

    best = Window.partitionBy("d_year").orderBy(F.col("revenue").desc(), "p_brand1")
    return star_join(catalog.star(spark, sf_dir), FLIGHTS["q2_1"]).withColumn("rn", F.row_number().over(best)).where("rn = 1").drop("rn")


# -- order and limits; a row number shows the order


@_query("select *, row_number() over (order by d_year, revenue desc, c_nation, s_nation)::int as place from (" + FLIGHT_SQL["q3_1"] + ")")
def sort_multi_dir(spark, sf_dir):
    """The small result of a star query, numbered in one task."""
    from starpass.operators.star_join import star_join
    from starpass.workloads.flights import FLIGHTS

    order = Window.orderBy("d_year", F.col("revenue").desc(), "c_nation", "s_nation")
    return star_join(catalog.star(spark, sf_dir), FLIGHTS["q3_1"]).withColumn("place", F.row_number().over(order))


@_query("select o_orderkey, o_totalprice from orders order by o_totalprice desc, o_orderkey limit 20")
def topk_global(spark, sf_dir):
    return orders(spark, sf_dir).select("o_orderkey", "o_totalprice").orderBy(F.col("o_totalprice").desc(), "o_orderkey").limit(20)


@_query("select o_orderpriority, o_orderkey from (select *, row_number() over (partition by o_orderpriority order by o_totalprice desc, o_orderkey) as rn from orders) where rn <= 3")
def topk_per_group(spark, sf_dir):
    """Each task keeps three rows of a group before the shuffle: no group meets whole."""
    top = F.array_sort(F.collect_list(F.struct((-F.col("o_totalprice")).alias("p"), "o_orderkey")))
    part_of = orders(spark, sf_dir).withColumn("__task", F.spark_partition_id())
    some = Window.partitionBy("o_orderpriority", "__task").orderBy(F.col("o_totalprice").desc(), "o_orderkey")
    kept = part_of.withColumn("rn", F.row_number().over(some)).where("rn <= 3")
    best = kept.groupBy("o_orderpriority").agg(F.slice(top, 1, 3).alias("best"))
    return best.select("o_orderpriority", F.explode("best.o_orderkey").alias("o_orderkey"))


@_query("select c_custkey from customer order by c_custkey limit 10 offset 5")
def limit_offset(spark, sf_dir):
    return customer(spark, sf_dir).select("c_custkey").orderBy("c_custkey").offset(5).limit(10)


@_query("select k, row_number() over (order by k asc nulls last, n_nationkey)::int as place from (select n_nationkey, case when n_regionkey = 2 then null else n_regionkey end as k from nation)")
def sort_nulls(spark, sf_dir):
    k = nation(spark, sf_dir).select("n_nationkey", F.nullif(F.col("n_regionkey"), F.lit(2)).alias("k"))
    return k.select("k", F.row_number().over(Window.orderBy(F.col("k").asc_nulls_last(), "n_nationkey")).alias("place"))


# -- sets


def _keys(spark, sf_dir) -> tuple[DataFrame, DataFrame]:
    return customer(spark, sf_dir).select(F.col("c_nationkey").alias("k")), supplier(spark, sf_dir).select(F.col("s_nationkey").alias("k"))


_A, _B = "select c_nationkey as k from customer", "select s_nationkey as k from supplier"
for _name, _call, _op in (("union_all", "unionAll", "union all"), ("intersect", "intersect", "intersect"), ("intersect_all", "intersectAll", "intersect all"), ("except", "subtract", "except"), ("except_all", "exceptAll", "except all")):
    _found[f"set_{_name}"] = (lambda spark, sf_dir, call=_call: getattr(_keys(spark, sf_dir)[0], call)(_keys(spark, sf_dir)[1]), f"{_A} {_op} {_B}")
_found["set_union_distinct"] = (lambda spark, sf_dir: _keys(spark, sf_dir)[0].union(_keys(spark, sf_dir)[1]).distinct(), f"{_A} union {_B}")


@_query("select n_nationkey as key, n_name as name, null::int as region from nation union all select r_regionkey, r_name, r_regionkey from region")
def set_union_by_name(spark, sf_dir):
    a = nation(spark, sf_dir).select(F.col("n_name").alias("name"), F.col("n_nationkey").alias("key"))
    return a.unionByName(region(spark, sf_dir).select(F.col("r_regionkey").alias("key"), F.col("r_name").alias("name"), F.col("r_regionkey").alias("region")), allowMissingColumns=True)


# -- strings, dates, numbers, nested values


def _select(name: str, t: str, columns: Callable[[], dict], sql: str, where: str = "true") -> None:
    _found[name] = (lambda spark, sf_dir: table(spark, sf_dir, t).where(where).select(*[F.col(c).alias(n) if isinstance(c, str) else c.alias(n) for n, c in columns().items()]), f"select {sql} from {t} where {where}")


_select("str_basic", "part", lambda: {"k": "p_partkey", "u": F.upper("p_name"), "s": F.substring("p_name", 1, 3), "c": F.concat("p_type", F.lit("-"), "p_brand"), "t": F.trim(F.concat(F.lit("  "), "p_type")), "n": F.char_length("p_name")}, "p_partkey as k, upper(p_name) as u, substr(p_name, 1, 3) as s, p_type || '-' || p_brand as c, trim('  ' || p_type) as t, length(p_name)::int as n")
_select("str_split", "part", lambda: {"k": "p_partkey", "n": F.split("p_brand", "#")[1].cast("int")}, "p_partkey as k, string_split(p_brand, '#')[2]::int as n")
_select("str_regexp", "part", lambda: {"k": "p_partkey", "d": F.regexp_extract("p_brand", "([0-9]+)", 1), "r": F.regexp_replace("p_brand", "[0-9]", "x"), "m": F.col("p_brand").rlike("#1[0-9]$")}, "p_partkey as k, regexp_extract(p_brand, '([0-9]+)', 1) as d, regexp_replace(p_brand, '[0-9]', 'x', 'g') as r, regexp_matches(p_brand, '#1[0-9]$') as m")
_select("str_pad", "supplier", lambda: {"k": "s_suppkey", "p": F.lpad(F.col("s_suppkey").cast("string"), 9, "0"), "r": F.rpad("s_name", 25, ".")}, "s_suppkey as k, lpad(s_suppkey::varchar, 9, '0') as p, rpad(s_name, 25, '.') as r")
_found["str_city"] = (lambda spark, sf_dir: _cities(spark, sf_dir).select("c_custkey", "c_city"), f"{VIEWS_SQL} select c_custkey, c_city from customer_dim")
_select("date_parts", "orders", lambda: {"k": "o_orderkey", "y": F.year("o_orderdate"), "q": F.quarter("o_orderdate"), "m": F.month("o_orderdate"), "d": F.dayofmonth("o_orderdate"), "w": F.weekofyear("o_orderdate"), "dow": F.dayofweek("o_orderdate"), "doy": F.dayofyear("o_orderdate")}, "o_orderkey as k, year(o_orderdate)::int as y, quarter(o_orderdate)::int as q, month(o_orderdate)::int as m, day(o_orderdate)::int as d, week(o_orderdate)::int as w, dayofweek(o_orderdate)::int + 1 as dow, dayofyear(o_orderdate)::int as doy")
_select("date_trunc", "orders", lambda: {"k": "o_orderkey", "m": date_key(F.trunc("o_orderdate", "month")), "y": date_key(F.trunc("o_orderdate", "year"))}, "o_orderkey as k, strftime(date_trunc('month', o_orderdate), '%Y%m%d')::int as m, strftime(date_trunc('year', o_orderdate), '%Y%m%d')::int as y")
_select("date_diff", "orders", lambda: {"k": "o_orderkey", "d": F.datediff("o_orderdate", F.lit("1995-01-01"))}, "o_orderkey as k, date_diff('day', date '1995-01-01', o_orderdate::date)::int as d")
_select("date_add", "orders", lambda: {"k": "o_orderkey", "d": date_key(F.date_add("o_orderdate", 30)), "m": date_key(F.add_months("o_orderdate", 1))}, "o_orderkey as k, strftime(o_orderdate::date + 30, '%Y%m%d')::int as d, strftime(o_orderdate + interval 1 month, '%Y%m%d')::int as m")
_select("date_key", "lineitem", lambda: {"o": "l_orderkey", "k": date_key("l_shipdate")}, "l_orderkey as o, strftime(l_shipdate, '%Y%m%d')::int as k")
_found["date_calendar"] = (lambda spark, sf_dir: catalog.star(spark, sf_dir).dims["date"].drop("d_date"), f"{VIEWS_SQL} select * exclude (d_date) from date_dim")
_select("math_round", "part", lambda: {"k": "p_partkey", "r": F.round(money("p_retailprice"), 1).cast("double"), "f": F.floor("p_retailprice"), "c": F.ceil("p_retailprice")}, "p_partkey as k, round(p_retailprice::decimal(12,2), 1)::double as r, floor(p_retailprice)::bigint as f, ceil(p_retailprice)::bigint as c")
_select("math_mod", "part", lambda: {"k": "p_partkey", "m": F.col("p_partkey") % 7, "p": F.pmod(-F.col("p_partkey"), F.lit(7))}, "p_partkey as k, p_partkey % 7 as m, ((-p_partkey % 7) + 7) % 7 as p")
_select("math_decimal", "part", lambda: {"k": "p_partkey", "d": (money("p_retailprice") * F.lit("1.19").cast("decimal(4,2)")).cast("double")}, "p_partkey as k, (p_retailprice::decimal(12,2) * 1.19::decimal(4,2))::double as d")
_select("math_safe_divide", "part", lambda: {"k": "p_partkey", "q": F.round(F.try_divide(F.col("p_retailprice"), F.col("p_size") - 10), 6)}, "p_partkey as k, round(p_retailprice / nullif(p_size - 10, 0), 6) as q")


@_query("select vec_id, (unnest(embedding))::double as x, generate_subscripts(embedding, 1)::int - 1 as pos from embeddings")
def arr_explode(spark, sf_dir):
    return table(spark, sf_dir, "embeddings").select("vec_id", F.posexplode("embedding").alias("pos", "v")).select("vec_id", F.col("v").cast("double").alias("x"), "pos")


@_query("select o_custkey, array_to_string(list_sort(list(o_orderkey)), ' ') as keys from orders group by o_custkey")
def arr_agg_sorted(spark, sf_dir):
    keys = F.array_join(F.transform(F.array_sort(F.collect_list("o_orderkey")), lambda x: x.cast("string")), " ")
    return orders(spark, sf_dir).groupBy("o_custkey").agg(keys.alias("keys"))


@_query("select vec_id, round(list_sum(list_transform(embedding, lambda x: abs(x::double))), 4) as l1, len(list_filter(embedding, lambda x: x > 0))::int as positive from embeddings")
def arr_transform(spark, sf_dir):
    v = F.transform("embedding", lambda x: F.abs(x.cast("double")))
    return table(spark, sf_dir, "embeddings").select("vec_id", F.round(F.aggregate(v, F.lit(0.0), lambda a, x: a + x), 4).alias("l1"), F.size(F.filter("embedding", lambda x: x > 0)).alias("positive"))


@_query("select a.vec_id, round(list_dot_product(a.embedding::double[], b.embedding::double[]), 4) as dot from embeddings a, (select embedding from embeddings where vec_id = 0) b")
def arr_dot(spark, sf_dir):
    """Every vector with one fixed vector."""
    e = table(spark, sf_dir, "embeddings")
    fixed = F.broadcast(e.where("vec_id = 0").select(F.col("embedding").alias("fixed")))
    products = F.zip_with("embedding", "fixed", lambda a, b: a.cast("double") * b.cast("double"))
    return e.crossJoin(fixed).select("vec_id", F.round(F.aggregate(products, F.lit(0.0), lambda a, x: a + x), 4).alias("dot"))


@_query("select r_regionkey as k, r_name as v, 2::int as n from region")
def map_build(spark, sf_dir):
    m = region(spark, sf_dir).select(F.create_map(F.lit("k"), F.col("r_regionkey").cast("string"), F.lit("v"), F.col("r_name")).alias("m"))
    return m.select(F.col("m")["k"].cast("int").alias("k"), F.element_at("m", "v").alias("v"), F.size("m").alias("n"))


@_query("select l_returnflag as f, l_linestatus as s, count(*) as n from lineitem group by 1, 2")
def struct_key(spark, sf_dir):
    g = lineitem(spark, sf_dir).groupBy(F.struct("l_returnflag", "l_linestatus").alias("key")).agg(F.count("*").alias("n"))
    return g.select(F.col("key.l_returnflag").alias("f"), F.col("key.l_linestatus").alias("s"), "n")


@_query("select event_id, (props ->> 'k')::int as k from events")
def json_extract(spark, sf_dir):
    return events(spark, sf_dir).select("event_id", F.get_json_object("props", "$.k").cast("int").alias("k"))


@_query("select (props ->> 'k')::int as k, count(*) as n from events group by 1")
def json_to_struct(spark, sf_dir):
    return events(spark, sf_dir).select(F.from_json("props", "k int").alias("p")).groupBy(F.col("p.k").alias("k")).agg(F.count("*").alias("n"))


# -- texts


@_query(r"select lang, sum(len(regexp_extract_all(text, '\S+')))::bigint as words from documents group by lang")
def doc_word_count(spark, sf_dir):
    return documents(spark, sf_dir).groupBy("lang").agg(F.sum(F.regexp_count("text", F.lit("\\S+"))).alias("words"))


@_query("select lang, quality, toxic, count(*) as n from documents join labels using (doc_id) group by all")
def doc_lang_quality(spark, sf_dir):
    return documents(spark, sf_dir).join(table(spark, sf_dir, "labels"), "doc_id").groupBy("lang", "quality", "toxic").agg(F.count("*").alias("n"))


@_query("select regexp_extract(url, '^[a-z]+://([^/]+)', 1) as host, count(*) as n, sum(length(html))::bigint as chars from pages group by 1")
def page_host(spark, sf_dir):
    return table(spark, sf_dir, "pages").groupBy(F.regexp_extract("url", "^[a-z]+://([^/]+)", 1).alias("host")).agg(F.count("*").alias("n"), F.sum(F.char_length("html")).alias("chars"))


@_query("select conv_id, count(*) as turns, string_agg(substr(role, 1, 1), '' order by turn) as shape from conversations group by conv_id")
def conv_turns(spark, sf_dir):
    shape = F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("turn", F.substring("role", 1, 1).alias("r")))), lambda x: x["r"]), "")
    return table(spark, sf_dir, "conversations").groupBy("conv_id").agg(F.count("*").alias("turns"), shape.alias("shape"))


@_query("select count(*) as items, sum(length(text))::bigint as chars from benchmark")
def benchmark_size(spark, sf_dir):
    return table(spark, sf_dir, "benchmark").agg(F.count("*").alias("items"), F.sum(F.char_length("text")).alias("chars"))


# -- Python functions and map runners


def _python(f: Query) -> Query:
    def run(spark, sf_dir):
        show_package_to_workers(spark)
        return f(spark, sf_dir)

    run.__name__ = f.__name__
    return run


@_query("select p_partkey, list_sum(list_transform(string_split(p_partkey::varchar, ''), lambda x: x::int))::int as s from part")
@_python
def udf_scalar(spark, sf_dir):
    return part(spark, sf_dir).select("p_partkey", udfs.digit_sum("p_partkey").alias("s"))


@_query("select l_orderkey, l_linenumber, round(l_extendedprice * (1 + l_tax), 4) as gross from lineitem")
@_python
def udf_pandas(spark, sf_dir):
    return lineitem(spark, sf_dir).select("l_orderkey", "l_linenumber", F.round(udfs.with_tax("l_extendedprice", "l_tax"), 4).alias("gross"))


@_query("select doc_id, length(text) as n from documents")
@_python
def udf_arrow(spark, sf_dir):
    return documents(spark, sf_dir).select("doc_id", udfs.arrow_lengths("text").alias("n"))


@_query("select l_returnflag, round(sum(l_extendedprice * l_quantity) / sum(l_quantity), 3) as price from lineitem group by 1")
@_python
def udaf_weighted_price(spark, sf_dir):
    return lineitem(spark, sf_dir).groupBy("l_returnflag").agg(F.round(udfs.weighted_price("l_extendedprice", "l_quantity"), 3).alias("price"))


@_query("select o_orderkey, k::int as months, round(o_totalprice * (4 - k) / 4, 4) as remaining from orders, range(1, 5) t(k)")
@_python
def udtf_expand(spark, sf_dir):
    name = "starpass_instalments"
    spark.udtf.register(name, udfs.Instalments)
    orders(spark, sf_dir).createOrReplaceTempView("starpass_orders")
    return spark.sql(f"select o_orderkey, months, round(remaining, 4) as remaining from starpass_orders, lateral {name}(o_totalprice, 4)")


def _doubled(batches):
    for b in batches:
        yield pa.RecordBatch.from_arrays([b.column(0), pa.array([None if x is None else 2 * x for x in b.column(1).to_pylist()], pa.int32())], ["p_partkey", "twice"])


def _doubled_frames(frames):
    for f in frames:
        yield f.assign(twice=(2 * f["p_size"]).astype("int32"))[["p_partkey", "twice"]]


def _largest(rows: pa.Table) -> pa.Table:
    top = rows.sort_by([("p_size", "descending"), ("p_partkey", "ascending")]).slice(0, 1)
    return top.select(["p_brand", "p_partkey"])


@_query("select p_partkey, (2 * p_size)::int as twice from part")
@_python
def map_in_arrow(spark, sf_dir):
    return part(spark, sf_dir).select("p_partkey", "p_size").mapInArrow(_doubled, "p_partkey long, twice int")


@_query("select p_partkey, (2 * p_size)::int as twice from part")
@_python
def map_in_pandas(spark, sf_dir):
    return part(spark, sf_dir).select("p_partkey", "p_size").mapInPandas(_doubled_frames, "p_partkey long, twice int")


@_query("select p_brand, p_partkey from (select *, row_number() over (partition by p_brand order by p_size desc, p_partkey) as rn from part) where rn = 1")
@_python
def apply_in_arrow(spark, sf_dir):
    return part(spark, sf_dir).select("p_brand", "p_partkey", "p_size").groupBy("p_brand").applyInArrow(_largest, "p_brand string, p_partkey long")


def queries() -> dict[str, Query]:
    return {k: q for k, (q, _) in _found.items()}


def oracle_sql() -> dict[str, str]:
    return {k: s for k, (_, s) in _found.items() if s}
