"""SQL recogniser, snapshots, storage, scheduling."""

from __future__ import annotations

import pytest
from conftest import SMALL

from starpass import catalog
from starpass.operators.star_join import star_join
from starpass.plans import measures as m
from starpass.plans.scheduling import executor_layout, star_resource_profile, with_pool
from starpass.schemas import assert_schema, schema_of, table
from starpass.session import scratch_path
from starpass.sources import snapshots, storage
from starpass.sources.sqlfront import NotAStar, parse_star, star_sql
from starpass.workloads.flights import FLIGHTS


@pytest.mark.parametrize("name", sorted(FLIGHTS))
def test_sql_round_trip(spark, name):
    schema, q = catalog.star(spark, SMALL), FLIGHTS[name]
    back = parse_star(q.to_sql(), schema)
    assert {(d.label, d.fact_fk, d.dim_pk, frozenset(d.aux)) for d in back.dims} == {(d.label, d.fact_fk, d.dim_pk, frozenset(d.aux)) for d in q.dims}
    assert back.group_by == q.group_by and back.order_by == q.order_by and len(back.measures) == 1
    assert m.result_diff(star_join(schema, q), star_join(schema, back)).count() == 0


def test_sql_joins_roles_and_limits(spark):
    schema = catalog.star(spark, SMALL)
    text = """select o.d_year, s.d_year, sum(lo_revenue) as revenue from lineorder join date as o on lo_orderdate = o.d_datekey
      inner join date s on lineorder.lo_shipdate = s.d_datekey where o.d_year in (1996, 1997) and (s.d_year = 1997 or s.d_year = 1998)
      and lo_quantity between 1 and 40 group by o.d_year, s.d_year having revenue > 0 order by revenue desc limit 2"""
    q = parse_star(text, schema)
    assert q.group_by == ("o_d_year", "s_d_year") and q.limit == 2 and q.fact_predicate == "(lo_quantity between 1 and 40)" and len(q.dims) == 2
    assert star_sql(spark, text, schema).count() == 2


@pytest.mark.parametrize(
    "text",
    [
        "select 1", "select sum(lo_revenue) as r from lineorder, date", "select sum(lo_revenue) as r from lineorder left join date on lo_orderdate = d_datekey",
        "select sum(lo_revenue) as r from lineorder, date where lo_orderdate = d_datekey and d_year = lo_quantity and d_month > lo_quantity", "select sum(d_year) as r from lineorder, date where lo_orderdate = d_datekey",
        "select lo_tax, sum(lo_revenue) as r from lineorder", "with x as (select 1) select * from x", "select sum(a) as r from nothing", "select count(*) as n from date",
    ],
)
def test_sql_refuses_other_texts(spark, text):
    with pytest.raises(NotAStar):
        parse_star(text, catalog.star(spark, SMALL))


def test_snapshots(spark):
    root = scratch_path(spark, "test-snapshots")
    base = spark.createDataFrame([(1, "a"), (2, "b"), (3, "c")], "k int, v string")
    assert snapshots.publish_snapshot(base, root, "t") == 1
    pinned = snapshots.read_snapshot(spark, root, "t")
    changed = snapshots.apply_changes(pinned, "k", spark.createDataFrame([(2, "B"), (4, "d")], "k int, v string"), spark.createDataFrame([(3,)], "k int"))
    assert snapshots.publish_snapshot(changed, root, "t") == 2
    assert sorted(map(tuple, pinned.collect())) == [(1, "a"), (2, "b"), (3, "c")]
    assert sorted(map(tuple, snapshots.read_snapshot(spark, root, "t").collect())) == [(1, "a"), (2, "B"), (4, "d")]
    base.write.parquet(f"{root}/t/data-crashed")  # written, never published
    assert snapshots.versions(spark, root, "t") == [1, 2]
    with pytest.raises(ValueError):
        snapshots.read_snapshot(spark, root, "t", 7)


def test_column_files_keep_the_bag(spark):
    path, df = scratch_path(spark, "test-columns"), table(spark, SMALL, "lineitem").select("l_orderkey", "l_linenumber", "l_returnflag")
    storage.write_column_files(df, path)
    back = storage.read_column_files(spark, path, df.schema, df.columns)
    assert m.result_diff(df, back).count() == 0


@pytest.mark.parametrize("fmt", ["csv", "json", "orc"])
def test_row_formats_round_trip(spark, fmt):
    path = scratch_path(spark, "test-rows")
    df = spark.createDataFrame([(1, "a,b\"c", None), (2, "", 2.5), (3, None, 0.1)], "k int, s string, x double")
    storage.write_rows(df, path, fmt)
    assert m.result_diff(df, storage.read_rows(spark, path, df.schema, fmt)).count() == 0


def test_schemas(spark):
    for name in ("lineitem", "events", "embeddings"):
        assert_schema(spark.read.parquet(f"{SMALL}/{name}.parquet"), schema_of(name))
    with pytest.raises(ValueError):
        assert_schema(table(spark, SMALL, "nation"), schema_of("region"))


def test_scheduling(spark):
    layout = executor_layout(8, 16, 64_000)
    assert layout["instances"] == 8 and layout["slots"] == 128 and layout["memory_mb"] + layout["overhead_mb"] <= 64_000
    profile = star_resource_profile(16, 40_000, whole_node=True)
    assert profile.taskResources["cpus"].amount == 16.0
    with with_pool(spark, "star"):
        assert spark.sparkContext.getLocalProperty("spark.scheduler.pool") == "star"
    assert spark.sparkContext.getLocalProperty("spark.scheduler.pool") is None
