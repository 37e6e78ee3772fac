"""Measures follow the given tables: small tables with counts worked out by hand."""

from __future__ import annotations

import datetime as dt

import pytest

from starpass.plans import measures as m
from starpass.schemas import schema_of
from starpass.workloads import registry
from starpass.workloads.flights import FLIGHTS

QUERIES = registry.queries()


@pytest.fixture
def write(spark, tmp_path):
    """A function that writes one table into a new data directory and names the directory."""

    def add(name: str, rows: list[tuple]) -> str:
        spark.createDataFrame(rows, schema_of(name)).coalesce(1).write.parquet(f"{tmp_path}/{name}.parquet")
        return str(tmp_path)

    return add


def rows(df):
    return sorted(tuple(r) for r in df.collect())


def order(key: int, *day: int, hour: int = 0) -> tuple:
    return (key, 1, "O", 10.0, dt.datetime(*day, hour) if day else None, "1-URGENT")


def test_days_are_those_of_the_orders(spark, write):
    where = write("orders", [order(1, 1998, 2, 4), order(2, 1998, 2, 5), order(3, 1998, 2, 5, hour=23), order(4, 1998, 2, 11), order(5, 2003, 1, 1), order(6)])
    assert rows(QUERIES["m_dim_table_rows_q1_3"](spark, where)) == [("date", 4, 2, 0)]


def test_no_orders_no_days(spark, write):
    assert rows(QUERIES["m_dim_table_rows_q1_3"](spark, write("orders", []))) == [("date", 0, 0, 0)]


def test_memory_needs_follow_the_tables(spark, write):
    write("region", [(0, "ASIA")]), write("nation", [(0, "N", 0)])
    write("customer", [(1, "é", 0, 1.0, "AB"), (2, None, 0, 1.0, None)])  # 8 + 2 + 3 + 1 + 4 + 2 and 8 + 0 + 3 + 1 + 4 + 0 bytes
    write("supplier", [(1, "S", 0, 1.0)]), write("part", [(1, "name", "B", "T", 5, 1.0)])  # 8 + 1 + 3 + 1 + 4; 8 + 4 + 1 + 1 + 3 + 4
    where = write("orders", [order(1, 1998, 2, 4), order(2, 1998, 2, 4)])  # 8 ints, a date and Feb1998
    got = {r[:3]: r[3:] for r in rows(QUERIES["m_memory_model"](spark, where))}
    sizes = {"q1_1": [43], "q2_1": [43, 21, 17], "q3_1": [36, 17, 43], "q4_1": [43, 36, 17, 21]}
    assert got == {(k, s, one): (m.node_memory(v, 6, s, bool(one)), 1) for k, v in sizes.items() for s in ("node", "task") for one in (0, 1)}


def test_memory_needs_and_a_small_node(spark):
    sizes, uses = spark.createDataFrame([("a", 60), ("b", 40)], "table string, bytes long"), spark.createDataFrame([("q", "a"), ("q", "b")], "query string, table string")
    got = rows(m.memory_needs(sizes, uses, 6, 100))
    assert got == sorted(("q", s, int(one), m.node_memory([60, 40], 6, s, one), int(m.predict_memory([60, 40], slots=6, memory=100, sharing=s, one_at_a_time=one))) for s in ("node", "task") for one in (False, True))
    assert {r[4] for r in got} == {0, 1}


def item(key: int, *, price: float | None = 10.0, supplier: int | None = 1) -> tuple:
    return (key, 1, supplier, 1, 5.0, price, 0.05, 0.02, "N", "O", dt.datetime(1998, 3, 1))


def test_required_columns_count_their_values(spark, write):
    write("part", [(1, "name", "B", "T", 5, 1.0)]), write("orders", [order(1, 1998, 2, 4), order(2)])
    where = write("lineitem", [item(1), item(1, price=None), item(2, supplier=None), item(3)])  # the last has no order
    # flight 1: price and day are missing once each; 2 and 3: day, supplier, revenue; 4: the same, of six columns
    want = {"q1": (4, 10), "q2": (4, 9), "q3": (4, 9), "q4": (6, 15)}
    assert rows(QUERIES["m_required_columns"](spark, where)) == sorted((k, *want[k[:2]]) for k in FLIGHTS)


def test_scaleout_follows_the_rows(spark, write):
    write("region", [(1, "AMERICA"), (2, "ASIA")]), write("nation", [(0, "N", 1), (1, "M", 2)]), write("customer", [(1, "C", 0, 1.0, "AB")])
    write("supplier", [(1, "S", 0, 1.0), (2, "T", 1, 1.0)]), write("part", [(1, "name", "Brand#12", "T", 5, 1.0), (2, "other", "Brand#13", "T", 5, 1.0)])
    write("events", []), write("orders", [order(1, 1998, 2, 4), order(2, 1999, 2, 4), order(3, 2010, 1, 1)])
    where = write("lineitem", [item(1), item(1, supplier=2), item(2), item(3), (1, 2, 1, 1, 5.0, 1.0, 0.05, 0.02, "N", "O", dt.datetime(1998, 3, 1))])
    # tables: 2,557 days, a part, a supplier; probes: 5 of days, 4 of parts, 3 of suppliers; groups: two years of one brand
    assert rows(QUERIES["m_scaleout_model"](spark, where)) == [(n, m.scaleout_time(2559, 12, 2, n)) for n in (8, 16, 40, 80)]


def test_loads_follow_the_rows(spark, write):
    write("part", [(1, "name", "B", "T", 5, 1.0)])
    keys = (0, 8, 48, 4887, 3)  # tasks 0, 8, 48, 0, 3; workers 0, 8, 0, 0, 3; nodes 0, 0, 0, 0, 3
    write("orders", [order(k, 1998, 2, 4) for k in keys])
    where = write("lineitem", [item(k) for k in (*keys, 0)])
    assert rows(QUERIES["m_table_loads"](spark, where)) == [("node", 6), ("task", 12), ("worker", 9)]


def test_loads_of_a_busy_cluster_are_the_formulas(spark):
    got = dict(rows(m.dealt_loads(spark.range(100), "id", dims=3, nodes=2, slots=3, tasks=24)))
    assert got == {s: m.table_loads(s, dims=3, nodes=2, slots=3, tasks=24) for s in ("node", "worker", "task")}
