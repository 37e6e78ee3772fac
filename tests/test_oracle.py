"""Every query of the registry against its SQL, on the smallest tables; a part of them on the next larger ones."""

from __future__ import annotations

import duckdb
import pytest
from conftest import MEDIUM, SMALL

from starpass.schemas import TABLES
from starpass.workloads import registry
from starpass.workloads.flights import FLIGHTS

QUERIES, SQL = registry.queries(), registry.oracle_sql()


def plain(v):
    if isinstance(v, float):
        return round(v, 6)
    return tuple(map(plain, v)) if isinstance(v, list) else v


def oracle_rows(sf_dir: str, sql: str) -> tuple[list[str], list[tuple]]:
    con = duckdb.connect()
    con.sql("set timezone = 'UTC'")
    for t in TABLES:
        con.sql(f"create view {t} as select * from '{sf_dir}/{t}.parquet'")
    rel = con.sql(sql)
    names = sorted(rel.columns)
    at = [rel.columns.index(c) for c in names]
    return names, sorted((tuple(plain(r[i]) for i in at) for r in rel.fetchall()), key=str)


def spark_rows(df) -> tuple[list[str], list[tuple]]:
    names = sorted(df.columns)
    return names, sorted((tuple(plain(r[c]) for c in names) for r in df.collect()), key=str)


@pytest.mark.parametrize("name", sorted(SQL))
def test_small(spark, name):
    assert spark_rows(QUERIES[name](spark, SMALL)) == oracle_rows(SMALL, SQL[name])


@pytest.mark.parametrize("name", sorted(FLIGHTS))
def test_flights(spark, name):
    names, rows = spark_rows(QUERIES[name](spark, MEDIUM))
    assert (names, rows) == oracle_rows(MEDIUM, SQL[name])
    assert rows


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(SQL)))
def test_rows_only(spark, name):
    assert QUERIES[name](spark, SMALL).columns
