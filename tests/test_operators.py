"""Joins beyond equality against brute force."""

from __future__ import annotations

import datetime as dt

from starpass.operators import joins


def rows(df):
    return sorted(tuple(r) for r in df.collect())


def test_salted(spark):
    left = spark.createDataFrame([(0, i) for i in range(50)] + [(1, 99), (None, 5)], "k int, v int")
    right = spark.createDataFrame([(0, "a"), (0, "b"), (1, "c")], "k int, w string")
    assert rows(joins.salted_join(left, right, "k", 7)) == rows(left.join(right, "k"))


def test_range(spark):
    points = spark.createDataFrame([(x / 4,) for x in range(-20, 60)], "x double")
    bands = spark.createDataFrame([(-3.0, 0.0), (0.0, 0.5), (1.0, 9.75), (2.0, 2.0)], "lo double, hi double")
    want = sorted((x / 4, lo, hi) for x in range(-20, 60) for lo, hi in ((-3.0, 0.0), (0.0, 0.5), (1.0, 9.75)) if lo <= x / 4 < hi)
    assert rows(joins.range_join(points, "x", bands, "lo", "hi", 1.0)) == want


def test_interval_and_asof(spark):
    t0 = dt.datetime(2024, 1, 1)
    left = [(1, t0 + dt.timedelta(seconds=s)) for s in (0, 59, 60, 300)] + [(2, t0)]
    right = [(1, t0 + dt.timedelta(seconds=s), s) for s in (0, 60, 125, 240)]
    a = spark.createDataFrame(left, "u int, t timestamp")
    b = spark.createDataFrame(right, "u int, s timestamp, v int")
    got = sorted((r["t"], r["v"]) for r in joins.interval_join(a, b, ["u"], "t", "s", 60).collect())
    assert got == sorted((t, v) for u, t in left for w, s, v in right if u == w and abs((t - s).total_seconds()) <= 60)
    last = {(r["u"], r["t"]): r["asof_v"] for r in joins.asof_join(a, b, ["u"], "t", "s", ["v"]).collect()}
    assert last == {(u, t): max((v for w, s, v in right if w == u and s <= t), default=None) for u, t in left}
