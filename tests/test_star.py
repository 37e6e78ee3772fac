"""Hand-worked stars, equality of all strategies, plan shapes, and the planner's choices."""

from __future__ import annotations

from dataclasses import replace

import pytest
from conftest import MEDIUM
from hypothesis import HealthCheck, given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from starpass import catalog
from starpass.functions import dims
from starpass.model import DimUse, Measure, StarQuery, StarSchema, identifiers, required_columns
from starpass.operators.baselines import master_broadcast_plan, repartition_plan, tagged_union_join, tagged_union_plan
from starpass.operators.staged import first_then_rest, one_by_one, repartition_dim, staged_star_join
from starpass.operators.star_join import probe, scan_fact, star_join
from starpass.operators.vector_probe import DimCache, ProbeTable, late_materialize, pack_table, vector_star_join
from starpass.plans import measures as m
from starpass.plans.ablation import read_all_columns
from starpass.plans.planner import DimStats, analyze, choose_probe_order, estimate, pack_passes, plan_strategy
from starpass.sources.scan import packed_scan, task_count
from starpass.workloads.flights import FLIGHTS


def tiny(spark) -> tuple[StarSchema, StarQuery]:
    """Six fact rows: one misses each dimension, one key is null."""
    fact = spark.createDataFrame([(1, 10, 100, 5), (1, 10, 100, 5), (2, 11, 101, 7), (9, 10, 100, 11), (1, 99, 100, 13), (None, 10, 101, 17)], "a bigint, b bigint, c bigint, v bigint")
    a = spark.createDataFrame([(1, "x"), (2, "y")], "ak bigint, an string")
    b = spark.createDataFrame([(10, "p"), (11, "q"), (12, "q")], "bk bigint, bn string")
    c = spark.createDataFrame([(100, "m"), (101, "n")], "ck bigint, cn string")
    q = StarQuery("f", (DimUse("a", "a", "ak", None, ("an",)), DimUse("b", "b", "bk"), DimUse("c", "c", "ck", "cn = 'm' or cn = 'n'", ("cn",))), (Measure("sum", "v", "total"), Measure("count", "v", "n", "bigint")), ("an", "cn"))
    return StarSchema({"f": fact}, {"a": a, "b": b, "c": c}, frozenset({"a", "b", "c"})), q


def rows(df):
    return sorted(tuple(r) for r in df.collect())


def strategies(schema, q):
    return {
        "single": lambda: star_join(schema, q), "given": lambda: star_join(schema, q, order="given"), "semi_off": lambda: star_join(schema, q, semi=False), "late_flags": lambda: star_join(schema, q, early_out=False),
        "combiner_off": lambda: star_join(schema, q, combine=False), "staged": lambda: staged_star_join(schema, q, one_by_one(schema, q)), "first_rest": lambda: staged_star_join(schema, q, first_then_rest(schema, q)),
        "merge": lambda: repartition_dim(schema, q, q.dims[0].label), "tagged": lambda: tagged_union_plan(schema, q), "repartition": lambda: repartition_plan(schema, q), "master": lambda: master_broadcast_plan(schema, q),
        "vector_node": lambda: vector_star_join(schema, q), "vector_worker": lambda: vector_star_join(schema, q, sharing="worker"), "vector_task": lambda: vector_star_join(schema, q, sharing="task"),
        "vector_late": lambda: vector_star_join(schema, q, late=True), "block_1": lambda: vector_star_join(schema, q, block_rows=1), "block_7": lambda: vector_star_join(schema, q, block_rows=7),
    }


def test_tiny_by_hand(spark):
    schema, q = tiny(spark)
    assert rows(star_join(schema, q)) == [("x", "m", 10.0, 2), ("y", "n", 7.0, 1)]
    counts = sorted(tuple(r) for r in m.probe_counts(schema, q).collect())
    assert counts == [(0, "a", 6, 6, 4), (1, "b", 4, 6, 3), (2, "c", 3, 6, 3)]
    assert [r["rows"] for r in m.intermediate_rows(schema, q).orderBy("stage").collect()] == [4, 3, 3]
    assert {r["dim"]: r["sigma"] for r in m.selectivity(schema, q).collect()} == {"a": round(4 / 6, 9), "b": round(5 / 6, 9), "c": 1.0, "all": 0.5}


def test_strategies_agree_tiny(spark):
    schema, q = tiny(spark)
    sums_only = StarQuery(q.fact, q.dims, q.measures[:1], q.group_by)
    want = rows(star_join(schema, sums_only))
    for name, run in strategies(schema, sums_only).items():
        assert rows(run()) == want, name


@pytest.mark.parametrize("name", ["q1_2", "q2_3", "q3_2", "q4_3"])
def test_strategies_agree(spark, name):
    schema, q = catalog.star(spark, MEDIUM), FLIGHTS[name]
    base = star_join(schema, q)
    assert base.count()
    for label, run in strategies(schema, q).items():
        assert m.result_diff(base, run()).count() == 0, label
    assert m.result_diff(base, late_materialize(schema, q)).count() == 0


def test_edges(spark):
    schema, q = tiny(spark)
    none = StarSchema({"f": schema.facts["f"].where("false")}, schema.dims, schema.unique)
    assert rows(star_join(none, q)) == []
    total = StarQuery("f", q.dims, q.measures)
    assert rows(star_join(none, total)) == [(None, 0)]
    assert rows(vector_star_join(none, StarQuery("f", q.dims, q.measures[:1]))) == [(None,)]
    empty_dim = StarSchema(schema.facts, schema.dims | {"b": schema.dims["b"].where("false")}, schema.unique)
    assert rows(star_join(empty_dim, q)) == []
    assert rows(vector_star_join(empty_dim, StarQuery(q.fact, q.dims, q.measures[:1], q.group_by))) == []
    twice = schema.dims["b"].unionAll(schema.dims["b"])
    doubled = StarSchema(schema.facts, schema.dims | {"b": twice}, frozenset({"a", "c"}))
    assert rows(star_join(doubled, q)) == [("x", "m", 20.0, 4), ("y", "n", 14.0, 2)]
    with pytest.raises(ValueError):
        vector_star_join(doubled, StarQuery(q.fact, q.dims, q.measures[:1], q.group_by))


def test_bad_queries_are_refused(spark):
    schema, q = tiny(spark)
    for bad in (StarQuery("g", q.dims, q.measures), StarQuery("f", (DimUse("z", "a", "ak"),), q.measures), StarQuery("f", q.dims, q.measures, ("nope",)), StarQuery("f", (q.dims[0], q.dims[0]), q.measures), StarQuery("f", (DimUse("a", "a", "no"),), q.measures)):
        with pytest.raises(ValueError):
            analyze(schema, bad)


def test_identifiers_and_columns():
    assert identifiers("a = 'b c' and d > 1") == ["a", "and", "d"]
    q = FLIGHTS["q4_1"]
    assert required_columns(q, ["lo_tax", "lo_custkey", "lo_revenue", "lo_supplycost", "lo_partkey"]) == ["lo_custkey", "lo_revenue", "lo_supplycost", "lo_partkey"]


def test_order_and_limit_are_the_querys(spark):
    schema, q = tiny(spark)
    whole = [tuple(r) for r in star_join(schema, replace(q, order_by=(("total", False), ("an", True)))).collect()]
    assert whole == sorted(whole, key=lambda r: (-r[2], r[0])) and len(whole) > 1
    assert [tuple(r) for r in star_join(schema, replace(q, order_by=(("total", False), ("an", True)), limit=1)).collect()] == whole[:1]
    for sort in ("single", "range", None):
        assert star_join(schema, replace(q, limit=1), sort=sort).count() == 1


@pytest.mark.parametrize("name", sorted(FLIGHTS))
def test_plan_shape(spark, name):
    schema, q = catalog.star(spark, MEDIUM), FLIGHTS[name]
    df = star_join(schema, q, sort=None)
    shape = m.plan_shape(df)
    assert shape["Exchange"] == 1 and shape["SortMergeJoin"] == 0
    assert m.plan_shape(star_join(schema, q))["Exchange"] == 1 + bool(q.order_by)  # the groups, once summed, go to the task that sorts them
    assert m.scanned_columns(df, "lineorder") == (6 if name.startswith("q4") else 4) == len(required_columns(q, schema.facts["lineorder"].columns))
    if not any(u.name in ("customer", "supplier") for u in q.dims):
        assert shape["BroadcastHashJoin"] == len(q.dims)


def test_contrasts_show_in_plans(spark):
    schema, q = catalog.star(spark, MEDIUM), FLIGHTS["q2_1"]
    assert m.plan_shape(repartition_plan(schema, q, write=False))["SortMergeJoin"] == 3
    wide = StarSchema({"lineorder": read_all_columns(schema.facts["lineorder"])}, schema.dims, schema.unique, "w", schema.stats)
    assert m.scanned_columns(star_join(wide, q), "lineorder") == len(schema.facts["lineorder"].columns)
    assert "LeftSemi" in m.plan_text(star_join(schema, q)) and "LeftSemi" not in m.plan_text(star_join(schema, q, semi=False))


def test_measures_hold_together(spark):
    schema = catalog.star(spark, MEDIUM)
    fact = schema.facts["lineorder"].count()
    for name in ("q2_1", "q3_3", "q4_2"):
        q = FLIGHTS[name]
        counts = m.probe_counts(schema, q).orderBy("position").collect()
        assert counts[0]["probes"] == fact and all(r["probes_without"] == fact for r in counts)
        assert all(a["survivors"] == b["probes"] for a, b in zip(counts, counts[1:], strict=False))
        star_rows = probe(scan_fact(schema, q), schema, q, [u.label for u in q.dims]).count()
        assert counts[-1]["survivors"] == star_rows == m.intermediate_rows(schema, q).agg(F.min_by("rows", -F.col("stage"))).first()[0]
        costs = m.PlanCosts(fact, tuple(r["survivors"] for r in counts), (1,) * len(counts), (1,) * len(counts))
        assert costs.probes() == sum(r["probes"] for r in counts)
        assert costs.intermediate("single") == 0 < costs.intermediate("first_then_rest") <= costs.intermediate("one_at_a_time")
        assert m.estimate_error(schema, q, fact, star_rows) < 4
    for r in m.combiner_rows(schema, {k: FLIGHTS[k] for k in ("q2_1", "q3_1")}).collect():
        assert r["with_combiner"] <= r["without"]


def test_paper_arithmetic():
    assert round(m.speedup([15142], [215])["mean"], 1) == 70.4
    assert round(m.speedup([15142], [215], subtract=192)["mean"], 1) == 69.5
    assert round(4887 * 25 / 48) == 2545
    supplier = 500_000_000
    assert m.node_memory([supplier], 6, "task") == 3_000_000_000 and m.node_memory([supplier], 6, "node") == supplier
    assert m.table_loads("task", dims=1, nodes=8, slots=6, tasks=4887) == 4887 and m.table_loads("node", dims=3, nodes=8, slots=6, tasks=4887) == 24
    assert m.splits_per_node(4800, 40) == m.splits_per_node(4800, 8) / 5
    times = [m.scaleout_time(27, 1312, 10, n) for n in (8, 40, 80)]
    assert times == sorted(times, reverse=True) and m.break_even_nodes(27, 1312) == 1312 / 27
    customer = 2_800_000_000
    assert not m.predict_memory([customer], slots=6, memory=16_000_000_000, sharing="task", one_at_a_time=True) and m.predict_memory([customer], slots=6, memory=16_000_000_000, sharing="node")


def stats(sizes: dict[str, int]) -> dict[str, DimStats]:
    return {k: DimStats(k, 100, 10 * (i + 1), v) for i, (k, v) in enumerate(sizes.items())}


def test_strategies_by_budget():
    sizes = stats({"a": 10, "b": 20, "c": 30})
    assert plan_strategy(sizes, 100).single_pass
    assert sorted(map(sorted, plan_strategy(sizes, 40).passes)) == [["a", "c"], ["b"]]
    assert sorted(map(sorted, plan_strategy(sizes, 30).passes)) == [["a", "b"], ["c"]]
    over = plan_strategy(sizes, 25)
    assert over.repartition == ("c",) and sorted(map(sorted, over.passes)) == [["a"], ["b"]]


@given(st.dictionaries(st.text("abcdefgh", min_size=1, max_size=2), st.integers(1, 50), min_size=1, max_size=8), st.integers(50, 200))
@settings(max_examples=60, deadline=None)
def test_packings_respect_the_budget(sizes, budget):
    packs = pack_passes(sizes, {}, budget)
    assert sorted(x for p in packs for x in p) == sorted(sizes)
    assert all(sum(sizes[x] for x in p) <= budget for p in packs)


def test_probe_orders():
    some = {"a": DimStats("a", 10, 10, 5), "b": DimStats("b", 100, 1, 50), "c": DimStats("c", 10, 5, 1)}
    assert choose_probe_order(some) == ["b", "c", "a"]
    assert choose_probe_order(some, "smallest_table") == ["c", "a", "b"] and choose_probe_order(some, "given") == ["a", "b", "c"]


def test_small_budget_goes_in_passes(spark):
    schema, q = catalog.star(spark, MEDIUM), FLIGHTS["q3_1"]
    sizes = {k: s.bytes for k, s in estimate(schema, q).items()}
    out = star_join(schema, q, budget=max(sizes.values()), table_budget=max(sizes.values()))
    assert m.result_diff(star_join(schema, q), out).count() == 0
    merged = star_join(schema, q, budget=max(sizes.values()) - 1)
    assert m.result_diff(star_join(schema, q), merged).count() == 0


@given(st.lists(st.integers(-50, 50), unique=True, max_size=40), st.lists(st.integers(-60, 60), max_size=40), st.sampled_from([1, 10**9]))
@settings(max_examples=80, deadline=None, suppress_health_check=[HealthCheck.too_slow])
def test_probe_table_finds_keys(keys, wanted, spread):
    import numpy as np
    import pyarrow as pa

    keys = sorted(k * spread for k in keys)
    table = ProbeTable.of(pack_table(pa.table({"key": pa.array(keys, pa.int64()), "v": pa.array([str(k) for k in keys], pa.string())})))
    at = table.find(np.array([w * spread for w in wanted], np.int64))
    found = [table.values[0][table.codes[0][i]].as_py() if i >= 0 else None for i in at.tolist()]
    assert found == [str(w * spread) if w * spread in keys else None for w in wanted]


def test_cache_keys_differ_by_predicate(spark):
    from starpass.operators.vector_probe import master_tables

    schema, q = tiny(spark)
    other = StarQuery(q.fact, (q.dims[0], q.dims[1], DimUse("c", "c", "ck", "cn = 'm'", ("cn",))), q.measures, q.group_by)
    a, b = (master_tables(schema, x, ["c"])[0][0] for x in (q, other))
    assert a != b
    DimCache.held.clear()
    key, data = master_tables(schema, q, ["c"])[0]
    before = DimCache.builds
    first, again = DimCache.get(key, data, "worker"), DimCache.get(key, data, "worker")
    assert first is again and DimCache.builds == before + 1


def test_replica_is_made_again(tmp_path):
    from starpass.sources.replica import ensure_local_replica

    path = ensure_local_replica("k", b"abc", tmp_path)
    path.unlink()
    assert ensure_local_replica("k", b"abc", tmp_path).read_bytes() == b"abc"
    path.write_bytes(b"ab")  # a torn copy
    assert ensure_local_replica("k", b"abc", tmp_path).read_bytes() == b"abc"


def test_keys_are_unique_and_views_whole(spark):
    schema = catalog.star(spark, MEDIUM)
    for name, pk in (("date", "d_datekey"), ("customer", "c_custkey"), ("supplier", "s_suppkey"), ("part", "p_partkey")):
        assert schema.dims[name].count() == schema.dims[name].select(pk).distinct().count()
    assert dims.date_dim(spark).count() == 2557 and schema.facts["lineorder"].count() == 60_000


def test_splits(spark):
    schema = catalog.star(spark, MEDIUM)
    path = catalog.lineorder_path(spark, MEDIUM)
    fact = spark.read.schema(schema.facts["lineorder"].schema).parquet(path)
    one = packed_scan(spark, fact, path, 1)
    assert task_count(packed_scan(spark, fact, path, 2)) <= task_count(one)


def test_tagged_union_keeps_bags(spark):
    left = spark.createDataFrame([(1, "a"), (1, "a"), (2, "b"), (None, "c")], "k int, x string")
    right = spark.createDataFrame([(1, "p"), (1, "q"), (3, "r")], "k int, y string")
    assert rows(tagged_union_join(left, right, "k")) == rows(left.join(right, "k"))


def test_failed_task_runs_again(spark, tmp_path):
    mark = str(tmp_path / "failed")

    def once(batches):
        import os

        for b in batches:
            if not os.path.exists(mark):
                open(mark, "w").close()
                raise RuntimeError("first attempt")
            yield b

    schema, q = tiny(spark)
    flaky = StarSchema({"f": schema.facts["f"].coalesce(1).mapInArrow(once, schema.facts["f"].schema)}, schema.dims, schema.unique)
    assert rows(star_join(flaky, q)) == [("x", "m", 10.0, 2), ("y", "n", 7.0, 1)]
