"""Every plan, baseline, ablation and measure over the workload; an algorithm's oracle is the plain SQL of its query."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from starpass import catalog
from starpass.functions import dims
from starpass.model import StarQuery, StarSchema
from starpass.operators.baselines import master_broadcast_plan, repartition_plan, tagged_union_plan
from starpass.operators.staged import first_then_rest, one_by_one, repartition_dim, staged_star_join
from starpass.operators.star_join import star_join
from starpass.operators.vector_probe import late_materialize, vector_star_join
from starpass.plans import measures as m
from starpass.plans.ablation import ablate
from starpass.plans.planner import estimate, plan_strategy
from starpass.schemas import TABLES, table
from starpass.sources.scan import block_scan, packed_scan
from starpass.workloads.flights import FLIGHT_SQL, FLIGHTS, GROUPED, GROUPED_SQL, ORDER_VIEWS_SQL, VIEWS_SQL

Query = Callable[[SparkSession, str], DataFrame]
#: One query of each flight.
LEADERS = ("q1_1", "q2_1", "q3_1", "q4_1")


def _on(plan: Callable[[StarSchema, StarQuery], DataFrame], q: StarQuery) -> Query:
    return lambda spark, sf_dir: plan(catalog.star(spark, sf_dir), q)


def _off(q: StarQuery, feature: str) -> Query:
    return lambda spark, sf_dir: ablate(spark, lambda s: catalog.star(s, sf_dir), q, feature)


def packed(schema: StarSchema, q: StarQuery) -> DataFrame:
    """Passes under a budget of six tenths of all tables, but never below the largest."""
    stats = estimate(schema, q)
    sizes = [s.bytes for s in stats.values()]
    return staged_star_join(schema, q, plan_strategy(stats, max(max(sizes), int(0.6 * sum(sizes)))))


def normalized(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Query 3.1 from line items: supplier in the scan, orders (as large as a fact) by repartition, then customer and date through orders."""
    items, orders = table(spark, sf_dir, "lineitem"), table(spark, sf_dir, "orders")
    supplier = dims.supplier_dim(spark, sf_dir).where("s_region = 'ASIA'").select("s_suppkey", "s_nation")
    customer = dims.customer_dim(spark, sf_dir).where("c_region = 'ASIA'").select("c_custkey", "c_nation")
    days = dims.date_dim(spark).where("d_year between 1995 and 2000").select("d_datekey", "d_year")
    # The planner's budget bounds what is broadcast: here whole dimension tables of the star, checked as for any query.
    schema = catalog.star(spark, sf_dir)
    sizes = estimate(schema, FLIGHTS["q3_1"])
    if not plan_strategy(sizes).single_pass:
        return star_join(schema, FLIGHTS["q3_1"])
    kept = items.join(F.broadcast(supplier), items.l_suppkey == supplier.s_suppkey).select("l_orderkey", "l_extendedprice", "l_discount", "s_nation")
    joined = kept.join(orders.select("o_orderkey", "o_custkey", "o_orderdate").hint("merge"), kept.l_orderkey == orders.o_orderkey)
    joined = joined.join(F.broadcast(customer), F.col("o_custkey") == customer.c_custkey).join(F.broadcast(days), dims.date_key("o_orderdate") == days.d_datekey)
    price = F.col("l_extendedprice").cast("decimal(12,2)")
    revenue = (price * (100 - F.round(F.col("l_discount") * 100).cast("int")) * F.lit("0.01").cast("decimal(2,2)")).cast("decimal(18,4)")
    return joined.groupBy("c_nation", "s_nation", "d_year").agg(F.sum(revenue).cast("double").alias("revenue"))


def _by_blocks(n: int) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        schema = catalog.star(spark, sf_dir)
        fact = block_scan(spark, schema.facts["lineorder"], catalog.lineorder_path(spark, sf_dir), n)
        inner = catalog.star(fact.sparkSession, sf_dir)
        return vector_star_join(inner, FLIGHTS["q2_1"], block_rows=n, fact=fact)

    return run


def _by_splits(k: int) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        schema = catalog.star(spark, sf_dir)
        fact = packed_scan(spark, schema.facts["lineorder"], catalog.lineorder_path(spark, sf_dir), k)
        return star_join(StarSchema({"lineorder": fact}, catalog.star(fact.sparkSession, sf_dir).dims, schema.unique, schema.snapshot, schema.stats), FLIGHTS["q2_1"])

    return run


def _one_reader(spark: SparkSession, sf_dir: str) -> DataFrame:
    schema = catalog.star(spark, sf_dir)
    fact = packed_scan(spark, schema.facts["lineorder"], catalog.lineorder_path(spark, sf_dir), 1, readers=1)
    return star_join(StarSchema({"lineorder": fact}, catalog.star(fact.sparkSession, sf_dir).dims, schema.unique, schema.snapshot, schema.stats), FLIGHTS["q2_1"])


# -- measures

#: The paper's cluster A.
NODES, SLOTS, NODE_MEMORY, TASKS = 8, 6, 16_000_000_000, 4_887


def order_days_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows of query 1.3's only dimension, which the star generates: here the days on which there are orders."""
    return m.dim_table_rows(StarSchema({}, {"date": dims.order_days(spark, sf_dir)}), FLIGHTS["q1_3"])


def required_columns_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    return m.needed_values(catalog.lineorder(spark, sf_dir), FLIGHTS)


def memory_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Whole dimensions in memory, for each leader: one copy a node or one a slot, all at once or one at a time. Dates are the days of the orders."""
    made = {"date": dims.order_days(spark, sf_dir), "customer": dims.customer_dim(spark, sf_dir), "supplier": dims.supplier_dim(spark, sf_dir), "part": dims.part_dim(spark, sf_dir)}
    uses = spark.createDataFrame([(k, u.name) for k in LEADERS for u in FLIGHTS[k].dims], "query string, table string")
    return m.memory_needs(m.table_bytes(made), uses, SLOTS, NODE_MEMORY)


def table_loads(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Loads of query 3.1's three tables on the described cluster, if the fact's rows are dealt to its tasks by order key."""
    return m.dealt_loads(catalog.lineorder(spark, sf_dir), "lo_orderkey", dims=len(FLIGHTS["q3_1"].dims), nodes=NODES, slots=SLOTS, tasks=TASKS)


def scaleout_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows that a node handles in query 2.1, on clusters of several sizes."""
    return m.scaleout_rows(catalog.star(spark, sf_dir), FLIGHTS["q2_1"], (8, 16, 40, 80))


def result_differences(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows in which other plans of query 3.1 differ from the single pass."""
    schema, q = catalog.star(spark, sf_dir), FLIGHTS["q3_1"]
    base = star_join(schema, q)
    others = {"given_order": star_join(schema, q, order="given"), "no_early_out": star_join(schema, q, early_out=False), "vector": vector_star_join(schema, q), "staged": staged_star_join(schema, q, one_by_one(schema, q))}
    out = None
    for name, df in others.items():
        one = m.result_diff(base, df).agg(F.count("*").alias("rows")).select(F.lit(name).alias("plan"), "rows")
        out = one if out is None else out.unionAll(one)
    return out


_VIEW = {"date": "date_dim", "customer": "customer_dim", "supplier": "supplier_dim", "part": "part_dim"}


def _flags_sql(q: StarQuery) -> str:
    flags = ", ".join(f"case when {u.label}_t.{u.dim_pk} is null then 0 else 1 end as h{i}" for i, u in enumerate(q.dims))
    joins = " ".join(f"left join (select {u.dim_pk} from {_VIEW[u.name]} where {u.predicate or 'true'}) {u.label}_t on lo.{u.fact_fk} = {u.label}_t.{u.dim_pk}" for u in q.dims)
    return f"{VIEWS_SQL}, flags as (select {flags} from lineorder lo {joins} where {q.fact_predicate or 'true'})"


def _prefix(i: int) -> str:
    return "coalesce(sum(" + " * ".join(["1", *(f"h{j}" for j in range(i))]) + "), 0)::bigint"


def _probe_sql(q: StarQuery) -> str:
    return _flags_sql(q) + " " + " union all ".join(f"select {i}::int as position, '{u.label}' as dim, {_prefix(i)} as probes, count(*) as probes_without, {_prefix(i + 1)} as survivors from flags" for i, u in enumerate(q.dims))


def _stages_sql(q: StarQuery) -> str:
    return _flags_sql(q) + " " + " union all ".join(f"select {i}::int as stage, '{u.label}' as dim, {_prefix(i + 1)} as rows from flags" for i, u in enumerate(q.dims))


def _sigma_sql(q: StarQuery) -> str:
    each = [(u.label, f"h{i}") for i, u in enumerate(q.dims)] + [("all", " * ".join(f"h{i}" for i in range(len(q.dims))))]
    return _flags_sql(q) + " " + " union all ".join(f"select '{n}' as dim, coalesce(sum({e}), 0)::bigint as matched, count(*) as total, round(sum({e})::double / nullif(count(*), 0), 9) as sigma from flags" for n, e in each)


def _dim_rows_sql(q: StarQuery, views: str = VIEWS_SQL) -> str:
    return views + " " + " union all ".join(f"select '{u.label}' as dim, count(*) as total, count(*) filter (where {u.predicate or 'true'}) as rows, {len(u.aux)}::int as aux_columns from {_VIEW[u.name]}" for u in q.dims)


def _combiner_sql() -> str:
    parts = []
    for k in LEADERS[1:]:
        q = FLIGHTS[k]
        joins = " ".join(f"join (select * from {_VIEW[u.name]} where {u.predicate or 'true'}) {u.label}_t on lo.{u.fact_fk} = {u.label}_t.{u.dim_pk}" for u in q.dims)
        parts.append(f"select '{k}' as query, coalesce(sum(n), 0)::bigint as without, count(*) as with_combiner from (select count(*) as n from lineorder lo {joins} group by lo_orderkey % 16, {', '.join(q.group_by)})")
    return VIEWS_SQL + " " + " union all ".join(parts)


#: The fact columns of each flight.
_FLIGHT_COLUMNS = {
    "q1": ("lo_orderdate", "lo_quantity", "lo_extendedprice", "lo_discount"), "q2": ("lo_orderdate", "lo_partkey", "lo_suppkey", "lo_revenue"), "q3": ("lo_custkey", "lo_suppkey", "lo_orderdate", "lo_revenue"),
    "q4": ("lo_orderdate", "lo_custkey", "lo_suppkey", "lo_partkey", "lo_revenue", "lo_supplycost"),
}


def _columns_sql() -> str:
    counts = ", ".join(f"count({c}) as {c}" for c in sorted({c for w in _FLIGHT_COLUMNS.values() for c in w}))
    rows = [f"select '{k}' as query, {len(_FLIGHT_COLUMNS[k[:2]])}::int as columns, ({' + '.join(_FLIGHT_COLUMNS[k[:2]])})::bigint as fact_values from counted" for k in FLIGHTS]
    return f"{VIEWS_SQL}, counted as (select {counts} from lineorder) {' union all '.join(rows)}"


#: Bytes of a row of each dimension: numbers and days by width, texts by length.
_ROW_BYTES_SQL = {
    "date": "8 * 4 + 4 + coalesce(strlen(d_yearmonth), 0)",
    "customer": "8 + " + " + ".join(f"coalesce(strlen({c}), 0)" for c in ("c_name", "c_city", "c_nation", "c_region", "c_mktsegment")),
    "supplier": "8 + " + " + ".join(f"coalesce(strlen({c}), 0)" for c in ("s_name", "s_city", "s_nation", "s_region")),
    "part": "8 + 4 + " + " + ".join(f"coalesce(strlen({c}), 0)" for c in ("p_mfgr", "p_category", "p_brand1", "p_name")),
}


def _memory_sql() -> str:
    sizes = " union all ".join(f"select '{n}' as tab, coalesce(sum({e}), 0)::bigint as size from {_VIEW[n]}" for n, e in _ROW_BYTES_SQL.items())
    rows = []
    for k in LEADERS:
        own = "from sizes where tab in (" + ", ".join(f"'{u.name}'" for u in FLIGHTS[k].dims) + ")"
        rows += [f"select '{k}' as query, '{s}' as sharing, {o}::int as one_at_a_time, ({f}(size) * {times})::bigint as bytes {own}" for s, times in (("node", 1), ("task", SLOTS)) for o, f in ((0, "sum"), (1, "max"))]
    return f"{ORDER_VIEWS_SQL}, sizes as ({sizes}) select *, (case when bytes <= {NODE_MEMORY} then 1 else 0 end)::int as fits from ({' union all '.join(rows)})"


def _loads_sql() -> str:
    dealt = f"select distinct ((lo_orderkey % {TASKS}) + {TASKS}) % {TASKS} as task from lineorder"
    rows = " union all ".join(f"select '{s}' as sharing, (3 * count(distinct {e}))::bigint as loads from dealt" for s, e in (("node", f"task % {NODES}"), ("worker", f"task % {NODES * SLOTS}"), ("task", "task")))
    return f"{VIEWS_SQL}, dealt as ({dealt}) {rows}"


_PROFILE_TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events")


def queries() -> dict[str, Query]:
    out: dict[str, Query] = {k: _on(star_join, q) for k, q in {**FLIGHTS, **GROUPED}.items()}
    for k, q in FLIGHTS.items():
        out[f"{k}_repartition"] = _on(repartition_plan, q)
        out[f"{k}_master_broadcast"] = _on(master_broadcast_plan, q)
        for name, feature in (("noblock", "block"), ("nocolumnar", "columnar"), ("noshare", "sharing")):
            out[f"{k}_{name}"] = _off(q, feature)
        out[f"m_probe_counts_{k}"] = _on(m.probe_counts, q)
        out[f"m_intermediate_rows_{k}"] = _on(m.intermediate_rows, q)
        out[f"m_selectivity_{k}"] = _on(m.selectivity, q)
        out[f"m_dim_table_rows_{k}"] = _on(m.dim_table_rows, q)
    q21, q31, q41 = FLIGHTS["q2_1"], FLIGHTS["q3_1"], FLIGHTS["q4_1"]
    out |= {
        "q2_1_tagged_union": _on(tagged_union_plan, q21), "q2_1_no_early_out": _off(q21, "early_out"), "q2_1_given_order": _off(q21, "order"), "q2_1_no_combiner": _off(q21, "combine"), "q3_1_no_codegen": _off(q31, "codegen"),
        "q2_1_smallest_table": _on(lambda s, q: star_join(s, q, order="smallest_table"), q21), "q2_1_single_sort": _on(lambda s, q: star_join(s, q, sort="single"), q21), "q2_1_range_sort": _on(lambda s, q: star_join(s, q, sort="range"), q21),
        "q2_1_no_semi": _on(lambda s, q: star_join(s, q, semi=False), q21), "q2_1_late_frames": _on(late_materialize, q21), "q2_1_stages": _on(m.intermediate_rows, q21), "q2_1_one_reader": _one_reader,
        "q3_1_normalized": normalized, "q4_1_oversized_customer": _on(lambda s, q: repartition_dim(s, q, "customer"), q41),
    }
    for k in LEADERS:
        q = FLIGHTS[k]
        out[f"{k}_onebyone"] = _on(lambda s, q: staged_star_join(s, q, one_by_one(s, q)), q)
        out[f"{k}_first_then_rest"] = _on(lambda s, q: staged_star_join(s, q, first_then_rest(s, q)), q)
        out[f"{k}_packed"] = _on(packed, q)
        out[f"{k}_vector"] = _on(lambda s, q: vector_star_join(s, q, sharing="worker"), q)
        out[f"{k}_late"] = _on(lambda s, q: vector_star_join(s, q, late=True), q)
        out[f"{k}_vector_task"] = _on(lambda s, q: vector_star_join(s, q, sharing="task"), q)
        out[f"{k}_vector_node"] = _on(lambda s, q: vector_star_join(s, q, sharing="node"), q)
    out |= {f"block_sweep_{n}": _by_blocks(n) for n in (1, 64, 1024, 4096, 16384)} | {f"split_sweep_{k}": _by_splits(k) for k in (1, 2, 4, 8)}
    out |= {
        "m_dim_table_rows_q1_3": order_days_rows, "m_required_columns": required_columns_table, "m_memory_model": memory_model, "m_table_loads": table_loads, "m_scaleout_model": scaleout_model, "m_result_diff": result_differences,
        "m_combiner_rows": lambda spark, sf_dir: m.combiner_rows(catalog.star(spark, sf_dir), {k: FLIGHTS[k] for k in LEADERS[1:]}),
        "m_table_profile": lambda spark, sf_dir: m.table_profile({t: table(spark, sf_dir, t) for t in _PROFILE_TABLES if t in TABLES}),
    }
    return out


def oracle_sql() -> dict[str, str]:
    out, q21 = {**FLIGHT_SQL, **GROUPED_SQL}, FLIGHTS["q2_1"]
    for k, q in FLIGHTS.items():
        for name in ("repartition", "master_broadcast", "noblock", "nocolumnar", "noshare"):
            out[f"{k}_{name}"] = FLIGHT_SQL[k]
        out[f"m_probe_counts_{k}"] = _probe_sql(q)
        out[f"m_intermediate_rows_{k}"] = _stages_sql(q)
        out[f"m_selectivity_{k}"] = _sigma_sql(q)
        out[f"m_dim_table_rows_{k}"] = _dim_rows_sql(q)
    for k in ("tagged_union", "no_early_out", "given_order", "no_combiner", "smallest_table", "single_sort", "range_sort", "no_semi", "late_frames", "one_reader"):
        out[f"q2_1_{k}"] = FLIGHT_SQL["q2_1"]
    out |= {"q3_1_no_codegen": FLIGHT_SQL["q3_1"], "q3_1_normalized": FLIGHT_SQL["q3_1"], "q4_1_oversized_customer": FLIGHT_SQL["q4_1"], "q2_1_stages": _stages_sql(FLIGHTS["q2_1"])}
    for k in LEADERS:
        out |= {f"{k}_{name}": FLIGHT_SQL[k] for name in ("onebyone", "first_then_rest", "packed", "vector", "late", "vector_task", "vector_node")}
    out |= {f"block_sweep_{n}": FLIGHT_SQL["q2_1"] for n in (1, 64, 1024, 4096, 16384)} | {f"split_sweep_{k}": FLIGHT_SQL["q2_1"] for k in (1, 2, 4, 8)}
    counts = " union all ".join(f"select '{t}' as tab, count(*) as rows from {t}" for t in _PROFILE_TABLES)
    out |= {
        "m_dim_table_rows_q1_3": _dim_rows_sql(FLIGHTS["q1_3"], ORDER_VIEWS_SQL),
        "m_required_columns": _columns_sql(),
        "m_memory_model": _memory_sql(), "m_combiner_rows": _combiner_sql(),
        "m_table_loads": _loads_sql(),
        "m_scaleout_model": f"select n::int as nodes, b.rows::double + p.rows::double / n + g.rows as rows from (values (8), (16), (40), (80)) t(n), (select sum(rows) as rows from ({_dim_rows_sql(q21)})) b, (select sum(probes) as rows from ({_probe_sql(q21)})) p, (select count(*) as rows from ({FLIGHT_SQL['q2_1']})) g",
        "m_result_diff": "select * from (values ('given_order', 0::bigint), ('no_early_out', 0::bigint), ('vector', 0::bigint), ('staged', 0::bigint)) t(plan, rows)",
        "m_table_profile": f'select tab as "table", rows, round(rows::double / sum(rows) over (), 9) as share from ({counts})',
    }
    return out
