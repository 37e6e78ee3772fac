"""The single-pass star join: every dimension's table probed in the stage that scans the fact, one shuffle of group sums."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from starpass.model import Measure, StarQuery, StarSchema, required_columns
from starpass.plans.planner import MEMORY_BUDGET, TABLE_BUDGET, Plan, analyze, build_dimension, choose_probe_order, estimate, plan_strategy


def scan_fact(schema: StarSchema, q: StarQuery) -> DataFrame:
    """The fact's needed columns, its predicate applied."""
    fact = schema.facts[q.fact]
    rows = fact.select(*required_columns(q, fact.columns))
    return rows.where(q.fact_predicate) if q.fact_predicate else rows


def probe(rows: DataFrame, schema: StarSchema, q: StarQuery, labels: Sequence[str], *, early_out: bool = True, semi: bool = True, hint: str = "broadcast") -> DataFrame:
    """Join the dimensions in this order; a row that misses one is dropped there, or at the end without early-out.

    A dimension that adds no column is a semi join, provided its key is unique: else rows would lose their multiplicity.
    """
    for label in labels:
        use = q.dim(label)
        key = f"__{label}_key"
        table = build_dimension(schema.dims[use.name], use)
        if early_out and semi and not use.aux and use.name in schema.unique:
            rows = rows.join(table.hint(hint), rows[use.fact_fk] == table[key], "left_semi")
        elif early_out:
            rows = rows.join(table.hint(hint), rows[use.fact_fk] == table[key]).drop(key)
        else:
            flagged = table.withColumn(f"__{label}_hit", F.lit(1))
            rows = rows.join(flagged.hint(hint), rows[use.fact_fk] == flagged[key], "left").drop(key)
    if not early_out:
        for label in labels:
            rows = rows.where(F.col(f"__{label}_hit").isNotNull())
        rows = rows.drop(*[f"__{label}_hit" for label in labels])
    return rows


def aggregate(rows: DataFrame, q: StarQuery, *, combine: bool = True) -> DataFrame:
    """Group sums. With combine, each task sums what it has before the shuffle; without, all rows are shuffled."""
    if not combine and q.group_by:
        rows = rows.repartition(*q.group_by)
    grouped = rows.groupBy(*q.group_by).agg(*[measure_column(m) for m in q.measures])
    if q.having:
        grouped = grouped.where(q.having)
    return grouped.select(*q.group_by, *[F.col(m.alias).cast(m.cast).alias(m.alias) for m in q.measures])


def measure_column(m: Measure):
    value = F.expr(f"{m.func}({m.expr})")
    return value.alias(m.alias)


def finish_sort(df: DataFrame, q: StarQuery, mode: str = "single") -> DataFrame:
    """Order the groups in one task, to which they are sent once they are summed, or by ranges where there may be very many."""
    if not q.order_by:
        return df if q.limit is None else df.limit(q.limit)
    keys = [F.col(c).asc() if up else F.col(c).desc() for c, up in q.order_by]
    if q.limit is not None:
        return df.orderBy(*keys).limit(q.limit)
    return df.repartition(1).sortWithinPartitions(*keys) if mode == "single" else df.orderBy(*keys)


def star_join(schema: StarSchema, q: StarQuery, *, order: str = "selectivity", early_out: bool = True, semi: bool = True, combine: bool = True, sort: str | None = "single", budget: int = MEMORY_BUDGET, table_budget: int = TABLE_BUDGET) -> DataFrame:
    """The planner's choice for a query: one pass if the tables fit, passes within the memory budget or a repartition join if not.

    The result is in the query's own order and within its limit; sort=None leaves the groups of a query without a limit as they come.
    """
    from starpass.operators.staged import staged_star_join

    analyze(schema, q)
    stats = estimate(schema, q)
    plan = plan_strategy(stats, budget, table_budget)
    if plan.single_pass:
        rows = probe(scan_fact(schema, q), schema, q, choose_probe_order(stats, order), early_out=early_out, semi=semi)
        out = aggregate(rows, q, combine=combine)
    else:
        out = staged_star_join(schema, q, plan)
    return finish_sort(out, q, sort or "single") if sort or q.limit is not None else out


def explain_choice(schema: StarSchema, q: StarQuery, budget: int = MEMORY_BUDGET, table_budget: int = TABLE_BUDGET) -> Plan:
    return plan_strategy(estimate(schema, q), budget, table_budget)
