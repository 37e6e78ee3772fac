"""Several passes: for tables that do not fit memory together, and the repartition join for one that fits no memory at all."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame

from starpass.model import StarQuery, StarSchema
from starpass.operators.star_join import aggregate, probe, scan_fact
from starpass.plans.planner import Plan, choose_probe_order, estimate
from starpass.session import materialise


def run_pass(rows: DataFrame, schema: StarSchema, q: StarQuery, labels: Sequence[str], *, hint: str = "broadcast", write: bool = True, semi: bool = True) -> DataFrame:
    """Join some dimensions and write what is left: foreign keys still needed, auxiliary columns, measures."""
    used = {q.dim(label).fact_fk for label in labels}
    done = probe(rows, schema, q, labels, hint=hint, semi=semi)
    later = {d.fact_fk for d in q.dims if d.label not in labels}
    text = " ".join([*(m.expr for m in q.measures), *q.group_by])
    done = done.drop(*[c for c in used if c not in later and c not in text])
    return materialise(done, "pass")[0] if write else done


def staged_star_join(schema: StarSchema, q: StarQuery, plan: Plan, *, combine: bool = True) -> DataFrame:
    """All passes of a plan; the last one is not written but flows into the aggregate. Small tables go first, so less is shuffled for the large."""
    rows = scan_fact(schema, q)
    steps = [(p, "broadcast") for p in plan.passes if p] + [((label,), "merge") for label in plan.repartition]
    for k, (labels, hint) in enumerate(steps):
        last = k == len(steps) - 1
        rows = run_pass(rows, schema, q, labels, hint=hint, write=not last and hint == "broadcast")
    return aggregate(rows, q, combine=combine)


def one_by_one(schema: StarSchema, q: StarQuery, order: str = "selectivity") -> Plan:
    """A pass for each dimension."""
    return Plan(tuple((label,) for label in choose_probe_order(estimate(schema, q), order)))


def first_then_rest(schema: StarSchema, q: StarQuery) -> Plan:
    """One table in the first pass, the one that keeps fewest rows; all others in the second."""
    first, *rest = choose_probe_order(estimate(schema, q))
    return Plan(((first,), tuple(rest)) if rest else ((first,),))


def repartition_dim(schema: StarSchema, q: StarQuery, label: str) -> DataFrame:
    """Treat one dimension as over any budget: the others drop rows first, then fact and dimension are shuffled and merged."""
    others = tuple(x for x in choose_probe_order(estimate(schema, q)) if x != label)
    return staged_star_join(schema, q, Plan((others,) if others else (), (label,)))
