"""Choosing a plan from the sizes of built dimensions. The fact table is never counted."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from starpass.model import DimUse, StarQuery, StarSchema, identifiers

#: Bytes that a hash table takes for each byte of key and columns, and for each row.
OVERHEAD, ROW_BYTES, STRING_BYTES = 2.0, 24, 32
#: Memory for all hash tables of one executor, and the most that one table may take of it; a driver builds what it broadcasts.
MEMORY_BUDGET, TABLE_BUDGET = 2 << 30, 512 << 20


@dataclass(frozen=True)
class DimStats:
    label: str
    total: int
    rows: int
    bytes: int

    @property
    def sigma(self) -> float:
        """Share of the dimension that qualifies; of the fact too, if its keys are uniform."""
        return self.rows / self.total if self.total else 0.0


@dataclass(frozen=True)
class Plan:
    """passes: labels of the dimensions that each pass joins; repartition: those too large for any table; sizes by label."""

    passes: tuple[tuple[str, ...], ...]
    repartition: tuple[str, ...] = ()

    @property
    def single_pass(self) -> bool:
        return len(self.passes) <= 1 and not self.repartition


def estimate_table_bytes(rows: int, widths: list[int]) -> int:
    return int(rows * (ROW_BYTES + OVERHEAD * sum(widths)))


def build_dimension(dim: DataFrame, use: DimUse) -> DataFrame:
    """The qualifying rows, with the key and the auxiliary columns alone."""
    rows = dim.where(use.predicate) if use.predicate else dim
    return rows.select(F.col(use.dim_pk).alias(f"__{use.label}_key"), *[F.col(c).alias(use.out(c)) for c in use.aux])


def column_widths(frame: DataFrame) -> list[int]:
    """Bytes of each column in a table: fixed types by their width, others by a guess."""
    fixed = {"int": 4, "bigint": 8, "double": 8, "date": 4, "boolean": 1, "timestamp_ntz": 8, "timestamp": 8, "float": 4}
    return [fixed.get(t, 16 if t.startswith("decimal") else STRING_BYTES) for _, t in frame.dtypes]


def estimate(schema: StarSchema, q: StarQuery) -> dict[str, DimStats]:
    """Sizes of the tables that a query builds: one small job for each dimension not seen before, cached by its contents."""
    out = {}
    for use in q.dims:
        key = (use.name, use.predicate, use.dim_pk)
        if key not in schema.stats:
            flag = F.expr(use.predicate) if use.predicate else F.lit(True)
            row = schema.dims[use.name].agg(F.count("*").alias("total"), F.count(F.when(flag, 1)).alias("rows")).first()
            schema.stats[key] = (row["total"], row["rows"])
        total, rows = schema.stats[key]
        out[use.label] = DimStats(use.label, total, rows, estimate_table_bytes(rows, column_widths(build_dimension(schema.dims[use.name], use))))
    return out


def choose_probe_order(stats: dict[str, DimStats], how: str = "selectivity") -> list[str]:
    """given; selectivity: the dimension that drops most rows first; smallest_table: by size."""
    if how == "given":
        return list(stats)
    key = {"selectivity": lambda s: (s.sigma, s.bytes), "smallest_table": lambda s: (s.bytes, s.sigma)}[how]
    return [s.label for s in sorted(stats.values(), key=key)]


def pack_passes(sizes: dict[str, int], sigma: dict[str, float], budget: int) -> list[list[str]]:
    """Few passes whose tables fit together: largest first into the first pass with room; the pass that keeps fewest rows runs first."""
    bins: list[list[str]] = []
    for label in sorted(sizes, key=lambda s: (-sizes[s], s)):
        for b in bins:
            if sum(sizes[x] for x in b) + sizes[label] <= budget:
                b.append(label)
                break
        else:
            bins.append([label])

    def kept(b: list[str]) -> float:
        out = 1.0
        for label in b:
            out *= sigma.get(label, 1.0)
        return out

    return [sorted(b, key=lambda s: (sigma.get(s, 1.0), s)) for b in sorted(bins, key=lambda b: (kept(b), b))]


def plan_strategy(stats: dict[str, DimStats], budget: int = MEMORY_BUDGET, table_budget: int | None = None) -> Plan:
    """All at once if the tables fit; else passes within the budget; what fits no pass is joined by repartition."""
    most = min(budget, table_budget if table_budget is not None else budget)
    over = tuple(s.label for s in stats.values() if s.bytes > most)
    fit = {k: s for k, s in stats.items() if k not in over}
    passes = pack_passes({k: s.bytes for k, s in fit.items()}, {k: s.sigma for k, s in fit.items()}, budget)
    return Plan(tuple(tuple(p) for p in passes), over)


def analyze(schema: StarSchema, q: StarQuery) -> None:
    """Refuse a query whose names are not there, before any job runs."""
    if q.fact not in schema.facts:
        raise ValueError(f"no fact table {q.fact}")
    columns = set(schema.facts[q.fact].columns)
    given = {d.out(c) for d in q.dims for c in d.aux}
    labels = [d.label for d in q.dims]
    if len(set(labels)) < len(labels):
        raise ValueError("a dimension that is used twice needs roles")
    for use in q.dims:
        if use.name not in schema.dims:
            raise ValueError(f"no dimension {use.name}")
        have = set(schema.dims[use.name].columns)
        if use.fact_fk not in columns or use.dim_pk not in have or not set(use.aux) <= have:
            raise ValueError(f"{use.label}: {use.fact_fk}, {use.dim_pk} or one of {use.aux} is missing")
    if missing := [g for g in q.group_by if g not in columns | given]:
        raise ValueError(f"group columns are neither of the fact nor auxiliary: {missing}")
    for m in q.measures:
        if not set(identifiers(m.expr)) & (columns | {"1"}) and m.expr not in ("*", "1"):
            raise ValueError(f"measure {m.alias} names no fact column")
