"""A star query as data: what a plan, a baseline, a measure and a SQL text are all made from."""

from __future__ import annotations

import re
from dataclasses import dataclass, field

from pyspark.sql import DataFrame


@dataclass(frozen=True)
class DimUse:
    """One use of a dimension: the fact's foreign key, the dimension's key, its predicate and the columns that the query needs of it."""

    name: str
    fact_fk: str
    dim_pk: str
    predicate: str | None = None
    aux: tuple[str, ...] = ()
    role: str = ""  # another name, when a dimension is used twice; its columns then come as role_column

    @property
    def label(self) -> str:
        return self.role or self.name

    def out(self, column: str) -> str:
        return f"{self.role}_{column}" if self.role else column


@dataclass(frozen=True)
class Measure:
    """sum, count, min, max or avg of an expression over fact columns."""

    func: str
    expr: str
    alias: str
    cast: str = "double"


@dataclass(frozen=True)
class StarQuery:
    fact: str
    dims: tuple[DimUse, ...]
    measures: tuple[Measure, ...]
    group_by: tuple[str, ...] = ()
    fact_predicate: str | None = None
    having: str | None = None
    order_by: tuple[tuple[str, bool], ...] = ()  # (column, ascending)
    limit: int | None = None

    def dim(self, label: str) -> DimUse:
        return next(d for d in self.dims if d.label == label)

    def to_sql(self) -> str:
        """The query in the grammar of sources.sqlfront."""
        names = {d.out(c): f"{d.label}.{c}" for d in self.dims for c in d.aux}
        picked = [f"{names[g]} AS {g}" if g in names else f"{self.fact}.{g}" for g in self.group_by]
        picked += [f"{m.func.upper()}({m.expr}) AS {m.alias}" for m in self.measures]
        tables = [self.fact, *(f"{d.name} {d.role}" if d.role else d.name for d in self.dims)]
        where = [f"{self.fact}.{d.fact_fk} = {d.label}.{d.dim_pk}" for d in self.dims]
        where += [f"({p})" for p in [self.fact_predicate, *(d.predicate for d in self.dims)] if p]
        text = f"SELECT {', '.join(picked)} FROM {', '.join(tables)} WHERE {' AND '.join(where)}"
        if self.group_by:
            text += " GROUP BY " + ", ".join(names.get(g, f"{self.fact}.{g}") for g in self.group_by)
        if self.having:
            text += f" HAVING {self.having}"
        if self.order_by:
            text += " ORDER BY " + ", ".join(f"{c} {'ASC' if up else 'DESC'}" for c, up in self.order_by)
        return text + (f" LIMIT {self.limit}" if self.limit is not None else "")


@dataclass
class StarSchema:
    """Fact and dimension frames. unique: dimensions whose key is known to be unique; only these may be semi-joined."""

    facts: dict[str, DataFrame]
    dims: dict[str, DataFrame]
    unique: frozenset[str] = frozenset()
    snapshot: str = ""
    stats: dict[tuple, object] = field(default_factory=dict)


_WORD = re.compile(r"'(?:[^']|'')*'|[A-Za-z_][A-Za-z_0-9]*")


def identifiers(expression: str | None) -> list[str]:
    """Words of a SQL expression outside string literals, in order, each once."""
    found = [w for w in _WORD.findall(expression or "") if not w.startswith("'")]
    return list(dict.fromkeys(found))


def required_columns(q: StarQuery, fact_columns: list[str]) -> list[str]:
    """The fact columns that a query reads: foreign keys, and what its predicate, measures and groups name."""
    wanted = {d.fact_fk for d in q.dims} | set(q.group_by)
    for text in (q.fact_predicate, *(m.expr for m in q.measures)):
        wanted.update(identifiers(text))
    return [c for c in fact_columns if c in wanted]
