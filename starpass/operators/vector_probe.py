"""The node-shared vector probe: Arrow blocks of the fact against sorted key arrays, with a selection that shrinks at each dimension.

Where the tables live is a choice: one mapped copy for a node's workers, one for each worker, or (the naive form) one built by every task.
Sums are of integers: measures are scaled to whole numbers before the block leaves the JVM, and blocks give partial sums.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from starpass.model import StarQuery, StarSchema, required_columns
from starpass.plans.planner import TABLE_BUDGET, build_dimension, choose_probe_order, estimate
from starpass.session import show_package_to_workers
from starpass.sources.replica import ensure_local_replica, open_mapped, replica_key, to_arrow_file

SHARING = ("node", "worker", "task")


def pack_table(built: pa.Table) -> pa.Table:
    """A built dimension (key, auxiliary columns; sorted by key) in the layout that probes read in place.

    Auxiliary columns become codes into their values. If the keys lie close together, there is a row for each key of their range and a
    column that says which are there; else the sorted keys stand first.
    """
    keys = np.asarray(built.column(0).combine_chunks().cast(pa.int64()))
    encoded = [c.combine_chunks().dictionary_encode(null_encoding="encode") for c in built.columns[1:]]
    codes, names = [np.asarray(e.indices, np.int32) for e in encoded], built.column_names[1:]
    if len(keys) and int(keys[-1]) - int(keys[0]) < 8 * len(keys) + 1024:
        base, n = int(keys[0]), int(keys[-1]) - int(keys[0]) + 1
        first = np.zeros(n, np.uint8)
        first[keys - base] = 1
        spread = []
        for c in codes:
            full = np.zeros(n, np.int32)
            full[keys - base] = c
            spread.append(full)
        codes, layout = spread, {"layout": "dense", "base": str(base)}
    else:
        first, layout = keys, {"layout": "sorted", "base": "0"}
    columns = [pa.array(first), *(pa.DictionaryArray.from_arrays(pa.array(c), e.dictionary) for c, e in zip(codes, encoded, strict=True))]
    return pa.Table.from_arrays(columns, names=["first", *names]).replace_schema_metadata(layout)


@dataclass
class ProbeTable:
    """Views of a packed table: nothing is copied, so a mapped file is the only copy that a node holds."""

    first: np.ndarray
    codes: list[np.ndarray]
    values: list[pa.Array]
    dense: bool
    base: int

    @classmethod
    def of(cls, packed: pa.Table) -> ProbeTable:
        columns = [c.chunk(0) if c.num_chunks == 1 else c.combine_chunks() for c in packed.columns]
        columns = [c.chunk(0) if isinstance(c, pa.ChunkedArray) and c.num_chunks else c for c in columns]
        meta = packed.schema.metadata
        return cls(np.asarray(columns[0]), [np.asarray(c.indices) for c in columns[1:]], [c.dictionary for c in columns[1:]], meta[b"layout"] == b"dense", int(meta[b"base"]))

    def find(self, wanted: np.ndarray) -> np.ndarray:
        """Row of each key, or -1."""
        if not len(self.first):
            return np.full(len(wanted), -1, np.int64)
        if self.dense:
            at = wanted - self.base
            inside = (at >= 0) & (at < len(self.first))
            safe = np.where(inside, at, 0)
            return np.where(inside & (self.first[safe] != 0), safe, -1)
        at = np.minimum(np.searchsorted(self.first, wanted), len(self.first) - 1)
        return np.where(self.first[at] == wanted, at, -1)


class DimCache:
    """Tables that a worker holds, by their contents; consecutive tasks find them ready."""

    held: dict[str, ProbeTable] = {}
    builds = 0

    @classmethod
    def get(cls, key: str, master: bytes, sharing: str) -> ProbeTable:
        if sharing == "task":
            cls.builds += 1
            return ProbeTable.of(pa.ipc.open_file(pa.BufferReader(master)).read_all())
        if key not in cls.held:
            cls.builds += 1
            table = open_mapped(ensure_local_replica(key, master)) if sharing == "node" else pa.ipc.open_file(pa.BufferReader(master)).read_all()
            while len(cls.held) >= 32:  # tables of earlier queries
                cls.held.pop(next(iter(cls.held)))
            cls.held[key] = ProbeTable.of(table)
        return cls.held[key]


@dataclass(frozen=True)
class ProbeSpec:
    """What a task needs besides the tables: for each dimension its key column; where each group column comes from; the measures."""

    fks: tuple[str, ...]
    groups: tuple[tuple[int, int], ...]  # (dimension, auxiliary column), or (-1, place among the fact's own group columns)
    own_groups: tuple[str, ...]
    measures: tuple[str, ...]
    late: bool
    schema: T.StructType


def probe_batch(batch: pa.RecordBatch, tables: list[ProbeTable], spec: ProbeSpec) -> tuple[np.ndarray, list[np.ndarray]]:
    """Rows of the block that all dimensions know, and their rows in each table."""

    def column(name: str) -> np.ndarray:
        c = batch.column(batch.schema.get_field_index(name))
        return np.asarray(c.fill_null(np.iinfo(np.int32).min if pa.types.is_int32(c.type) else np.iinfo(np.int64).min) if c.null_count else c).astype(np.int64)

    chosen, found = np.arange(batch.num_rows), []
    for fk, table in zip(spec.fks, tables, strict=True):
        at = table.find(column(fk)[chosen])
        hit = at >= 0
        chosen, at = chosen[hit], at[hit]
        found = [f[hit] for f in found] + [at]
        if not spec.late:  # early reconstruction: the columns of this dimension are fetched at once, for rows that may still drop out
            for codes in table.codes:
                codes[at]
        if not len(chosen):
            return chosen, [np.zeros(0, np.int64)] * len(tables)
    return chosen, found


def partial_sums(batch: pa.RecordBatch, tables: list[ProbeTable], spec: ProbeSpec) -> pa.RecordBatch | None:
    """Group sums of one block as whole numbers, with the rows and the values behind them."""
    chosen, found = probe_batch(batch, tables, spec)
    if not len(chosen):
        return None
    own = [batch.column(batch.schema.get_field_index(c)).take(pa.array(chosen)).dictionary_encode(null_encoding="encode") for c in spec.own_groups]
    codes, values = [], []
    for dim, aux in spec.groups:
        codes.append((np.asarray(own[aux].indices) if dim < 0 else tables[dim].codes[aux][found[dim]]).astype(np.int64))
        values.append(own[aux].dictionary if dim < 0 else tables[dim].values[aux])
    combined = np.zeros(len(chosen), np.int64)
    for c, v in zip(codes, values, strict=True):
        combined = combined * max(1, len(v)) + c
    groups, inverse = np.unique(combined, return_inverse=True)
    columns, rest = [], groups
    for v in reversed(values):
        columns.append(v.take(pa.array(rest % max(1, len(v)))))
        rest = rest // max(1, len(v))
    columns.reverse()
    for m in spec.measures:
        c = batch.column(batch.schema.get_field_index(m)).take(pa.array(chosen))
        known = np.asarray(c.is_valid())
        x = np.asarray(c.fill_null(0), np.int64)
        if float(np.abs(x.astype(np.float64)).sum()) > 2**62:
            raise OverflowError(f"a block's sum of {m} may not fit 64 bits: use smaller blocks")
        sums = np.zeros(len(groups), np.int64)
        np.add.at(sums, inverse, x)
        columns += [pa.array(sums), pa.array(np.bincount(inverse, known, len(groups)).astype(np.int64))]
    return pa.RecordBatch.from_arrays(columns, spec.schema.names)


def _run(batches: Iterator[pa.RecordBatch], masters: list[tuple[str, bytes]], spec: ProbeSpec, sharing: str, block_rows: int) -> Iterator[pa.RecordBatch]:
    tables = [DimCache.get(key, master, sharing) for key, master in masters]
    for batch in batches:
        for at in range(0, batch.num_rows, block_rows):
            out = partial_sums(batch.slice(at, block_rows), tables, spec)
            if out is not None:
                yield out


def master_tables(schema: StarSchema, q: StarQuery, labels: list[str], dims: list[DataFrame] | None = None) -> list[tuple[str, bytes]]:
    """Built dimensions as Arrow files with the names of their contents, each checked against the size budget before it is fetched."""
    sizes, out = estimate(schema, q), []
    for label in labels:
        use = q.dim(label)
        if sizes[label].bytes > TABLE_BUDGET:
            raise MemoryError(f"the table of {label} is over the budget: join it by repartition")
        built = build_dimension(schema.dims[use.name], use)
        table = built.toArrow().sort_by(built.columns[0])
        keys = table.column(0)
        if len(keys) != len(keys.unique()):
            raise ValueError(f"the vector probe needs a unique key in {label}")
        data = to_arrow_file(pack_table(table))
        out.append((replica_key(use.name, schema.snapshot, use.predicate, use.aux, hash(data)), data))
    return out


def scale_of(expr: str, fact: DataFrame) -> int:
    """Decimal places of a measure over the fact's columns."""
    kind = fact.select(F.expr(expr).alias("x")).schema["x"].dataType
    if isinstance(kind, T.DecimalType):
        return kind.scale
    if isinstance(kind, (T.IntegerType, T.LongType, T.ShortType, T.ByteType)):
        return 0
    raise TypeError(f"the vector probe sums whole numbers and decimals, not {kind.simpleString()}")


def vector_star_join(schema: StarSchema, q: StarQuery, *, block_rows: int = 4096, sharing: str = "node", late: bool = False, order: str = "selectivity", fact: DataFrame | None = None) -> DataFrame:
    """The star join by blocks in Arrow, for sums. fact: another frame of the same columns, as packed or block scans give."""
    if sharing not in SHARING:
        raise ValueError(f"sharing is one of {SHARING}")
    if any(m.func != "sum" for m in q.measures):
        raise ValueError("the vector probe computes sums")
    fact = schema.facts[q.fact] if fact is None else fact
    show_package_to_workers(fact.sparkSession)
    labels = choose_probe_order(estimate(schema, q), order)
    uses = [q.dim(x) for x in labels]
    scales = [scale_of(m.expr, fact) for m in q.measures]
    rows = fact.select(*required_columns(q, fact.columns))
    rows = rows.where(q.fact_predicate) if q.fact_predicate else rows
    own = tuple(g for g in q.group_by if g in fact.columns)
    names = [f"__m{i}" for i in range(len(q.measures))]
    scaled = [(F.expr(m.expr) * F.lit(10**s)).cast("long").alias(n) for m, s, n in zip(q.measures, scales, names, strict=True)]
    rows = rows.select(*dict.fromkeys([*(u.fact_fk for u in uses), *own]), *scaled)
    places = {u.out(c): (i, k) for i, u in enumerate(uses) for k, c in enumerate(u.aux)}
    out = T.StructType()
    for g in q.group_by:
        if g in own:
            out.add(g, rows.schema[g].dataType)
        else:
            use = uses[places[g][0]]
            out.add(g, schema.dims[use.name].schema[use.aux[places[g][1]]].dataType)
    for n in names:
        out.add(n, T.LongType()).add(f"{n}_n", T.LongType())
    spec = ProbeSpec(tuple(u.fact_fk for u in uses), tuple((-1, own.index(g)) if g in own else places[g] for g in q.group_by), own, tuple(names), late, out)
    masters = master_tables(schema, q, labels)
    sent = fact.sparkSession.sparkContext.broadcast(masters)
    partial = rows.mapInArrow(lambda it: _run(it, sent.value, spec, sharing, block_rows), out)
    sums = [F.when(F.sum(f"{n}_n") > 0, F.sum(F.col(n).cast("decimal(38,0)"))).alias(n) for n in names]
    grouped = partial.groupBy(*q.group_by).agg(*sums)
    done = [(F.col(n).cast(f"decimal(38,{s})") / F.lit(10**s)).cast("double") if s else F.col(n).cast("double") for n, s in zip(names, scales, strict=True)]
    return grouped.select(*q.group_by, *[c.cast(m.cast).alias(m.alias) for c, m in zip(done, q.measures, strict=True)])


def late_materialize(schema: StarSchema, q: StarQuery) -> DataFrame:
    """Late reconstruction with DataFrames: probe the keys alone, then fetch measures for the positions that survive.

    The position is the Parquet file and row index, so the fact must read Parquet files. The second scan is joined with the survivors.
    """
    from starpass.operators.star_join import aggregate, probe

    fact = schema.facts[q.fact]
    at = [F.col("_metadata.file_path").alias("__file"), F.col("_metadata.row_index").alias("__row")]
    text = " ".join([q.fact_predicate or "", *(d.fact_fk for d in q.dims)])
    keys = fact.select(*at, *[c for c in fact.columns if re.search(rf"\b{c}\b", text)])
    keys = keys.where(q.fact_predicate) if q.fact_predicate else keys
    kept = probe(keys, schema, q, choose_probe_order(estimate(schema, q)))
    later = [c for c in required_columns(q, fact.columns) if re.search(rf"\b{c}\b", " ".join([*(m.expr for m in q.measures), *q.group_by]))]
    aux = [d.out(c) for d in q.dims for c in d.aux]
    found = kept.select("__file", "__row", *aux).join(fact.select(*at, *later), ["__file", "__row"])
    return aggregate(found, q)
