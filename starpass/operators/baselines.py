"""The plans that the single pass is compared with: one join at a time, every intermediate result through the file system."""

from __future__ import annotations

import pickle
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema

from starpass.model import StarQuery, StarSchema
from starpass.operators.staged import run_pass
from starpass.operators.star_join import aggregate, finish_sort, scan_fact
from starpass.plans.planner import build_dimension, estimate
from starpass.session import materialise

#: Most bytes of a table that the baseline builds on the driver; above it the plan is refused, as the paper's runs out of memory.
MASTER_BYTES = 256 << 20


def repartition_plan(schema: StarSchema, q: StarQuery, *, write: bool = True) -> DataFrame:
    """Both sides of each join shuffled on the key and merged, in the order of the query; then a grouping and a sorting job."""
    rows = scan_fact(schema, q)
    for use in q.dims:
        rows = run_pass(rows, schema, q, (use.label,), hint="merge", write=write, semi=False)
    return _group_and_sort(rows, q, write)


def _group_and_sort(rows: DataFrame, q: StarQuery, write: bool) -> DataFrame:
    grouped = aggregate(rows, q)
    if write:
        grouped, _ = materialise(grouped, "grouped")
    return finish_sort(grouped, q)


def _probe_table(batches: Iterator[pa.RecordBatch], blob: bytes, key: str, kept: list[str], added: list[str], schema: pa.Schema, decoded: dict | None) -> Iterator[pa.RecordBatch]:
    table = decoded if decoded is not None else pickle.loads(zlib.decompress(blob))
    for batch in batches:
        keys = batch.column(batch.schema.get_field_index(key)).to_pylist()
        hits = [(i, row) for i, k in enumerate(keys) for row in table.get(k, ())]
        at = pa.array(np.array([i for i, _ in hits], np.int64))
        columns = [batch.column(batch.schema.get_field_index(c)).take(at) for c in kept]
        columns += [pa.array([row[n] for _, row in hits], schema.field(c).type) for n, c in enumerate(added)]
        yield pa.RecordBatch.from_arrays(columns, schema=schema)


def master_broadcast_plan(schema: StarSchema, q: StarQuery, *, write: bool = True) -> DataFrame:
    """For each join in the order of the query, the driver builds the table, packs it and sends it out once; every task unpacks its own copy."""
    sizes = estimate(schema, q)
    rows = scan_fact(schema, q)
    sc = rows.sparkSession.sparkContext
    for use in q.dims:
        if sizes[use.label].bytes > MASTER_BYTES:
            raise MemoryError(f"the table of {use.label} is too large to be built by the driver")
        built = build_dimension(schema.dims[use.name], use)
        table: dict = {}
        for r in built.collect():
            table.setdefault(r[0], []).append(tuple(r[1:]))
        sent = sc.broadcast(zlib.compress(pickle.dumps(table)))
        later = {d.fact_fk for d in q.dims[q.dims.index(use) + 1 :]}
        text = " ".join([*(m.expr for m in q.measures), *q.group_by])
        kept = [c for c in rows.columns if c != use.fact_fk or c in later or c in text]
        added = [use.out(c) for c in use.aux]
        out = rows.select(*kept).schema
        for c in added:
            out.add(built.schema[c])
        arrow = to_arrow_schema(out)
        rows = rows.mapInArrow(lambda it, s=sent, k=use.fact_fk, a=kept, b=added, t=arrow: _probe_table(it, s.value, k, a, b, t, None), out)
        if write:
            rows, _ = materialise(rows, "stage")
    return _group_and_sort(rows, q, write)


def tagged_union_join(left: DataFrame, right: DataFrame, key: str) -> DataFrame:
    """The join as one shuffle of tagged rows of both sides, put together by key. A key's rows meet in one task: for small inputs, as a yardstick."""
    lc, rc = [c for c in left.columns if c != key], [c for c in right.columns if c != key]
    a = left.where(F.col(key).isNotNull()).select(F.col(key), F.lit(0).alias("tag"), F.struct(*lc).alias("l"), F.lit(None).alias("r"))
    b = right.where(F.col(key).isNotNull()).select(F.col(key), F.lit(1).alias("tag"), F.lit(None).alias("l"), F.struct(*(rc or [F.lit(1).alias("one")])).alias("r"))
    both = a.unionByName(b).groupBy(key).agg(F.collect_list("l").alias("ls"), F.collect_list("r").alias("rs"))
    paired = both.select(key, F.explode("ls").alias("l"), "rs").select(key, "l", F.explode("rs").alias("r"))
    return paired.select(key, *[F.col(f"l.{c}").alias(c) for c in lc], *[F.col(f"r.{c}").alias(c) for c in rc])


def tagged_union_plan(schema: StarSchema, q: StarQuery) -> DataFrame:
    """Every join of a query by tagged union."""
    rows = scan_fact(schema, q)
    for use in q.dims:
        built = build_dimension(schema.dims[use.name], use).withColumnRenamed(f"__{use.label}_key", use.fact_fk)
        rows = tagged_union_join(rows, built, use.fact_fk)
    return aggregate(rows, q)
