"""Near-duplicate vectors: random-hyperplane sign hashing in several tables, exact cosines, components.

Equal vectors are one class, so copies never meet each other. In each table a class falls into the bucket of its signs; classes
of one bucket are compared in blocks by a matrix product in double precision. A pair counts in the first table that brings it
together, so nothing is counted twice and no list of pairs is made: a comparison of two blocks gives each of its
classes a number of links and one link to the least class of its component there. A bucket larger than a block is dealt
out as pairs of blocks, each a group of its own.

Bits and tables follow from the number of classes and the recall wanted at the threshold itself; closer pairs are found more
surely. Edge cases: vectors that are null, empty, zero or hold null or non-finite components link with nothing; vectors of
different lengths never meet; repeated rows are linked rows of one class; a null vec_id stands for no component; components as large or as
small as double precision has them are scaled first; an empty table gives no rows.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from starpass.llm.components import connected_components
from starpass.session import materialise, show_package_to_workers

#: Classes of a block: two blocks of vectors and the matrix of their cosines are what a task holds. Classes that a bucket has on average, by the choice of bits.
BLOCK, BUCKET = 1024, 128
SEED = 20_240_131


def choose_tables(n: int, threshold: float, recall: float) -> tuple[int, int]:
    """Bits of a table's code, such that buckets of evenly spread classes have about BUCKET, and the tables that reach the recall at the threshold.

    Comparing within a bucket is a matrix product, far cheaper than moving a vector once more for another table.
    """
    bits = min(31, max(6, round(math.log2(max(n, 2) / BUCKET))))
    agree = (1 - math.acos(min(1.0, threshold)) / math.pi) ** bits
    return bits, max(1, math.ceil(math.log(1 - recall) / math.log(1 - agree))) if agree < 1 else 1


def unit(vectors: np.ndarray) -> np.ndarray:
    """Each vector by its length; divided by the largest magnitude first, so that no square overflows or vanishes."""
    scaled = vectors / np.abs(vectors).max(axis=1)[:, None]
    return scaled / np.sqrt((scaled * scaled).sum(axis=1))[:, None]


@lru_cache(maxsize=8)
def _planes(dim: int, bits: int, tables: int) -> np.ndarray:
    return np.random.default_rng([SEED, dim]).standard_normal((dim, bits * tables))


def sign_codes(vectors: np.ndarray, bits: int, tables: int) -> np.ndarray:
    signs = (vectors @ _planes(vectors.shape[1], bits, tables) > 0).reshape(len(vectors), tables, bits)
    return signs.astype(np.int64) @ (np.int64(1) << np.arange(bits, dtype=np.int64))


def _hashed(batches: Iterator[pa.RecordBatch], bits: int, tables: int) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        lists = batch.column(1)
        sizes = np.diff(np.asarray(lists.offsets))
        flat = np.asarray(lists.flatten(), np.float64)
        starts = np.concatenate([[0], np.cumsum(sizes)])
        codes = np.zeros((len(sizes), tables), np.int64)
        for dim in np.unique(sizes).tolist():
            rows = np.flatnonzero(sizes == dim)
            codes[rows] = sign_codes(unit(flat[starts[rows][:, None] + np.arange(dim)]), bits, tables)
        listed = pa.ListArray.from_arrays(pa.array(np.arange(0, codes.size + 1, tables), pa.int32()), pa.array(codes.ravel().astype(np.int32)))
        yield pa.RecordBatch.from_arrays([*batch.columns[:3], listed], ["class_id", "vector", "copies", "codes"])


def _compare(ids: np.ndarray, left: np.ndarray, right: np.ndarray, vectors: np.ndarray, copies: np.ndarray, codes: np.ndarray, table: int, threshold: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Links of the classes of two blocks (or of one with itself): class, number of linked rows, least class of its component."""
    same = not len(right)
    a = left
    b = left if same else right
    near = vectors[a] @ vectors[b].T >= threshold
    if same:
        np.fill_diagonal(near, False)
    for t in range(table):  # another table has brought these together
        near &= codes[a, t][:, None] != codes[b, t][None, :]
    links = np.zeros(len(ids), np.int64)
    links[a] += near @ copies[b]
    if not same:
        links[b] += near.T @ copies[a]
    i, j = np.nonzero(near)
    least = ids.copy()
    ai, bj = a[i], b[j]
    while len(i):
        old = least.copy()
        low = np.minimum(least[ai], least[bj])
        np.minimum.at(least, ai, low)
        np.minimum.at(least, bj, low)
        if (old == least).all():
            break
    some = np.flatnonzero(links)
    return ids[some], links[some], least[some]


def _linked(batches: Iterator[pa.RecordBatch], threshold: float) -> Iterator[pa.RecordBatch]:
    """Groups (table, dim, code, i, j) arrive sorted; one may go on in the next batch."""
    held: list[pa.RecordBatch] = []

    def finish(rows: pa.Table) -> pa.RecordBatch:
        key = np.stack([np.asarray(rows[c]) for c in ("table", "dim", "code", "i", "j")], axis=1)
        cuts = np.flatnonzero((key[1:] != key[:-1]).any(axis=1)) + 1
        ids_, copies_, block_ = (np.asarray(rows[c]) for c in ("class_id", "copies", "block"))
        lists = rows["vector"].combine_chunks()
        at, flat = np.asarray(lists.offsets, np.int64) - lists.offsets[0].as_py(), np.asarray(lists.flatten())
        codes_ = np.asarray(rows["codes"].combine_chunks().flatten()).reshape(len(key), -1)
        found = []
        for s, e in zip([0, *cuts.tolist()], [*cuts.tolist(), len(key)], strict=True):
            if e - s < 2:
                continue
            ids, copies, block, codes = ids_[s:e], copies_[s:e], block_[s:e], codes_[s:e]
            table, dim, _, i, j = key[s].tolist()
            vectors = unit(flat[at[s] : at[e]].astype(np.float64).reshape(-1, dim))
            found.append(_compare(ids, np.flatnonzero(block == i), np.flatnonzero(block == j) if i != j else np.zeros(0, np.int64), vectors, copies, codes, table, threshold))
        columns = [np.concatenate(x) for x in zip(*found, strict=True)] if found else [np.zeros(0, np.int64)] * 3
        return pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in columns], ["class_id", "links", "least"])

    names = ["table", "dim", "code", "i", "j"]
    for batch in batches:
        if not batch.num_rows:
            continue
        held.append(batch)
        last = [batch.column(batch.schema.get_field_index(c))[batch.num_rows - 1].as_py() for c in names]
        first = [batch.column(batch.schema.get_field_index(c))[0].as_py() for c in names]
        if first == last and len(held) > 1:
            continue
        rows = pa.Table.from_batches(held)
        key = np.stack([np.asarray(rows[c]) for c in names], axis=1)
        whole = int(np.flatnonzero((key != np.array(last)).any(axis=1)).max(initial=-1)) + 1
        if whole:
            yield finish(rows.slice(0, whole))
        held = rows.slice(whole).to_batches()
    if held:
        yield finish(pa.Table.from_batches(held))


def near_duplicates(vectors: DataFrame, *, threshold: float = 0.95, recall: float = 0.99, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """vec_id, n_links, component_id and kept of every vector."""
    spark = vectors.sparkSession
    show_package_to_workers(spark)
    # Vectors of floats travel as they are; all that is computed of them is in double precision.
    kind = "float" if vectors.schema[vector_col].dataType.simpleString() == "array<float>" else "double"
    rows = vectors.select(F.col(id_col).cast("long").alias("vec_id"), F.col(vector_col).cast(f"array<{kind}>").alias("vector"))
    usable = F.coalesce(F.forall("vector", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists("vector", lambda x: x != 0), F.lit(False))
    classes = rows.where(usable).groupBy("vector").agg(F.min("vec_id").alias("least_id"), F.count("*").alias("copies"))
    classes, _ = materialise(classes.where("least_id is not null").select(F.col("least_id").alias("class_id"), "vector", "copies"), "classes")
    bits, tables = choose_tables(classes.count(), threshold, recall)
    hashed, _ = materialise(classes.mapInArrow(lambda it: _hashed(it, bits, tables), f"class_id long, vector array<{kind}>, copies long, codes array<int>"), "hashed")
    entries = hashed.select("class_id", F.size("vector").alias("dim"), F.posexplode("codes").alias("table", "code"))
    sizes = entries.groupBy("table", "dim", "code").agg(F.count("*").alias("n")).where("n > 1")
    sizes, _ = materialise(sizes, "bucket-sizes")  # so that the join is of two exchanges, which Spark can deal anew for a crowded bucket
    blocks = F.ceil(F.col("n") / BLOCK).cast("int")
    placed = entries.join(sizes, ["table", "dim", "code"]).select("class_id", "table", "dim", "code", blocks.alias("m"), F.pmod(F.xxhash64("class_id"), blocks).cast("int").alias("block"))
    met = placed.select("*", F.explode(F.transform(F.sequence(F.lit(0), F.col("m") - 1), lambda x: F.struct(F.least(x, F.col("block")).alias("i"), F.greatest(x, F.col("block")).alias("j")))).alias("at"))
    full = met.join(hashed.select("class_id", "vector", "copies", "codes"), "class_id")
    key = ["table", "dim", "code", "i", "j"]
    full = full.select("table", "dim", "code", F.col("at.i").alias("i"), F.col("at.j").alias("j"), "block", "class_id", "copies", "vector", "codes")
    grouped = full.repartition(int(spark.conf.get("spark.sql.shuffle.partitions")), *key).sortWithinPartitions(*key, "class_id")
    found, _ = materialise(grouped.mapInArrow(lambda it: _linked(it, threshold), "class_id long, links long, least long"), "links")
    linked = connected_components(found.where("class_id <> least").select(F.col("class_id").alias("a"), F.col("least").alias("b")))
    summed = found.groupBy("class_id").agg(F.sum("links").alias("links"))
    named = classes.join(summed, "class_id", "left").join(linked.withColumnRenamed("id", "class_id"), "class_id", "left")
    named, _ = materialise(named.select(F.col("vector").alias("v"), (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n"), F.coalesce("component", "class_id").alias("c")), "named")
    component = F.coalesce("c", "vec_id")
    return rows.join(named, F.col("vector") == F.col("v"), "left").select("vec_id", F.coalesce("n", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), (F.col("vec_id") == component).alias("kept"))


def brute_force(vectors: list[tuple[int, list[float] | None]], threshold: float = 0.95) -> dict[int, tuple[int, int]]:
    """Links and component of each vector from all pairs, to measure recall on small tables."""
    good = [(i, unit(np.array([v], np.float64))[0]) for i, v in vectors if v and all(x is not None and math.isfinite(x) for x in v) and any(v)]
    out = {i: [0, i] for i, _ in vectors}
    parent = {i: i for i, _ in vectors}

    def root(i: int) -> int:
        while parent[i] != i:
            i = parent[i]
        return i

    for k, (i, v) in enumerate(good):
        for j, w in good[k + 1 :]:
            if len(v) == len(w) and v @ w >= threshold:
                out[i][0] += 1
                out[j][0] += 1
                a, b = sorted((root(i), root(j)))
                parent[b] = a
    return {i: (n, root(i)) for i, (n, _) in out.items()}
