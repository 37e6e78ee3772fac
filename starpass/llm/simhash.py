"""SimHash near-duplicates by a generalised pigeonhole search.

Fingerprints are cut into partitions of correlated bits. If the partitions' thresholds sum to radius - partitions + 1, two
fingerprints within the radius agree in some partition up to its threshold; a threshold of -1 drops a partition. The
partition count and the thresholds come from a dynamic programme over estimated candidates, which uses bit statistics of all
fingerprints. Rows probe the partitions, pairs are verified on all 64 bits.

Copies are collapsed first: the search runs over different fingerprints. How the members of a bucket find each other is chosen by the
same kind of cost: n members make n * n / 2 pairs, or name n times the points within half the radius of them, and two fingerprints
are within the radius exactly if one names a point within half the radius, rounded up, that the other names within half the radius, rounded
down. Both ways are exact for every radius; the second is taken where it is the cheaper one, so no bucket costs more than its members times a constant.

Edge cases: a null, empty or blank text has fingerprint zero, which links like any other; fewer words than a shingle give
one shingle; repeated rows each get a row; a null doc_id never stands for a component; an empty table gives no rows; columns other
than the id and the text are not read.
"""

from __future__ import annotations

import itertools
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from starpass.llm.components import connected_components
from starpass.llm.tokens import give_back, sub_batches, text_slices
from starpass.session import materialise, show_package_to_workers

SEED = 42
#: Different fingerprints of which all pairs are looked at to estimate candidates.
SAMPLE = 2000
MOST_SHINGLES = 1 << 17
_LOWER = bytes(range(65)) + bytes(range(97, 123)) + bytes(range(91, 256))


def _bit_sums(hashes: np.ndarray) -> np.ndarray:
    total = np.zeros(64, np.int64)
    for i in range(0, len(hashes), MOST_SHINGLES):
        total += np.unpackbits(hashes[i : i + MOST_SHINGLES].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return total


def ascii_words(text: str | None) -> list[bytes]:
    """Words between ASCII white space, with ASCII capitals lowered."""
    return text.encode("utf-8", "surrogatepass").translate(_LOWER).split() if text else []


def fingerprints(texts: list[str | None], width: int) -> np.ndarray:
    """Unsigned 64-bit fingerprints of whole texts."""
    import xxhash

    digest = xxhash.xxh64_intdigest
    hashes: list[int] = []
    counts = []
    for t in texts:
        words = ascii_words(t)
        before = len(hashes)
        if len(words) < width:
            if words:
                hashes.append(digest(b" ".join(words), SEED))
        else:
            hashes.extend(digest(b" ".join(x), SEED) for x in zip(*(itertools.islice(words, i, None) for i in range(width)), strict=False))
        counts.append(len(hashes) - before)
    return majority_bits(np.array(hashes, "<u8"), np.array(counts, np.int64))


def majority_bits(h: np.ndarray, n: np.ndarray) -> np.ndarray:
    """For each run of n hashes the number whose bits are set in over half of them."""
    ends = np.cumsum(n)
    sums = np.zeros((len(n), 64), np.int64)
    for a, b in sub_batches(n, MOST_SHINGLES):
        lo, hi = int(ends[a] - n[a]), int(ends[b - 1])
        if b - a == 1:
            sums[a] = _bit_sums(h[lo:hi])
        elif hi > lo:
            bits = np.unpackbits(h[lo:hi].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
            some = np.flatnonzero(n[a:b]) + a
            sums[some] = np.add.reduceat(bits, (ends - n)[some] - lo, axis=0, dtype=np.int64)
    return np.packbits(2 * sums > n[:, None], axis=1, bitorder="little").view("<u8").ravel()


def _sketched(batches: Iterator[pa.RecordBatch], width: int) -> Iterator[pa.RecordBatch]:
    for batch in text_slices(batches, 1):
        fp = fingerprints(batch.column(1).to_pylist(), width)
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(fp.view(np.int64), pa.int64()), *batch.columns[2:]], ["doc_id", "fp", *batch.schema.names[2:]])


def sketch(docs: DataFrame, *, width: int, id_col: str = "doc_id", text_col: str = "text", also: str | None = None) -> DataFrame:
    """doc_id and the fingerprint as a signed 64-bit integer; also: a long column to carry along."""
    show_package_to_workers(docs.sparkSession)
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"), *([F.col(also).alias("also")] if also else []))
    return rows.mapInArrow(lambda it: _sketched(it, width), "doc_id long, fp long" + ", also long" * bool(also))


def _hex(column: str) -> Column:
    return F.lower(F.lpad(F.hex(column), 16, "0"))


# -- the plan of the search


def _bit_table(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    total, n = np.zeros((64, 64)), 0
    for batch in batches:
        fp = np.asarray(batch.column(0), np.int64)
        bits = np.unpackbits(fp.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").astype(np.float32)
        total += bits.T @ bits
        n += len(fp)
    cells = np.append(total.ravel().astype(np.int64), n)
    yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(cells)), pa.int32()), pa.array(cells, pa.int64())], ["cell", "n"])


def bit_statistics(fps: DataFrame) -> tuple[int, np.ndarray]:
    """Number of fingerprints, and how many have bits i and j both set (64 by 64 numbers, whatever the input)."""
    rows = fps.select("fp").mapInArrow(_bit_table, "cell int, n long").groupBy("cell").agg(F.sum("n").alias("n")).collect()
    cells = np.zeros(64 * 64 + 1)
    for r in rows:
        cells[r["cell"]] = r["n"]
    return int(cells[-1]), cells[:-1].reshape(64, 64)


def correlated_groups(n: int, both: np.ndarray, m: int) -> list[list[int]]:
    """m groups of about equal size; each is grown from the bit that is least like those taken, by the highest mean correlation."""
    p = np.diag(both) / max(n, 1)
    spread = np.sqrt(np.maximum(p * (1 - p), 1e-9))
    like = np.abs((both / max(n, 1) - np.outer(p, p)) / np.outer(spread, spread))
    left, groups = set(range(64)), []
    for k in range(m):
        size = len(left) // (m - k)
        taken = [b for g in groups for b in g]
        group = [min(sorted(left), key=lambda b: like[b, taken].sum() if taken else -like[b].sum())]
        left.discard(group[0])
        while len(group) < size:
            best = max(sorted(left), key=lambda b: like[b, group].mean())
            group.append(best)
            left.discard(best)
        groups.append(sorted(group))
    return groups


def sample_differences(fps: DataFrame) -> np.ndarray:
    """The exclusive or of all pairs of a bounded sample of the fingerprints, the first by their hash."""
    fp = fps.select("fp").orderBy(F.xxhash64("fp"), "fp").limit(SAMPLE).toArrow()["fp"].to_numpy().view(np.uint64)
    i, j = np.triu_indices(len(fp), 1)
    return fp[i] ^ fp[j]


def estimated_pairs(n: int, differences: np.ndarray, group: list[int], radius: int) -> list[float]:
    """Pairs expected within 0, 1, ..., radius differences in a partition of bits, by their share in the sample, whatever the bits' correlations."""
    mask = np.uint64(sum(1 << b for b in group))
    apart = np.bincount(np.bitwise_count(differences & mask), minlength=radius + 1)[: radius + 1]
    return list(np.cumsum(apart) / max(1, len(differences)) * n * n / 2)


def allot_thresholds(costs: list[list[float]], radius: int) -> tuple[float, list[int]]:
    """The cheapest thresholds (-1 to radius) that sum to radius - partitions + 1. costs[i][t]: cost of threshold t in partition i."""
    want = radius - len(costs) + 1
    best: dict[int, tuple[float, list[int]]] = {0: (0.0, [])}
    for cost in costs:
        new: dict[int, tuple[float, list[int]]] = {}
        for total, (spent, chosen) in best.items():
            for t in range(-1, radius + 1):
                x = spent + (cost[t] if t >= 0 else 0)
                if total + t not in new or x < new[total + t][0]:
                    new[total + t] = (x, [*chosen, t])
        best = new
    return best[want]


def plan_search(fps: DataFrame, radius: int) -> list[tuple[list[int], int]]:
    """Partitions and their thresholds; those with threshold -1 are left out."""
    n, both = bit_statistics(fps)
    differences = sample_differences(fps)
    plans = []
    for m in range(1, radius + 3):
        groups = correlated_groups(n, both, m)
        costs = []
        for g in groups:
            pairs = estimated_pairs(n, differences, g, radius)
            probes = [n * sum(math.comb(len(g), d) for d in range(t + 1)) for t in range(radius + 1)]
            costs.append([a + b for a, b in zip(pairs, probes, strict=True)])
        cost, thresholds = allot_thresholds(costs, radius)
        plans.append((cost, m, [(g, t) for g, t in zip(groups, thresholds, strict=True) if t >= 0]))
    return min(plans, key=lambda x: x[:2])[2]


# -- the search


def _as_long(bits: list[int] | tuple[int, ...]) -> int:
    value = sum(1 << b for b in bits)
    return value - (1 << 64) if value >> 63 else value


def _flips(bits: list[int], most: int) -> list[int]:
    return [_as_long(c) for d in range(most + 1) for c in itertools.combinations(bits, d)]


def _within(radius: int):
    return F.bit_count(F.col("a").bitwiseXOR(F.col("b"))) <= radius


def points_named(radius: int) -> int:
    """Points within half the radius, rounded up."""
    return sum(math.comb(64, d) for d in range((radius + 1) // 2 + 1))


def near_pairs(fps: DataFrame, radius: int, bucket: int | None = None) -> DataFrame:
    """Links (a, b) among different fingerprints: their components are those of all pairs within the radius.

    bucket: members from which on naming points is cheaper than pairing them up; by default where the costs are equal.
    """
    bucket = 2 * points_named(radius) if bucket is None else bucket
    plan = plan_search(fps, radius)
    give_back()
    parts = F.array(*[F.struct(F.lit(i).alias("part"), F.col("fp").bitwiseAND(F.lit(_as_long(g))).alias("block")) for i, (g, _) in enumerate(plan)])
    keys = fps.select("fp", F.inline(parts))
    sizes = keys.groupBy("part", "block").agg(F.count("*").alias("n"))
    if all(t == 0 for _, t in plan):
        sizes = sizes.where("n > 1")
    sizes, _ = materialise(sizes, "bucket-sizes")  # so that the join is of two exchanges, which Spark can deal anew for a crowded bucket
    listed, _ = materialise(keys.join(sizes, ["part", "block"]), "buckets")
    probed = listed.where(F.col("n") <= bucket)
    flips = F.array(*[F.array(*map(F.lit, _flips(g, t))) for g, t in plan])
    asks = keys.withColumn("block", F.explode(F.transform(F.get(flips, F.col("part")), lambda x: F.col("block").bitwiseXOR(x)))) if any(t for _, t in plan) else listed
    left = probed.select("part", "block", F.col("fp").alias("a"))
    right = (asks if asks is not listed else probed).select("part", "block", F.col("fp").alias("b"))
    pairs = left.join(right, ["part", "block"]).where((F.col("a") < F.col("b") if asks is listed else F.col("a") != F.col("b")) & _within(radius)).select("a", "b")
    crowded = listed.where(F.col("n") > bucket)
    heavy = crowded.select("fp")
    if asks is not listed:
        heavy = heavy.unionAll(asks.join(crowded.select("part", "block").distinct(), ["part", "block"], "left_semi").select("fp"))
    return pairs.unionAll(shared_points(heavy.distinct(), radius))


def shared_points(fps: DataFrame, radius: int) -> DataFrame:
    """Links whose components are those of all pairs within the radius, at a cost linear in the fingerprints.

    A point is named by a bounded number of fingerprints, however many there are; each is linked to the least of those closer to it.
    """
    near, far = radius // 2, (radius + 1) // 2
    bits = list(range(64))
    flips = F.array(*[F.struct(F.lit(x).alias("flip"), F.lit(bin(x & (1 << 64) - 1).count("1") <= near).alias("near")) for x in _flips(bits, far)])
    points = fps.select("fp", F.explode(flips).alias("x")).select("fp", F.col("fp").bitwiseXOR(F.col("x.flip")).alias("point"), F.col("x.near").alias("near"))
    named = points.groupBy("point").agg(F.min(F.when(F.col("near"), F.col("fp"))).alias("a"), F.collect_list("fp").alias("by")).where("a is not null and size(by) > 1")
    return named.select("a", F.explode("by").alias("b")).where("a <> b").distinct()


def near_duplicates(docs: DataFrame, *, width: int = 5, radius: int = 2, bucket: int | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, fingerprint (16 hex digits) and component_id of every document."""
    sketches, _ = materialise(sketch(docs, width=width, id_col=id_col, text_col=text_col), "sketches")
    fps, _ = materialise(sketches.groupBy("fp").agg(F.min("doc_id").alias("least")), "fingerprints")
    linked = connected_components(near_pairs(fps, radius, bucket))
    of, _ = materialise(fps.join(linked, F.col("fp") == F.col("id"), "left").select("fp", "least", F.coalesce("component", "fp").alias("component")), "members")
    lowest, _ = materialise(of.groupBy("component").agg(F.min("least").alias("component_id")), "lowest")
    named, _ = materialise(of.join(lowest, "component").select("fp", "component_id"), "named")
    return sketches.join(named, "fp").select("doc_id", _hex("fp").alias("fingerprint"), "component_id")


def keep_first(docs: DataFrame, *, width: int = 5, radius: int = 2, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The documents without those that a smaller doc_id of their component stands for.

    Rows are told apart by id and text, so that rows which repeat an id go only by their own text. Rows with a null id stay; rows
    without any other copy stay; null and blank texts are copies of each other; an empty table gives no rows.
    """
    key = F.xxhash64(F.col(text_col).cast("string"))
    found = near_duplicates(docs, width=width, radius=radius, id_col=id_col, text_col=text_col)
    smaller = found.where(F.col("doc_id") != F.col("component_id")).select("doc_id", "fingerprint").distinct()
    keyed = sketch(docs.withColumn("__starpass_key", key), width=width, id_col=id_col, text_col=text_col, also="__starpass_key")
    gone = keyed.withColumn("fingerprint", _hex("fp")).join(smaller, ["doc_id", "fingerprint"], "left_semi").select(F.col("doc_id").alias("__starpass_gone"), F.col("also").alias("__starpass_key")).distinct()
    gone, _ = materialise(gone, "gone")
    return docs.join(gone, (F.col(id_col).cast("long") == F.col("__starpass_gone")) & (key == F.col("__starpass_key")), "left_anti")
