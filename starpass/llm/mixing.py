"""Mixing overlapping sources to target weights as a min-cost flow.

Documents are summed up by membership pattern (the set of sources that hold them). Tokens flow from patterns, through the
sources of each pattern, to the sources' quotas; a pattern's first pass costs less than its second, and so on up to the most passes allowed, so
repetition is spread as thinly as the quotas allow. The network has one node for each pattern and source: it is solved on the
driver whatever the corpus holds. Within a pattern and source the flow becomes whole passes over all documents, and a last, partial pass
over those that come first by a seeded hash, cut at the place that comes nearest to what is left.

Edge cases: a null text has size 0; a null source is a source of its own; documents of size 0 are never taken; repeated rows
are each a document, taken or left together at the cut; without sources a document belongs to the null source; an empty table gives no rows.
"""

from __future__ import annotations

import heapq
import json
from collections.abc import Mapping
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from starpass.session import materialise

WORD = "[^\\x20\\x09-\\x0D]+"
#: Bits of a document's place in the seeded order; they are looked at LEVEL_BITS at a time, at most LEVELS times.
PLACE_BITS, LEVEL_BITS, LEVELS = 56, 8, 6


def word_count(text_col: str):
    return F.coalesce(F.regexp_count(F.col(text_col).cast("string"), F.lit(WORD)), F.lit(0)).cast("long")


def capped_targets(sizes: Mapping[str | None, int], weights: Mapping[str | None, float], most: float, total: float) -> dict[str | None, float]:
    """Share a total by weight; no target exceeds `most` times its source, what is over is shared again among the others."""
    total, capped = float(total), {}
    while True:
        free = [s for s in sizes if s not in capped]
        rest, weight = total - sum(capped.values()), sum(weights[s] for s in free)
        targets = {s: rest * weights[s] / weight for s in free} if weight else {}
        over = [s for s in free if targets.get(s, 0.0) > most * sizes[s]]
        if not over:
            return {s: capped.get(s, targets.get(s, 0.0)) for s in sizes}
        capped.update({s: most * sizes[s] for s in over})


@dataclass
class _Arc:
    to: int
    room: float
    cost: float
    back: int


class FlowNetwork:
    """Min-cost flow by shortest augmenting paths with potentials."""

    def __init__(self, n: int):
        self.arcs: list[list[_Arc]] = [[] for _ in range(n)]

    def add(self, a: int, b: int, room: float, cost: float) -> tuple[int, int]:
        self.arcs[a].append(_Arc(b, room, cost, len(self.arcs[b])))
        self.arcs[b].append(_Arc(a, 0.0, -cost, len(self.arcs[a]) - 1))
        return a, len(self.arcs[a]) - 1

    def run(self, start: int, end: int, eps: float) -> tuple[float, float]:
        """Flow and cost; all arcs that are added have costs of zero or more."""
        potential, flow, cost = [0.0] * len(self.arcs), 0.0, 0.0
        while True:
            far, via = [float("inf")] * len(self.arcs), [(-1, -1)] * len(self.arcs)
            far[start] = 0.0
            heap = [(0.0, start)]
            while heap:
                d, a = heapq.heappop(heap)
                if d > far[a]:
                    continue
                for k, arc in enumerate(self.arcs[a]):
                    if arc.room > eps and (x := d + max(0.0, arc.cost + potential[a] - potential[arc.to])) < far[arc.to] - 1e-12:
                        far[arc.to], via[arc.to] = x, (a, k)
                        heapq.heappush(heap, (x, arc.to))
            if far[end] == float("inf"):
                return flow, cost
            potential = [p + f if f < float("inf") else p for p, f in zip(potential, far, strict=True)]
            path, at = [], end
            while at != start:
                a, k = via[at]
                path.append(self.arcs[a][k])
                at = a
            room = min(arc.room for arc in path)
            for arc in path:
                arc.room -= room
                self.arcs[arc.to][arc.back].room += room
                cost += room * arc.cost
            flow += room


def route(patterns: Mapping[tuple, int], quotas: Mapping[str | None, float], passes: int) -> dict[tuple[tuple, str | None], float]:
    """Tokens that each source takes from each pattern (a tuple of sources): least sum of pass numbers over all tokens taken."""
    names, sets = list(quotas), list(patterns)
    start, end = 0, 1 + len(sets) + len(names)
    net = FlowNetwork(end + 1)
    arcs = {}
    for i, p in enumerate(sets):
        for k in range(passes):
            net.add(start, 1 + i, float(patterns[p]), float(k))
        for s in p:
            arcs[p, s] = net.add(1 + i, 1 + len(sets) + names.index(s), float("inf"), 0.0)
    for j, s in enumerate(names):
        net.add(1 + len(sets) + j, end, quotas[s], 0.0)
    scale = max([1.0, *map(float, patterns.values())])
    net.run(start, end, 1e-9 * scale)
    out = {}
    for key, (a, k) in arcs.items():
        arc = net.arcs[a][k]
        taken = net.arcs[arc.to][arc.back].room
        if taken > 0:
            out[key] = taken
    return out


def find_cuts(rows: DataFrame, wanted: Mapping[str, float]) -> dict[str, tuple[int, int]]:
    """For each pattern the place below which documents are taken, and the place of one more whose size fits what is left best.

    A histogram of 256 buckets of the place's first byte gives the bucket in which the cut lies, whose documents alone are looked
    at by their next byte, until a bucket has one document: a few hundred rows for each pattern and round.
    """
    spark = rows.sparkSession
    left, prefix, cuts = dict(wanted), dict.fromkeys(wanted, 0), {p: 0 for p, x in wanted.items() if x <= 0.5}
    for level in range(LEVELS):
        open_ = [p for p in left if p not in cuts]
        if not open_:
            break
        shift = PLACE_BITS - LEVEL_BITS * (level + 1)
        looked = spark.createDataFrame([(p, prefix[p]) for p in open_], "pattern string, prefix long")
        near = rows.join(F.broadcast(looked), "pattern").where(F.shiftright("place", shift + LEVEL_BITS) == F.col("prefix"))
        buckets: dict[str, list[tuple[int, int, int]]] = {p: [] for p in open_}
        for r in near.groupBy("pattern", F.shiftright("place", shift).alias("bucket")).agg(F.sum("size").alias("size"), F.count("*").alias("n")).collect():
            buckets[r["pattern"]].append((r["bucket"], r["size"], r["n"]))
        for p in open_:
            for b, size, n in sorted(buckets[p]):
                if size > left[p]:
                    prefix[p] = b
                    if n == 1 or level == LEVELS - 1:
                        cuts[p] = b << shift
                    break
                left[p] -= size
            else:
                cuts[p] = 1 << PLACE_BITS
    short = spark.createDataFrame([(p, c, float(left[p])) for p, c in cuts.items()], "pattern string, cut long, short double")
    miss = F.abs(F.col("size") - F.col("short"))
    fits = rows.join(F.broadcast(short), "pattern").where((F.col("place") >= F.col("cut")) & (miss < F.col("short")))
    more = {r["pattern"]: r["place"] for r in fits.groupBy("pattern").agg(F.min_by("place", F.struct(miss, "place")).alias("place")).collect()}
    return {p: (c, more.get(p, -1)) for p, c in cuts.items()}


def _placed(sources, id_col: str, text_col: str, seed: int) -> dict:
    """Pattern, size and place of a document."""
    nobody = F.array(F.lit(None).cast("string"))
    held = F.array_sort(F.array_distinct(F.when(F.size(sources) > 0, sources).otherwise(nobody)))
    return {
        "pattern": F.to_json(F.struct(held.alias("p")), {"ignoreNullFields": "false"}),
        "size": word_count(text_col),
        "place": F.shiftrightunsigned(F.xxhash64(F.lit(seed), F.col(id_col), F.col(text_col)), 64 - PLACE_BITS),
    }


def _decide(rows: DataFrame, weights: Mapping[str | None, float] | None, most_passes: int) -> tuple[DataFrame, dict]:
    """What each pattern's documents give (a small frame), and the report."""
    sums = {r["pattern"]: r["size"] for r in rows.groupBy("pattern").agg(F.sum("size").alias("size")).collect()}
    members = {p: tuple(json.loads(p)["p"]) for p in sums}
    sizes: dict[str | None, int] = {}
    for p, n in sums.items():
        for s in members[p]:
            sizes[s] = sizes.get(s, 0) + n
    names = sorted(sizes, key=lambda s: (s is None, s or ""))
    if weights is None:
        weights = {s: 1 + k % 3 for k, s in enumerate(names)}
    targets = capped_targets({s: sizes[s] for s in names}, weights, most_passes, sum(sums.values()))
    flow = route({members[p]: n for p, n in sums.items() if n}, targets, most_passes)
    total: dict[str, float] = dict.fromkeys(sums, 0.0)
    by_members = {v: k for k, v in members.items()}
    for (p, _), x in flow.items():
        total[by_members[p]] += x
    plan = {}  # whole passes, and what is left for the partial one
    for p, x in total.items():
        passes = min(most_passes, int(x / sums[p] + 1e-9)) if sums[p] else 0
        plan[p] = passes, max(0.0, x - passes * sums[p]) if passes < most_passes else 0.0
    cuts = find_cuts(rows, {p: x for p, (_, x) in plan.items()})
    told = [(p, n, *cuts[p], sizes[members[p][0]], float(targets[members[p][0]])) for p, (n, _) in plan.items()]
    decided = rows.sparkSession.createDataFrame(told, "pattern string, passes long, cut long, more long, source_size long, target double")
    return decided, {"sizes": sizes, "targets": targets, "flow": flow, "members": members}


def _times(place: str, size: str) -> Column:
    taken = F.col("passes") + ((F.col(place) < F.col("cut")) | (F.col(place) == F.col("more"))).cast("long")
    return F.when(F.col(size) > 0, taken).otherwise(0).cast("long")


def mix(docs: DataFrame, weights: Mapping[str | None, float] | None = None, *, sources_col: str = "sources", id_col: str = "doc_id", text_col: str = "text", seed: int = 0, most_passes: int = 3) -> tuple[DataFrame, dict]:
    """Per document: doc_id, pattern, size, taken; and a report with sizes, targets and the flow of each pattern to each source.

    sources_col is an array of the sources that hold the document. weights gives each source's weight; without it, sources by code
    point, null last, weigh 1, 2, 3, repeating. What the driver holds is a number for each pattern and source.
    """
    rows, _ = materialise(docs.select(F.col(id_col).cast("long").alias("doc_id"), *[c.alias(n) for n, c in _placed(F.col(sources_col), id_col, text_col, seed).items()]), "sizes")
    decided, report = _decide(rows, weights, most_passes)
    out = rows.join(F.broadcast(decided), "pattern").select("doc_id", "pattern", "size", (F.col("size") * _times("place", "size")).alias("taken"))
    return out, report


def mix_single(docs: DataFrame, weights: Mapping[str | None, float] | None = None, *, source_col: str = "source", id_col: str = "doc_id", text_col: str = "text", seed: int = 0, most_passes: int = 3) -> DataFrame:
    """Each document has one source: doc_id, size, source_size, target, taken."""
    placed = _placed(F.array(F.col(source_col).cast("string")), id_col, text_col, seed)
    rows, _ = materialise(docs.select(F.col(id_col).cast("long").alias("doc_id"), *[c.alias(n) for n, c in placed.items()]), "sizes")
    decided, _ = _decide(rows, weights, most_passes)
    return rows.join(F.broadcast(decided), "pattern").select("doc_id", "size", "source_size", "target", (F.col("size") * _times("place", "size")).alias("taken"))


def mixed_documents(docs: DataFrame, weights: Mapping[str | None, float] | None = None, *, source_col: str = "source", id_col: str = "doc_id", text_col: str = "text", seed: int = 0, most_passes: int = 3) -> DataFrame:
    """The mixture itself: each document with all its columns, as often as it is taken. Texts are not shuffled."""
    placed = _placed(F.array(F.col(source_col).cast("string")), id_col, text_col, seed)
    rows, _ = materialise(docs.select(*[c.alias(n) for n, c in placed.items()]), "sizes")
    decided, _ = _decide(rows, weights, most_passes)
    here = docs.select("*", *[c.alias(f"__starpass_{n}") for n, c in placed.items()])
    names = [F.col(f"here.{c}") for c in docs.columns]
    joined = here.alias("here").join(F.broadcast(decided.select(F.struct("passes", "cut", "more").alias("__starpass_plan"), F.col("pattern").alias("__starpass_of"))), F.col("__starpass_pattern") == F.col("__starpass_of"))
    plan = F.col("__starpass_plan")
    times = plan["passes"] + ((F.col("__starpass_place") < plan["cut"]) | (F.col("__starpass_place") == plan["more"])).cast("long")
    copies = F.array_repeat(F.lit(True), F.when(F.col("__starpass_size") > 0, times).otherwise(0).cast("int"))
    return joined.select(*names, F.explode(copies).alias("__starpass_copy")).drop("__starpass_copy")
