"""Near copies by exact Jaccard similarity of word shingles.

Two texts are near copies if the sets of their shingles overlap by at least SHARE of their union. Any such pair shares a shingle
among the first n - ceil(SHARE * n) + 1 of each set, whatever order of shingles all sets are read in; so these are listed by
shingle, members of a list are candidates, and nothing at or above the similarity is missed. Shingles that a sample of the documents
holds repeatedly come last in the order, so that common passages make few lists; the order changes costs, not results.

Equal sets are one class. Candidates are verified in two rounds: first the links that the SimHash search finds among the sets' fingerprints, and
the members of each list along a tree, at a cost linear in the list; then, in lists whose members the first round has not brought
into one component, those of different components, in blocks that are compared within a task and give only pairs that may be near. Before whole sets are compared, the sizes of two sets and their parities rule most candidates out: a parity is
a row of bits, about as many as the set has shingles, each flipped by every shingle that falls on it, so that two sets differ in at least as many
shingles as their parities in bits. The longer of two parities is folded to the shorter one's length, which keeps this so.

Edge cases: a null, empty or blank text has one shingle without words, so such texts are copies of each other; fewer words than a
shingle give one shingle; a null doc_id stands for a component only if all its ids are null; rows with one id and text stay or go
together; an empty table gives no rows. Shingles, sets and texts are told apart by 64-bit hashes.
"""

from __future__ import annotations

import itertools
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from starpass.llm.components import connected_components
from starpass.llm.simhash import ascii_words, majority_bits, near_pairs
from starpass.llm.tokens import sub_batches, text_slices
from starpass.session import materialise, release, show_package_to_workers, trim_executors

SEED = 42
#: The least Jaccard similarity, as a fraction.
SHARE = (4, 5)
#: Documents whose shingles are counted for the order, and the most shingles that are put last.
SAMPLE, MOST_COMMON = 20_000, 50_000
#: Bits of the table that tells which texts may be asked for again; an exact join stands behind it.
MARK_BITS = 1 << 24
#: Fewest and most bits of a set's parity, which has at least one for each shingle between these.
PARITY, MOST_PARITY = 512, 1 << 20
#: Differing bits of two fingerprints that the SimHash search still links in the first round.
RADIUS = 2
#: Members of a list that one member is compared with in the first round.
FAN = 64
#: Members of a block; a longer list is dealt out as pairs of blocks.
BLOCK = 512


def shingle_set(text: str | None, width: int) -> np.ndarray:
    """Sorted different hashes of a text's shingles."""
    import xxhash

    words = ascii_words(text)
    if len(words) < width:
        return np.array([xxhash.xxh64_intdigest(b" ".join(words), SEED)], np.uint64)
    return np.unique(np.array([xxhash.xxh64_intdigest(b" ".join(x), SEED) for x in zip(*(itertools.islice(words, i, None) for i in range(width)), strict=False)], np.uint64))


def _longs(arrays: list[np.ndarray]) -> pa.Array:
    ends = np.cumsum([0, *map(len, arrays)])
    return pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(np.concatenate([np.zeros(0, np.uint64), *arrays]).view(np.int64)))


def _rows(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    show_package_to_workers(docs.sparkSession)
    text = F.col(text_col).cast("string")
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), text.alias("text"), F.xxhash64(text).alias("text_key"))


def _shingled(batches: Iterator[pa.RecordBatch], width: int) -> Iterator[pa.RecordBatch]:
    for batch in text_slices(batches, 1):
        yield pa.RecordBatch.from_arrays([_longs([shingle_set(t, width) for t in batch.column(1).to_pylist()])], ["shingles"])


def common_shingles(rows: DataFrame, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Shingles that several documents of a bounded sample hold, sorted, and in how many."""
    every = max(1, rows.count() // SAMPLE)
    some = rows.where(F.pmod("text_key", F.lit(every)) == 0).select("doc_id", "text")
    counted = some.mapInArrow(lambda it: _shingled(it, width), "shingles array<long>").select(F.explode("shingles").alias("s")).groupBy("s").agg(F.count("*").alias("n")).where("n > 1")
    found = counted.orderBy(F.desc("n"), "s").limit(MOST_COMMON).toArrow()
    common, times = found["s"].to_numpy().view(np.uint64), found["n"].to_numpy()
    order = np.argsort(common)
    return common[order], times[order]


def prefix_of(shingles: np.ndarray, common: np.ndarray, times: np.ndarray) -> np.ndarray:
    """The shingles, common ones last, of which a set at the similarity must hold one among its own."""
    n = len(shingles)
    rank = np.zeros(n, np.int64)
    if len(common):
        at = np.minimum(np.searchsorted(common, shingles), len(common) - 1)
        rank = np.where(common[at] == shingles, times[at], 0)
    return shingles[np.lexsort((shingles, rank))[: n + 1 - -(-SHARE[0] * n // SHARE[1])]]


def parities(sets: list[np.ndarray]) -> list[np.ndarray]:
    """For each set the parity of its shingles, as 64-bit integers."""
    sizes = np.array([len(x) for x in sets], np.int64)
    bits = np.array([min(MOST_PARITY, max(PARITY, 1 << (len(x) - 1).bit_length())) for x in sets], np.int64)
    first = np.concatenate([[0], np.cumsum(bits)])
    at = np.concatenate([np.zeros(0, np.uint64), *sets]) >> np.uint64(32)
    at = (at & np.repeat(bits - 1, sizes).astype(np.uint64)).astype(np.int64) + np.repeat(first[:-1], sizes)
    flips = np.bincount(at, minlength=int(first[-1]))
    return np.split(np.packbits((flips & 1).astype(np.uint8), bitorder="little").view(np.uint64), first[1:-1] // 64) if sets else []


def _sketched(batches: Iterator[pa.RecordBatch], width: int, common: np.ndarray, times: np.ndarray) -> Iterator[pa.RecordBatch]:
    import xxhash

    for batch in text_slices(batches, 1):
        sets = [shingle_set(t, width) for t in batch.column(1).to_pylist()]
        of_set = np.array([xxhash.xxh64_intdigest(s.tobytes(), SEED) for s in sets], np.uint64).view(np.int64)
        sizes = np.array([len(s) for s in sets], np.int64)
        fp = np.concatenate([majority_bits(np.concatenate(sets[a:b]), sizes[a:b]) for a, b in sub_batches(sizes, 1 << 17)]).view(np.int64) if sets else np.zeros(0, np.int64)
        yield pa.RecordBatch.from_arrays(
            [batch.column(0), batch.column(2), pa.array(of_set), pa.array(sizes, pa.int32()), pa.array(fp), _longs(parities(sets)), _longs([prefix_of(s, common, times) for s in sets])],
            ["doc_id", "text_key", "of_set", "n", "fp", "parity", "prefix"],
        )


def _bit_words(marks: DataFrame) -> DataFrame:
    """A bit for each mark by its last bits, 64 in a row: at most MARK_BITS / 64 rows, whatever the input."""
    return marks.select(_word(F.col("mark")).alias("word"), F.expr("shiftleft(1L, cast(mark & 63 as int))").alias("bit")).groupBy("word").agg(F.bit_or("bit").alias("bits"))


def _word(mark: Column) -> Column:
    return F.shiftright(mark.bitwiseAND(F.lit(MARK_BITS - 1)), 6)


def _mark(doc_id: Column | str, text_key: Column | str) -> Column:
    return F.xxhash64(doc_id, text_key)


def _bit_table(marks: DataFrame) -> np.ndarray:
    words = _bit_words(marks).toArrow()
    table = np.zeros(MARK_BITS // 64, np.int64)
    table[words.column("word").to_numpy()] = words.column("bits").to_numpy()
    return table.view(np.uint64)


def _whole(batches: Iterator[pa.RecordBatch], width: int, table: np.ndarray) -> Iterator[pa.RecordBatch]:
    for batch in text_slices(batches, 1):
        mark = np.asarray(batch.column(0), np.int64)
        cell = (mark & (MARK_BITS - 1)).astype(np.uint64)
        batch = batch.filter(pa.array((table[(cell >> np.uint64(6)).astype(np.int64)] >> (cell & np.uint64(63)) & np.uint64(1)).astype(bool)))
        yield pa.RecordBatch.from_arrays([batch.column(0), _longs([shingle_set(t, width) for t in batch.column(1).to_pylist()])], ["mark", "shingles"])


def _joined(pairs: DataFrame, sides: DataFrame, wanted: Column, label: str) -> DataFrame:
    """The pairs (a, b) that are wanted by the columns n and shingles of both, as na, nb, left and right."""
    half, half_at = materialise(pairs.join(sides.select(F.col("of_set").alias("b"), F.col("n").alias("nb"), F.col("shingles").alias("right")), "b"), f"half-{label}")
    whole = half.join(sides.select(F.col("of_set").alias("a"), F.col("n").alias("na"), F.col("shingles").alias("left")), "a")
    found, _ = materialise(whole.where(wanted).select("a", "b"), label)
    _free(pairs.sparkSession, half_at)
    return found


def _free(spark: SparkSession, *paths: str) -> None:
    """Delete folders, and let Spark delete the shuffles behind them, which it does when the driver collects garbage."""
    release(spark, *paths)
    spark.sparkContext._jvm.System.gc()


def _folded(column: str, other: str) -> Column:
    """A parity at the length of the other, which for sets of like sizes is its own, twice or half of it. Parities are powers of two, bits their shingles' last ones."""
    n = F.size(other)
    return F.when(F.size(column) > n, F.zip_with(F.slice(column, F.lit(1), n), F.slice(column, n + 1, n), lambda x, y: x.bitwiseXOR(y))).otherwise(F.col(column))


def _verified(pairs: DataFrame, classes: DataFrame, rows: DataFrame, width: int) -> DataFrame:
    """The pairs (a, b) whose sets overlap enough. Whole sets are made only of those that sizes and parities leave open."""
    sides = classes.select("of_set", "n", "parity")
    sized = pairs.distinct().join(sides.toDF("a", "na", "pa"), "a").join(sides.toDF("b", "nb", "pb"), "b")
    apart = F.aggregate(F.zip_with(_folded("pa", "pb"), _folded("pb", "pa"), lambda x, y: F.bit_count(x.bitwiseXOR(y))), F.lit(0), lambda acc, x: acc + x)
    # At the similarity the sets differ in (1 - share) / (1 + share) of both sizes together, at most.
    possible = (SHARE[1] * F.least("na", "nb") >= SHARE[0] * F.greatest("na", "nb")) & (apart * (SHARE[1] + SHARE[0]) <= (SHARE[1] - SHARE[0]) * (F.col("na") + F.col("nb")))
    hopeful, hopeful_at = materialise(sized.where(possible).select("a", "b"), "hopeful")
    ends = hopeful.select(F.explode(F.array("a", "b")).alias("of_set")).distinct()
    asked, asked_at = materialise(ends.join(classes, "of_set").select("of_set", "n", _mark("least.doc_id", "least.text_key").alias("mark")), "asked")
    table = _bit_table(asked)
    made = rows.select(_mark("doc_id", "text_key").alias("mark"), "text").mapInArrow(lambda it: _whole(it, width, table), "mark long, shingles array<long>")
    sets, sets_at = materialise(asked.join(made, "mark").select("of_set", "n", "shingles").dropDuplicates(["of_set"]), "sets")
    both, sum_n = F.size(F.array_intersect("left", "right")), F.col("na") + F.col("nb")
    links = _joined(hopeful, sets, (SHARE[0] + SHARE[1]) * both >= SHARE[0] * sum_n, "links")
    _free(rows.sparkSession, hopeful_at, asked_at, sets_at)
    return links


def _fingerprint_pairs(classes: DataFrame) -> DataFrame:
    """Sets (a, b) whose fingerprints the SimHash search links: the least set of each fingerprint stands for it, and meets the others of its own."""
    least = classes.groupBy("fp").agg(F.min("of_set").alias("a"))
    fps, _ = materialise(least, "fingerprints")
    own = classes.select("fp", F.col("of_set").alias("b")).join(fps, "fp").where("a <> b").select("a", "b")
    links = near_pairs(fps.select("fp"), RADIUS).toDF("fa", "fb")
    named = links.join(fps.toDF("fa", "a"), "fa").join(fps.toDF("fb", "b"), "fb").select("a", "b")
    return own.unionAll(named)


def _tree_pairs(lists: DataFrame) -> DataFrame:
    """Each member with its parent, by places in the list."""
    placed = lists.select("members", F.posexplode("members").alias("i", "b")).where("i > 0")
    return placed.select(F.get("members", F.floor((F.col("i") - 1) / FAN).cast("int")).alias("a"), "b")


def _fold(parity: np.ndarray, words: int) -> np.ndarray:
    return parity if parity.shape[-1] == words else parity[..., :words] ^ parity[..., words:]


def _may_be_near(sets: np.ndarray, component: np.ndarray, n: np.ndarray, parity: list[np.ndarray], block: np.ndarray, i: int, j: int) -> list[tuple[np.ndarray, np.ndarray]]:
    """Pairs of members of blocks i and j, of different components, that sizes and parities leave open."""
    words = np.array([len(p) for p in parity])
    left, right = np.flatnonzero(block == i), np.flatnonzero(block == j)
    out = []
    for w in np.unique(words[left]).tolist():
        for v in (w, 2 * w, w // 2):
            other = right[words[right] == v]
            if not len(other):
                continue
            theirs = _fold(np.stack([parity[k] for k in other.tolist()]), min(v, w))
            for k in left[words[left] == w].tolist():
                open_ = (component[other] != component[k]) & (SHARE[1] * np.minimum(n[other], n[k]) >= SHARE[0] * np.maximum(n[other], n[k]))
                if i == j:
                    open_ &= sets[other] > sets[k]
                some = np.flatnonzero(open_)
                if len(some):
                    apart = np.bitwise_count(theirs[some] ^ _fold(parity[k], min(v, w))).sum(axis=1, dtype=np.int64)
                    near = other[some[apart * (SHARE[1] + SHARE[0]) <= (SHARE[1] - SHARE[0]) * (n[other[some]] + n[k])]]
                    if len(near):
                        out.append((np.full(len(near), sets[k]), sets[near]))
    return out


def _compared(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Groups (list_id, i, j) arrive sorted; one may go on in the next batch."""
    held: list[pa.RecordBatch] = []

    def finish(rows: pa.Table) -> pa.RecordBatch:
        rows = rows.combine_chunks()
        list_id, i, j, block, sets, component, n = (np.asarray(rows[c]).astype(np.int64) for c in ("list_id", "i", "j", "block", "of_set", "component", "n"))
        lists = rows["parity"].combine_chunks()
        at, flat = np.asarray(lists.offsets, np.int64) - lists.offsets[0].as_py(), np.asarray(lists.flatten()).view(np.uint64)
        cuts = [0, *(np.flatnonzero((np.diff(list_id) != 0) | (np.diff(i) != 0) | (np.diff(j) != 0)) + 1).tolist(), len(i)]
        found = [pair for s, e in zip(cuts[:-1], cuts[1:], strict=True) for pair in _may_be_near(sets[s:e], component[s:e], n[s:e], [flat[at[k] : at[k + 1]] for k in range(s, e)], block[s:e], int(i[s]), int(j[s]))]
        a, b = (np.concatenate([np.zeros(0, np.int64), *(x[k] for x in found)]) for k in (0, 1))
        return pa.RecordBatch.from_arrays([pa.array(np.minimum(a, b)), pa.array(np.maximum(a, b))], ["a", "b"])

    for batch in batches:
        if not batch.num_rows:
            continue
        held.append(batch)
        key = np.stack([np.asarray(batch.column(k)).astype(np.int64) for k in range(3)], axis=1)
        last = int(np.flatnonzero((key != key[-1]).any(axis=1)).max(initial=-1)) + 1
        before = np.array([held[0].column(k)[0].as_py() for k in range(3)])
        if not last and (before == key[-1]).all():
            continue  # all that is held is one group
        done = pa.Table.from_batches([*held[:-1], batch.slice(0, last)])
        if done.num_rows:
            yield finish(done)
        held = [batch.slice(last)]
    if held:
        yield finish(pa.Table.from_batches(held))


def _open_pairs(lists: DataFrame, linked: DataFrame, classes: DataFrame) -> DataFrame:
    """Members of a list that are in different components, where sizes and parities leave it open whether they are near."""
    flat = lists.where(F.size("members") > 2).select("list_id", F.size("members").alias("size"), F.explode("members").alias("of_set"))
    named = flat.join(linked, F.col("of_set") == F.col("id"), "left").select("list_id", "size", "of_set", F.coalesce("component", "of_set").alias("component"))
    named, _ = materialise(named, "named-lists")
    mixed, _ = materialise(named.groupBy("list_id").agg(F.min("component").alias("low"), F.max("component").alias("high")).where("low <> high").select("list_id"), "mixed-lists")
    blocks = F.ceil(F.col("size") / BLOCK).cast("int")
    placed = named.join(mixed, "list_id", "left_semi").select("list_id", "of_set", "component", blocks.alias("m"), F.pmod(F.xxhash64("of_set"), blocks).cast("int").alias("block"))
    met = placed.select("*", F.explode(F.transform(F.sequence(F.lit(0), F.col("m") - 1), lambda x: F.struct(F.least(x, F.col("block")).alias("i"), F.greatest(x, F.col("block")).alias("j")))).alias("at"))
    full = met.join(classes.select("of_set", "n", "parity"), "of_set").select("list_id", F.col("at.i").alias("i"), F.col("at.j").alias("j"), "block", "of_set", "component", "n", "parity")
    tasks = int(lists.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return full.repartition(tasks, "list_id", "i", "j").sortWithinPartitions("list_id", "i", "j").mapInArrow(_compared, "a long, b long")


def near_copies(docs: DataFrame, *, width: int = 5, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, text_key (xxhash64 of the text) and, of its component, the least_id and least_key of every document."""
    rows = _rows(docs, id_col, text_col)
    common, times = common_shingles(rows, width)
    sketches, sketches_at = materialise(rows.mapInArrow(lambda it: _sketched(it, width, common, times), "doc_id long, text_key long, of_set long, n int, fp long, parity array<long>, prefix array<long>"), "sketches")
    least = F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "text_key")
    classes, classes_at = materialise(sketches.groupBy("of_set").agg(F.first("n").alias("n"), F.first("fp").alias("fp"), F.first("parity").alias("parity"), F.min(least).alias("least")), "classes")
    listed = sketches.select("of_set", F.explode("prefix").alias("shingle")).groupBy("shingle").agg(F.array_sort(F.collect_set("of_set")).alias("members"))
    lists, lists_at = materialise(listed.where(F.size("members") > 1).select("members").distinct().withColumn("list_id", F.monotonically_increasing_id()), "lists")
    narrow, _ = materialise(sketches.select("doc_id", "text_key", "of_set"), "members")
    _free(docs.sparkSession, sketches_at)
    trim_executors(docs.sparkSession)  # before the Python workers that verify links
    sketches = narrow
    links = _verified(_fingerprint_pairs(classes).unionAll(_tree_pairs(lists)), classes, rows, width)
    links = links.unionAll(_verified(_open_pairs(lists, connected_components(links), classes), classes, rows, width))
    linked = connected_components(links)
    of, _ = materialise(classes.join(linked, F.col("of_set") == F.col("id"), "left").select("of_set", "least", F.coalesce("component", "of_set").alias("component")), "members")
    _free(docs.sparkSession, classes_at, lists_at)
    lowest, _ = materialise(of.groupBy("component").agg(F.min("least").alias("lowest")), "lowest")
    named, _ = materialise(of.join(lowest, "component").select("of_set", "lowest"), "named")
    return sketches.join(named, "of_set").select("doc_id", "text_key", F.col("lowest.doc_id").alias("least_id"), F.col("lowest.text_key").alias("least_key"))


def keep_first(docs: DataFrame, *, width: int = 5, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One document, the smallest id, of each component of near copies."""
    found = near_copies(docs, width=width, id_col=id_col, text_col=text_col)
    other = ~(F.col("doc_id").eqNullSafe(F.col("least_id")) & (F.col("text_key") == F.col("least_key")))
    gone, _ = materialise(found.where(other).select(_mark("doc_id", "text_key").alias("mark")).distinct(), "gone")
    # Rows whose bit is not set stay without a shuffle; the others are looked up.
    marked = docs.withColumn("__mark", _mark(F.col(id_col).cast("long"), F.xxhash64(F.col(text_col).cast("string")))).withColumn("__word", _word(F.col("__mark")))
    flagged = marked.join(F.broadcast(_bit_words(gone).toDF("__word", "__bits")), "__word", "left").withColumn("__flag", F.expr("coalesce(shiftright(__bits, cast(__mark & 63 as int)) & 1, 0) = 1"))
    return flagged.where(~F.col("__flag")).select(*docs.columns).unionAll(flagged.where("__flag").join(gone.toDF("__mark"), "__mark", "left_anti").select(*docs.columns))
