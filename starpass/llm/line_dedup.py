"""Reversible line deduplication: exact references of keys to documents behind sharded cuckoo filters.

A line's key is its trimmed, lower-cased text, held as 128 hash bits. The exact table has a row for each key and document that
holds it; counts and the largest holder come from it, so insertions and deletions of documents are exact and undo each other.
Keys are dealt out to shards, and each shard has cuckoo filters of the keys that the table holds. Of the keys of new documents only those that
their shard's filters let through are looked up in the table. Filters are read, grown and written by tasks that hold one shard
at a time: nothing is collected or sent to all executors. What travels by shard are different keys, so a line that many documents hold
weighs no more than any other; references meet their counts in joins that Spark can deal anew.

The query and the pipeline's stage insert all documents into a new index and take from its table what each document loses.

Edge cases: a null or empty text is one empty line; keys shorter than the least length always stay; a document that repeats a
line counts once; of the lines of a repeated key only those in the largest doc_id stay, all of them; rows that repeat a
doc_id are one document for the counts and are each cleaned; a null doc_id counts as a document, smaller than all others; documents that are inserted again change nothing; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from starpass.llm.tokens import text_slices
from starpass.session import materialise, release, show_package_to_workers

#: The ASCII white space that is trimmed.
BLANK = " \t\n\x0b\x0c\r"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Seed of the second half of a key's hash; the first is Spark's own 42.
SECOND_SEED = 7
#: Fewest shards, and the input partitions for which one more is taken.
SHARDS, PARTITIONS_PER_SHARD = 64, 8


def line_keys(text: Column) -> Column:
    """The different keys of a text."""
    lines = F.split(F.coalesce(text, F.lit("")), "\n", -1)
    return F.array_distinct(F.transform(lines, lambda x: F.translate(F.btrim(x, F.lit(BLANK)), UPPER, LOWER)))


def references(docs: DataFrame, *, least_length: int = 20, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(h1, h2, doc_id): one row for each document and key of at least so many characters."""
    long = F.filter(line_keys(F.col(text_col).cast("string")), lambda x: F.char_length(x) >= least_length)
    # explode_outer: for explode Spark would add a filter that computes all keys a second time.
    keys = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.explode_outer(long).alias("key")).where("key is not null")
    return keys.select(F.xxhash64("key").alias("h1"), F.xxhash64(F.lit(SECOND_SEED), "key").alias("h2"), "doc_id")


def candidate_keys(refs: DataFrame, least_docs: int) -> DataFrame:
    """(h1, h2) of keys in enough rows: all repeated keys, and those that only repeated rows bring up."""
    return refs.groupBy("h1", "h2").agg(F.count("*").alias("n")).where(F.col("n") >= least_docs).select("h1", "h2")


def repeated_keys(refs: DataFrame, least_docs: int) -> DataFrame:
    """(h1, h2, n_docs, last_doc) of keys in enough documents."""
    each = refs.groupBy("h1", "h2", "doc_id").agg(F.count("*").alias("rows"))
    counted = each.groupBy("h1", "h2").agg(F.count("*").alias("n_docs"), F.max("doc_id").alias("last_doc"))
    return counted.where(F.col("n_docs") >= least_docs).select("h1", "h2", "n_docs", "last_doc")


class CuckooFilter:
    """16-bit fingerprints in buckets of four; a key has two buckets, and its fingerprint can be taken out again."""

    SLOTS = 4

    def __init__(self, capacity: int):
        self.n_buckets = 1 << max(2, int(np.ceil(np.log2(max(1, capacity) / 0.8 / self.SLOTS))))
        self.table = np.zeros((self.n_buckets, self.SLOTS), np.uint16)

    def _places(self, h1: np.ndarray, h2: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        mark = (h2.view(np.uint64) >> np.uint64(48)).astype(np.uint16)
        mark = np.where(mark == 0, 1, mark).astype(np.uint16)
        first = (h1.view(np.uint64) >> np.uint64(20)).astype(np.int64) & (self.n_buckets - 1)
        return mark, first, self._other(first, mark)

    def _other(self, bucket: np.ndarray, mark: np.ndarray) -> np.ndarray:
        return bucket ^ ((mark.astype(np.int64) * 0x5BD1E995) & (self.n_buckets - 1))

    def contains(self, h1: np.ndarray, h2: np.ndarray) -> np.ndarray:
        mark, a, b = self._places(np.asarray(h1, np.int64), np.asarray(h2, np.int64))
        return ((self.table[a] == mark[:, None]) | (self.table[b] == mark[:, None])).any(axis=1)

    def insert(self, h1: np.ndarray, h2: np.ndarray) -> bool:
        """Add keys; False if some found no place, and the filter must be built anew with more room."""
        marks, firsts, others = self._places(np.asarray(h1, np.int64), np.asarray(h2, np.int64))
        left = np.arange(len(marks))
        for bucket in (firsts, others):  # all that find a free slot, at once
            order = left[np.argsort(bucket[left], kind="stable")]
            b = bucket[order]
            rank = np.arange(len(b)) - np.searchsorted(b, b)
            slot = (self.table[b] != 0).sum(axis=1) + rank
            ok = (slot < self.SLOTS) & (self.table[b, np.minimum(slot, self.SLOTS - 1)] == 0)
            self.table[b[ok], slot[ok]] = marks[order[ok]]
            left = order[~ok]
        return all(self._kick(int(marks[k]), int(firsts[k]), int(others[k])) for k in left.tolist())

    def _kick(self, mark: int, first: int, other: int) -> bool:
        """Place one mark, moving others to their second buckets if need be."""
        at = first
        for step in range(500):
            for bucket in (first, other) if not step else (at,):
                free = np.flatnonzero(self.table[bucket] == 0)
                if len(free):
                    self.table[bucket, free[0]] = mark
                    return True
            slot = (mark + step) % self.SLOTS
            mark, self.table[at, slot] = int(self.table[at, slot]), mark
            at = int(self._other(np.array([at]), np.array([mark], np.uint16))[0])
        return False

    def remove(self, h1: np.ndarray, h2: np.ndarray) -> None:
        """Take out keys that were inserted."""
        for mark, a, b in zip(*(x.tolist() for x in self._places(np.asarray(h1, np.int64), np.asarray(h2, np.int64))), strict=True):
            for bucket in (a, b):
                found = np.flatnonzero(self.table[bucket] == mark)
                if len(found):
                    self.table[bucket, found[0]] = 0
                    break

    @classmethod
    def of(cls, h1: np.ndarray, h2: np.ndarray, room: int = 8) -> CuckooFilter:
        """A filter with room for all keys, or for more."""
        room = max(room, len(h1))
        while True:
            made = cls(room)
            if made.insert(h1, h2):
                return made
            room *= 2

    def to_bytes(self) -> bytes:
        return self.table.tobytes()

    @classmethod
    def from_bytes(cls, data: bytes) -> CuckooFilter:
        made = cls.__new__(cls)
        made.table = np.frombuffer(data, np.uint16).reshape(-1, cls.SLOTS).copy()
        made.n_buckets = len(made.table)
        return made


class FilterChain:
    """The filters of one shard: a new one is added when the last has no room, so that no key must be read again."""

    def __init__(self, filters: list[CuckooFilter] | None = None):
        self.filters = filters or []

    def contains(self, h1: np.ndarray, h2: np.ndarray) -> np.ndarray:
        out = np.zeros(len(h1), bool)
        for f in self.filters:
            out |= f.contains(h1, h2)
        return out

    def insert(self, h1: np.ndarray, h2: np.ndarray) -> None:
        """Add different keys that are not held yet."""
        if self.filters:
            last = self.filters[-1]
            before = last.table.copy()
            if np.count_nonzero(before) + len(h1) <= 0.8 * before.size and last.insert(h1, h2):
                return
            last.table = before
        if len(h1):
            self.filters.append(CuckooFilter.of(h1, h2, room=max([8, *(2 * np.count_nonzero(f.table) for f in self.filters)])))

    def remove(self, h1: np.ndarray, h2: np.ndarray) -> None:
        """Take out keys that were inserted, from the first filter that may have them."""
        left = np.arange(len(h1))
        for f in self.filters:
            here = f.contains(h1[left], h2[left])
            f.remove(h1[left[here]], h2[left[here]])
            left = left[~here]
        self.filters = [f for f in self.filters if f.table.any()]

    def to_list(self) -> list[bytes]:
        return [f.to_bytes() for f in self.filters]


def shard_of(h1: Column, shards: int) -> Column:
    return F.pmod(h1, F.lit(shards)).cast("int")


def _by_shard(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, FilterChain, np.ndarray, np.ndarray]]:
    """Each shard of the task with its filters and the keys that came for it. Rows arrive sorted by shard, the filters' row first."""
    shard, chain, held = None, FilterChain(), []

    def keys() -> tuple[np.ndarray, np.ndarray]:
        return tuple(np.concatenate([np.zeros(0, np.int64), *(x[k] for x in held)]) for k in (0, 1))

    for batch in batches:
        of = np.asarray(batch.column(0))
        cuts = [0, *(np.flatnonzero(np.diff(of)) + 1).tolist(), len(of)]
        for a, b in zip(cuts[:-1], cuts[1:], strict=True):
            if a == b:
                continue
            if shard is not None and of[a] != shard:
                yield shard, chain, *keys()
                chain, held = FilterChain(), []
            shard = int(of[a])
            if batch.column(3)[a].is_valid:
                chain, a = FilterChain([CuckooFilter.from_bytes(x.as_buffer()) for x in batch.column(3)[a]]), a + 1
            held.append((np.asarray(batch.column(1).slice(a, b - a)).astype(np.int64), np.asarray(batch.column(2).slice(a, b - a)).astype(np.int64)))
    if shard is not None:
        yield shard, chain, *keys()


def _probed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for _, chain, h1, h2 in _by_shard(batches):
        yield pa.RecordBatch.from_arrays([pa.array(h1), pa.array(h2), pa.array(chain.contains(h1, h2))], ["h1", "h2", "maybe"])


def _changed(batches: Iterator[pa.RecordBatch], adds: bool) -> Iterator[pa.RecordBatch]:
    for shard, chain, h1, h2 in _by_shard(batches):
        (chain.insert if adds else chain.remove)(h1, h2)
        yield pa.RecordBatch.from_arrays([pa.array([shard], pa.int32()), pa.array([chain.to_list()], pa.list_(pa.binary()))], ["shard", "filters"])


def doomed_keys(refs: DataFrame, repeated: DataFrame) -> DataFrame:
    """(doc_id, drops): keys, as pairs of hashes, that a document loses; documents that lose none are left out."""
    hit = refs.join(repeated, ["h1", "h2"]).where(~F.col("doc_id").eqNullSafe(F.col("last_doc")))
    return hit.groupBy("doc_id").agg(F.collect_set(F.struct("h1", "h2")).alias("drops"))


_TO_LOWER = bytes(range(65)) + bytes(range(97, 123)) + bytes(range(91, 256))
_BLANK_BYTES = BLANK.encode()


def _without(text: bytes, drops: pa.Scalar, second: int) -> tuple[bytes, int, int]:
    """The text without the lines whose key is among the drops, its lines before, and how many are gone."""
    import xxhash

    lines = text.split(b"\n")
    if not drops.is_valid or not len(drops):
        return text, len(lines), 0
    gone = {x["h1"].to_bytes(8, "big", signed=True) + x["h2"].to_bytes(8, "big", signed=True) for x in drops.as_py()}
    kept = []
    for line in lines:
        key = line.strip(_BLANK_BYTES).translate(_TO_LOWER)
        if xxhash.xxh64_digest(key, 42) + xxhash.xxh64_digest(key, second) not in gone:
            kept.append(line)
    return b"\n".join(kept), len(lines), len(lines) - len(kept)


def _second_seed() -> int:
    """Spark hashes a column from the hash of the one before it."""
    import xxhash

    return xxhash.xxh64_intdigest(SECOND_SEED.to_bytes(4, "little"), 42)


def _cleaned(batches: Iterator[pa.RecordBatch], with_text: bool) -> Iterator[pa.RecordBatch]:
    """Columns: doc_id, text, drops."""
    second = _second_seed()
    for batch in text_slices(batches, 1):
        drops = batch.column(2)
        done = [_without((t or "").encode("utf-8", "surrogatepass"), drops[k], second) for k, t in enumerate(batch.column(1).to_pylist())]
        columns = [batch.column(0), pa.array([n for _, n, _ in done], pa.int64()), pa.array([n for _, _, n in done], pa.int64()), pa.array([hashlib.sha256(t).hexdigest() for t, _, _ in done], pa.string())]
        names = ["doc_id", "n_lines", "n_dropped", "kept_sha256"]
        if with_text:
            columns, names = [*columns, pa.array([t.decode("utf-8", "surrogatepass") for t, _, _ in done], pa.string())], [*names, "kept_text"]
        yield pa.RecordBatch.from_arrays(columns, names)


def _stripped(batches: Iterator[pa.RecordBatch], at: int) -> Iterator[pa.RecordBatch]:
    """Columns: those of the documents, the text at place `at`, then drops. A text that loses nothing stays as it is, null too."""
    second = _second_seed()
    for batch in text_slices(batches, at):
        drops = batch.column(batch.num_columns - 1)
        texts = batch.column(at).to_pylist()
        for k in range(len(texts)):
            if drops[k].is_valid and len(drops[k]):
                texts[k] = _without((texts[k] or "").encode("utf-8", "surrogatepass"), drops[k], second)[0].decode("utf-8", "surrogatepass")
        columns = [pa.array(texts, pa.string()) if k == at else c for k, c in enumerate(batch.columns[:-1])]
        yield pa.RecordBatch.from_arrays(columns, batch.schema.names[:-1])


def clean(docs: DataFrame, doomed: DataFrame, *, with_text: bool, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_lines, n_dropped, kept_sha256 (and kept_text) of every document."""
    show_package_to_workers(docs.sparkSession)
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    lost = doomed.select(F.col("doc_id").alias("lost_id"), "drops")
    joined = rows.join(lost.hint("shuffle_hash"), F.col("doc_id").eqNullSafe(F.col("lost_id")), "left").select("doc_id", "text", "drops")
    schema = "doc_id long, n_lines long, n_dropped long, kept_sha256 string" + ", kept_text string" * with_text
    return joined.mapInArrow(lambda it: _cleaned(it, with_text), schema)


def _find_doomed(docs: DataFrame, least_length: int, least_docs: int, id_col: str, text_col: str) -> DataFrame:
    """All documents inserted into a new index: what each of them loses."""
    shards = max(SHARDS, docs.rdd.getNumPartitions() // PARTITIONS_PER_SHARD)
    index = LineIndex(docs.sparkSession, least_length=least_length, least_docs=least_docs, shards=shards)
    index.insert(docs, id_col=id_col, text_col=text_col)
    doomed, _ = materialise(doomed_keys(*index.repeated_references()), "doomed")
    index.close()
    return doomed


def strip_documents(docs: DataFrame, *, least_length: int = 20, least_docs: int = 3, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The documents with all their columns, their texts without repeated lines.

    A text that loses nothing stays as it is, null too; a null doc_id is a document, smaller than all others; rows that repeat an id are one
    document for the counts and are each cleaned; an empty table gives no rows.
    """
    show_package_to_workers(docs.sparkSession)
    lost = _find_doomed(docs, least_length, least_docs, id_col, text_col).select(F.col("doc_id").alias("__starpass_lost"), F.col("drops").alias("__starpass_drops"))
    joined = docs.join(lost.hint("shuffle_hash"), F.col(id_col).cast("long").eqNullSafe(F.col("__starpass_lost")), "left").drop("__starpass_lost")
    at = docs.columns.index(text_col)
    return joined.mapInArrow(lambda it: _stripped(it, at), docs.schema)


def drop_repeated_lines(docs: DataFrame, *, least_length: int = 20, least_docs: int = 3, with_text: bool = False, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_lines, n_dropped, kept_sha256 (and kept_text) of all documents at once."""
    show_package_to_workers(docs.sparkSession)
    doomed = _find_doomed(docs, least_length, least_docs, id_col, text_col)
    return clean(docs, doomed, with_text=with_text, id_col=id_col, text_col=text_col)


class LineIndex:
    """The exact references, as folders that insertions add and deletions subtract, and the filters of all shards.

    A change writes new folders and only then becomes the index's state, so a failed change leaves it as it was.
    """

    _REFS, _FILTERS = "h1 long, h2 long, doc_id long", "shard int, filters array<binary>"

    def __init__(self, spark: SparkSession, *, least_length: int = 20, least_docs: int = 3, shards: int = SHARDS):
        show_package_to_workers(spark)
        self.spark, self.least_length, self.least_docs, self.shards = spark, least_length, least_docs, shards
        self.parts: list[tuple[bool, str]] = []  # in order: references that were added (True) or taken out
        self.filters_at: str | None = None
        self._repeated: tuple[DataFrame, DataFrame, list[str]] | None = None

    def _read(self, schema: str, path: str | None) -> DataFrame:
        return self.spark.createDataFrame([], schema) if path is None else self.spark.read.schema(schema).parquet(path)

    def references(self) -> DataFrame:
        """Each key and document that holds it, once."""
        out = None
        for added, path in self.parts:
            part = self._read(self._REFS, path)
            out = part if out is None else out.unionAll(part) if added else out.join(part, out["h1"].eqNullSafe(part["h1"]) & (out["h2"] == part["h2"]) & out["doc_id"].eqNullSafe(part["doc_id"]), "left_anti")
        return self._read(self._REFS, None) if out is None else out

    def _at_shards(self, keys: DataFrame) -> DataFrame:
        """Different keys, and the filters of all shards, by shard."""
        rows = keys.select(shard_of(F.col("h1"), self.shards).alias("shard"), "h1", "h2", F.lit(None).cast("array<binary>").alias("filters"))
        if self.filters_at:
            rows = self._read(self._FILTERS, self.filters_at).select("shard", F.lit(None).cast("long").alias("h1"), F.lit(None).cast("long").alias("h2"), "filters").unionAll(rows)
        tasks = min(self.shards, int(self.spark.conf.get("spark.sql.shuffle.partitions")))
        return rows.repartition(tasks, "shard").sortWithinPartitions("shard", F.col("filters").isNull())

    def _known(self, keys: DataFrame) -> DataFrame:
        """Those of the keys that the table holds. The filters decide which are looked up."""
        maybe, at = materialise(self._at_shards(keys).mapInArrow(_probed, "h1 long, h2 long, maybe boolean").where("maybe").select("h1", "h2"), "maybe")
        found, _ = materialise(maybe.join(self.references().select("h1", "h2"), ["h1", "h2"], "left_semi"), "known")
        release(self.spark, at)
        return found

    def _change_filters(self, keys: DataFrame, adds: bool) -> None:
        old = self.filters_at
        _, self.filters_at = materialise(self._at_shards(keys).mapInArrow(lambda it: _changed(it, adds), self._FILTERS), "filters")
        if old:
            release(self.spark, old)

    def _forget(self) -> None:
        if self._repeated:
            release(self.spark, *self._repeated[2])
        self._repeated = None

    def insert(self, docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
        """Add documents; gives the keys that were not held before."""
        new, new_at = materialise(references(docs, least_length=self.least_length, id_col=id_col, text_col=text_col), "references")
        keys, keys_at = materialise(new.groupBy("h1", "h2").agg(F.count("*").alias("rows")), "keys")
        if self.parts:
            known = self._known(keys)
            fresh, _ = materialise(keys.join(known, ["h1", "h2"], "left_anti").select("h1", "h2"), "fresh")
            # Documents that are here already add nothing; only references of known keys can be meant.
            held = self.references().join(known, ["h1", "h2"], "left_semi")
            again = new.join(held, new["h1"].eqNullSafe(held["h1"]) & (new["h2"] == held["h2"]) & new["doc_id"].eqNullSafe(held["doc_id"]), "left_anti")
            _, added_at = materialise(again, "references")
            release(self.spark, new_at)
        else:
            fresh, added_at = keys.select("h1", "h2"), new_at
        self._change_filters(fresh, adds=True)
        self.parts.append((True, added_at))
        self._forget()
        return fresh

    def delete(self, doc_ids: DataFrame) -> DataFrame:
        """Take out documents (a frame with doc_id); gives the keys that no document holds any more."""
        ids = doc_ids.select("doc_id").distinct()
        held = self.references()
        lost, lost_at = materialise(held.join(ids, held["doc_id"].eqNullSafe(ids["doc_id"]), "left_semi").distinct(), "lost")
        self.parts.append((False, lost_at))
        gone, _ = materialise(lost.select("h1", "h2").distinct().join(self.references().select("h1", "h2"), ["h1", "h2"], "left_anti"), "gone")
        self._change_filters(gone, adds=False)
        self._forget()
        return gone

    def repeated_references(self) -> tuple[DataFrame, DataFrame]:
        """References of the keys with enough rows, and (h1, h2, n_docs, last_doc) of those in enough documents."""
        if self._repeated is None:
            refs = self.references()
            # Written first: a join of two exchanges can be dealt anew by Spark where one line holds many rows, a join with an aggregate cannot.
            keys, keys_at = materialise(candidate_keys(refs, self.least_docs), "candidates")
            passed, passed_at = materialise(refs.join(keys, ["h1", "h2"], "left_semi"), "passed")
            repeated, repeated_at = materialise(repeated_keys(passed, self.least_docs), "repeated")
            release(self.spark, keys_at)
            self._repeated = passed, repeated, [passed_at, repeated_at]
        return self._repeated[:2]

    def may_hold(self, keys: DataFrame) -> DataFrame:
        """(h1, h2, maybe): what the filters say of different keys."""
        return self._at_shards(keys).mapInArrow(_probed, "h1 long, h2 long, maybe boolean")

    def clean(self, docs: DataFrame, *, with_text: bool = True) -> DataFrame:
        """The documents without the lines that the index, as it is now, calls repeated."""
        return clean(docs, doomed_keys(references(docs, least_length=self.least_length), self.repeated_references()[1]), with_text=with_text)

    def close(self) -> None:
        """Delete all that the index has written."""
        self._forget()
        release(self.spark, *[at for _, at in self.parts], *([self.filters_at] if self.filters_at else []))
        self.parts, self.filters_at = [], None
