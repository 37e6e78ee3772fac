"""Token ids in files of 64-bit words: Simple-8b coding in blocks.

A word holds a 4-bit selector and 60 bits of payload. The selector says how many ids the word packs and with how many
bits each; selector 0 is an escape: the next word is one id that needs more than 60 bits. A block has BLOCK ids
(the last of a chunk fewer), and each chunk states the words of every block, so that blocks decode independently and whole
chunks decode with a few numpy operations. A chunk is one row of a Parquet file and holds whole documents.

Edge cases: a null or empty text has only its end id; a null doc_id sorts first; repeated doc_ids keep all
their rows, ordered by text; an empty table gives empty files; columns other than the id and the text are not read.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from starpass.llm.tokens import ENCODED_BYTES, encoder, text_slices, with_end
from starpass.session import scratch_path, show_package_to_workers, trim_executors

# Fixed values of the coding: ids in a word, and bits of each, by selector. Selector 0 is the escape.
COUNTS = np.array([1, 120, 60, 30, 20, 15, 12, 10, 8, 7, 6, 5, 4, 3, 2, 1], np.int64)
BITS = np.array([64, 0, 1, 2, 3, 4, 5, 6, 7, 8, 10, 12, 15, 20, 30, 60], np.int64)
BLOCK = 256
#: Ids after which a chunk closes.
CHUNK_IDS = 1 << 17
#: Fewer pre-tokens in the encoder's table than alone: the workers share the executor with the texts being sorted.
TABLE_SEGMENTS = 250_000

FILE_SCHEMA = "part int, chunk int, ids_before long, n_ids long, doc_ids array<bigint>, doc_lengths array<bigint>, block_words array<int>, words binary"


_SMALL_BITS = np.frexp(np.arange(1 << 16, dtype=np.float64))[1].astype(np.uint8)


def _bit_lengths(ids: np.ndarray) -> np.ndarray:
    most = int(ids.max())
    if most < len(_SMALL_BITS):
        return _SMALL_BITS[ids.astype(np.uint16)]
    high = ids >> np.uint64(32)
    if not most >> 32:
        return np.frexp(ids.astype(np.float64))[1].astype(np.uint8)
    low = np.frexp((ids & np.uint64(0xFFFFFFFF)).astype(np.float64))[1]
    return np.where(high != 0, 32 + np.frexp(high.astype(np.float64))[1], low).astype(np.uint8)


def encode_blocks(ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Words of all blocks, one after another, and the number of words of each block."""
    ids = np.asarray(ids, np.uint64)
    if not len(ids):
        return np.zeros(0, np.uint64), np.zeros(0, np.int32)
    n_blocks = -(-len(ids) // BLOCK)
    widest = int(COUNTS.max())
    grid = np.zeros((n_blocks, BLOCK + widest), np.uint64)
    lanes = np.zeros((n_blocks, BLOCK), np.uint64)
    lanes.ravel()[: len(ids)] = ids
    grid[:, :BLOCK] = lanes
    bits = np.zeros(grid.shape, np.uint8)
    bits[:, :BLOCK] = _bit_lengths(lanes.ravel()).reshape(n_blocks, BLOCK)
    # The best selector at each position: the one with most ids of which all fit; wider windows are tried last and win. All blocks
    # lie in one line, each with room for the widest window, so that these are passes over plain bytes.
    line = bits.ravel()
    choice = np.full(len(line), 15, np.uint8)
    choice[line > 60] = 0
    window, width = line.copy(), 1
    for selector in range(14, 0, -1):
        while width < COUNTS[selector]:
            np.maximum(window[:-width], line[width:], out=window[:-width])
            width += 1
        fits = window <= BITS[selector]
        if not fits.reshape(bits.shape)[:, :BLOCK].any():  # then no wider window of fewer bits fits anywhere
            break
        np.copyto(choice, np.uint8(selector), where=fits)
    length = np.full(n_blocks, BLOCK, np.int64)
    length[-1] = len(ids) - (n_blocks - 1) * BLOCK
    # Step all blocks from word to word at once, then fill the words selector by selector.
    at, lane, base, steps = np.zeros(n_blocks, np.int64), np.arange(n_blocks), np.arange(n_blocks) * grid.shape[1], []
    while len(lane):
        pos = at[lane]
        sel = choice[base[lane] + pos]
        steps.append((lane, pos, sel))
        at[lane] = pos = pos + COUNTS[sel]
        lane = lane[pos < length[lane]]
    lanes, places, selectors = (np.concatenate(x) for x in zip(*steps, strict=True))
    order = np.argsort(lanes, kind="stable")
    lanes, selectors = lanes[order], selectors[order].astype(np.int64)
    places = base[lanes] + places[order]
    word, flat = selectors.astype(np.uint64) << np.uint64(60), grid.ravel()
    for s in np.unique(selectors).tolist():
        rows = np.flatnonzero(selectors == s)
        packed = word[rows]
        for k in range(int(COUNTS[s]) if s and BITS[s] else 0):
            packed |= flat[places[rows] + k] << np.uint64(k * BITS[s])
        word[rows] = packed
    raw = np.flatnonzero(selectors == 0)
    words = np.insert(word, raw + 1, flat[places[raw]]) if len(raw) else word
    return words, np.bincount(np.concatenate([lanes, lanes[raw]]), minlength=n_blocks).astype(np.int32)


def decode_blocks(words: np.ndarray, block_words: np.ndarray, n_ids: int) -> np.ndarray:
    """All ids of consecutive blocks of which only the last may be short."""
    if not n_ids:
        return np.zeros(0, np.uint64)
    words = np.asarray(words, np.uint64)
    selector = (words >> np.uint64(60)).astype(np.int64)
    raw = np.zeros(len(words), bool)
    for i in np.flatnonzero(selector == 0):  # an escape makes a raw word of its successor, unless it is raw itself
        raw[i + 1 : i + 2] = not raw[i]
    counts = np.where(raw, 0, COUNTS[selector])
    ends = np.cumsum(block_words, dtype=np.int64)
    starts = ends - block_words
    total = np.concatenate([[0], np.cumsum(counts)])
    block = np.repeat(np.arange(len(block_words)), block_words)
    # Each block has room after it for what its last word may state beyond the ids that are left.
    room = BLOCK + int(COUNTS.max())
    place = total[:-1] - total[starts][block] + block * room
    out = np.zeros(len(block_words) * room, np.uint64)
    for s in np.unique(selector[~raw]):
        rows = np.flatnonzero((selector == s) & ~raw)
        if s == 0:
            out[place[rows]] = words[rows + 1]
        elif BITS[s]:
            b, to, rest = np.uint64(BITS[s]), place[rows], words[rows]
            mask = np.uint64((1 << int(BITS[s])) - 1)
            for k in range(int(COUNTS[s])):
                out[to + k] = rest & mask
                rest = rest >> b
    return out.reshape(-1, room)[:, :BLOCK].ravel()[:n_ids]


def range_bounds(rows: DataFrame, n: int) -> list[int]:
    """Ids that cut the rows into about n equal parts, from a sketch of the id column alone."""
    cuts = rows.where("doc_id is not null").approxQuantile("doc_id", [k / n for k in range(1, n)], 0.2 / n) if n > 1 else []
    return sorted({int(c) for c in cuts})


def range_number(bounds: list[int]) -> Column:
    """Which range an id lies in: the bounds up to it, found among every so many of them and then within one step. Null: the first."""
    if not bounds:
        return F.lit(0)
    step = max(1, int(len(bounds) ** 0.5))
    coarse = F.array(*[F.lit(b).cast("long") for b in bounds[step - 1 :: step]])
    fine = F.array(*[F.array(*[F.lit(b).cast("long") for b in bounds[i : i + step]]) for i in range(0, len(bounds) + 1, step) if bounds[i : i + step]])
    whole = F.size(F.filter(coarse, lambda b: b <= F.col("doc_id")))
    rest = F.size(F.filter(F.get(fine, whole), lambda b: b <= F.col("doc_id")))
    return F.when(F.col("doc_id").isNull(), 0).otherwise(whole * step + F.greatest(rest, F.lit(0))).cast("int")


def _chunks(batches: Iterator[pa.RecordBatch], path: str, end_id: int) -> Iterator[pa.RecordBatch]:
    part, chunk, before = TaskContext.get().partitionId(), 0, 0
    doc_ids: list[pa.Array] = []
    held: list[np.ndarray] = []
    lengths: list[np.ndarray] = []
    size = 0

    def close() -> pa.RecordBatch:
        ids, docs = np.concatenate(held), pa.concat_arrays(doc_ids)
        words, per_block = encode_blocks(ids)
        columns = [
            pa.array([part], pa.int32()), pa.array([chunk], pa.int32()), pa.array([before], pa.int64()), pa.array([len(ids)], pa.int64()),
            _one_list(docs), _one_list(pa.array(np.concatenate(lengths), pa.int64())),
            _one_list(pa.array(per_block, pa.int32())), pa.array([words.astype("<u8").tobytes()], pa.binary()),
        ]
        return pa.RecordBatch.from_arrays(columns, ["part", "chunk", "ids_before", "n_ids", "doc_ids", "doc_lengths", "block_words", "words"])

    for batch in text_slices(batches, 1, ENCODED_BYTES):
        ids, ends = with_end(*encoder(path, TABLE_SEGMENTS).encode_array(batch.column(1)), end_id)
        row = 0
        while row < batch.num_rows:  # a chunk closes behind the document that brings it to its size
            stop = min(int(np.searchsorted(ends, ends[row] + CHUNK_IDS - size)), batch.num_rows)
            doc_ids.append(batch.column(0).slice(row, stop - row))
            held.append(ids[ends[row] : ends[stop]])
            lengths.append(np.diff(ends[row : stop + 1]))
            size += int(ends[stop] - ends[row])
            row = stop
            if size >= CHUNK_IDS:
                yield close()
                before += size
                chunk += 1
                doc_ids, held, lengths, size = [], [], [], 0
    if held:
        yield close()


def _one_list(values: pa.Array) -> pa.Array:
    return pa.ListArray.from_arrays(pa.array([0, len(values)], pa.int32()), values)


def write_token_files(docs: DataFrame, out: str, path: str, *, id_col: str = "doc_id", text_col: str = "text", end_id: int = 0) -> None:
    """Tokenize every text and write the ids, each document's ended by end_id, in ascending id order under the folder out."""
    spark = docs.sparkSession
    show_package_to_workers(spark)
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    n = max(int(spark.conf.get("spark.sql.shuffle.partitions")), rows.rdd.getNumPartitions())
    # The texts are dealt out by range, so that each task tokenizes its range once and writes it in order. The bounds come from
    # the ids alone: a range exchange would read all texts a second time to draw its sample.
    bounds = range_bounds(rows, n)
    ranged = rows.repartitionById(len(bounds) + 1, range_number(bounds)).sortWithinPartitions(F.col("doc_id").asc_nulls_first(), "text")
    ranged.mapInArrow(lambda it: _chunks(it, path, end_id), FILE_SCHEMA).write.parquet(out)


def part_starts(files: DataFrame) -> dict[int, int]:
    """Ids before each part. One number for each file of ids: bounded by the write's partitions, not by its rows."""
    at, out = 0, {}
    for r in files.groupBy("part").agg(F.sum("n_ids").alias("n")).orderBy("part").collect():
        out[r["part"]] = at
        at += r["n"]
    return out


def _documents(batches: Iterator[pa.RecordBatch], starts: dict[int, int], with_ids: bool) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        column = {name: batch.column(k) for k, name in enumerate(batch.schema.names)}
        for k in range(batch.num_rows):
            per_block = np.asarray(column["block_words"][k].values, np.int64)
            ids = decode_blocks(np.frombuffer(column["words"][k].as_buffer(), "<u8"), per_block, column["n_ids"][k].as_py()).astype("<u4")
            lengths = np.asarray(column["doc_lengths"][k].values, np.int64)
            ends = np.cumsum(lengths)
            first = starts[column["part"][k].as_py()] + column["ids_before"][k].as_py()
            data = memoryview(ids.tobytes())
            spans = zip((4 * (ends - lengths)).tolist(), (4 * ends).tolist(), strict=True)
            columns = {
                "doc_id": column["doc_ids"][k].values, "start": pa.array(first + ends - lengths, pa.int64()), "n_tokens": pa.array(lengths, pa.int64()),
                "ids_crc32": pa.array([zlib.crc32(data[a:b]) for a, b in spans], pa.int64()),
            }
            if with_ids:
                columns["ids"] = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], ends]), pa.int32()), pa.array(ids.astype(np.int64)))
            yield pa.RecordBatch.from_pydict(columns)


def read_token_files(spark: SparkSession, folder: str, *, with_ids: bool = False) -> DataFrame:
    """Decode every document of the files: doc_id, start, n_tokens, ids_crc32, and the ids if asked for."""
    show_package_to_workers(spark)
    files = spark.read.schema(FILE_SCHEMA).parquet(folder)
    starts = part_starts(files)
    schema = "doc_id long, start long, n_tokens long, ids_crc32 long" + ", ids array<bigint>" * with_ids
    return files.mapInArrow(lambda it: _documents(it, starts, with_ids), schema)


def token_digests(docs: DataFrame, path: str, **columns: str) -> DataFrame:
    """Write the token files of all documents in the shared folder and read them back."""
    out = scratch_path(docs.sparkSession, "tokens")
    trim_executors(docs.sparkSession)
    write_token_files(docs, out, path, **columns)
    trim_executors(docs.sparkSession)
    return read_token_files(docs.sparkSession, out)
