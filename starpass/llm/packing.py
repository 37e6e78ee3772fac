"""Packing without crossing documents: power-of-two pieces in buckets of equal length.

A document's ids, ended by end_id, are cut into as many pieces of the longest length as fit, then into pieces whose lengths
are the binary digits of the rest. Each piece is a sequence of the bucket of its length, so nothing is padded and no
sequence mixes documents. Sequence ids name the bucket first, and number each bucket's sequences; write_buckets lays the buckets out as folders, and
batches deals each bucket's sequences into batches of equally many tokens, in a seeded order.

Edge cases: a null or empty text is one piece of length 1 (its end id); repeated rows are packed each by itself; an empty
table gives no pieces; other columns are not read.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from starpass.llm.tokens import CACHE_SEGMENTS, ENCODED_BYTES, encoder, text_slices, with_end
from starpass.session import show_package_to_workers

SCHEMA = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long, bucket int"
#: Bits of a sequence id: the sequences that a task adds to a bucket are numbered in the lowest, then come the task's partition and the bucket.
NUMBER_BITS, PARTITION_BITS = 33, 24


def binary_lengths(n: int, longest: int) -> list[int]:
    """The lengths of a document's pieces, longest first."""
    rest = n % longest
    return [longest] * (n // longest) + [1 << k for k in range(rest.bit_length() - 1, -1, -1) if rest >> k & 1]


def cut_pieces(tokens: np.ndarray, longest: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Document, start and length of every piece of documents with so many tokens each: those of binary_lengths, for all at once."""
    whole, rest = tokens // longest, tokens % longest
    digits = np.arange(longest.bit_length() - 2, -1, -1)
    has = (rest[:, None] >> digits & 1).astype(bool)
    n = whole + has.sum(axis=1)
    doc = np.repeat(np.arange(len(tokens)), n)
    ends = np.cumsum(n)
    place = np.arange(len(doc)) - np.repeat(ends - n, n)
    length = np.full(len(doc), longest, np.int64)
    length[place >= whole[doc]] = np.broadcast_to(np.int64(1) << digits, has.shape)[has]
    upto = np.cumsum(length)
    before = np.concatenate([[0], np.cumsum(tokens)])[:-1]
    return doc, upto - length - before[doc], length


def _pieces(batches: Iterator[pa.RecordBatch], path: str, end_id: int, longest: int, with_ids: bool, cache_segments: int) -> Iterator[pa.RecordBatch]:
    task = TaskContext.get().partitionId() << NUMBER_BITS
    held = np.zeros(longest.bit_length(), np.int64)  # sequences in each bucket so far
    for batch in text_slices(batches, 1, ENCODED_BYTES):
        ids, ends = with_end(*encoder(path, cache_segments).encode_array(batch.column(1)), end_id)
        tokens = np.diff(ends)
        doc, start, length = cut_pieces(tokens, longest)
        bucket = np.frexp(length.astype(np.float64))[1].astype(np.int64) - 1
        number = np.zeros(len(bucket), np.int64)
        for k in np.unique(bucket).tolist():
            rows = np.flatnonzero(bucket == k)
            number[rows] = held[k] + np.arange(len(rows))
            held[k] += len(rows)
        data, at = memoryview(ids.astype("<u4").tobytes()), 4 * (ends[doc] + start)
        sums = [zlib.crc32(data[a:b]) for a, b in zip(at.tolist(), (at + 4 * length).tolist(), strict=True)]
        columns = [start, length, sums, tokens[doc], bucket << NUMBER_BITS + PARTITION_BITS | task | number, np.zeros(len(doc), np.int64)]
        arrays = [batch.column(0).take(pa.array(doc)), *(pa.array(c, pa.int64()) for c in columns), pa.array(bucket, pa.int32())]
        names = ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset", "bucket"]
        if with_ids:  # pieces follow one another as the ids do
            names, arrays = [*names, "ids"], [*arrays, pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(length)]), pa.int32()), pa.array(ids.astype(np.int64)))]
        yield pa.RecordBatch.from_arrays(arrays, names)


def pack_documents(docs: DataFrame, path: str, *, id_col: str = "doc_id", text_col: str = "text", end_id: int = 0, longest: int = 1024, with_ids: bool = False, cache_segments: int = CACHE_SEGMENTS) -> DataFrame:
    """One row for each piece; its bucket is its length. Nothing is shuffled.

    Sequence ids number the pieces of each input partition, so docs should be a frame that reads files (as tables and
    pipeline stages do): then a task that runs again gives the same ids.
    """
    if longest < 1 or longest & (longest - 1):
        raise ValueError("the longest piece must be a power of two")
    show_package_to_workers(docs.sparkSession)
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    return rows.mapInArrow(lambda it: _pieces(it, path, end_id, longest, with_ids, cache_segments), SCHEMA + ", ids array<bigint>" * with_ids)


def write_buckets(pieces: DataFrame, folder: str) -> None:
    """The pieces as one folder for each bucket, so that a reader of equal lengths opens no other files."""
    pieces.write.partitionBy("bucket").parquet(folder)


def batches(pieces: DataFrame, *, tokens_per_batch: int = 1 << 14, seed: int = 0) -> DataFrame:
    """Each piece with its batch_id: batches hold sequences of one bucket, about tokens_per_batch tokens each, dealt by a seeded hash.

    The number of batches of a bucket follows from its sequences (one row for each bucket); no order of all pieces is made, so
    batches differ a little in size.
    """
    per = F.greatest(F.lit(1), F.floor(F.lit(tokens_per_batch) / F.col("length")))
    sizes = pieces.groupBy("bucket", "length").agg(F.count("*").alias("n")).select(F.col("bucket").alias("of"), F.ceil(F.col("n") / per).cast("long").alias("n_batches"))
    dealt = F.pmod(F.xxhash64(F.lit(seed), "sequence_id"), F.col("n_batches"))
    return pieces.join(F.broadcast(sizes), F.col("bucket") == F.col("of")).withColumn("batch_id", F.col("bucket").cast("long") * (1 << 40) + dealt).drop("of", "n_batches")


def bucket_report(pieces: DataFrame) -> DataFrame:
    """Sequences and ids in each bucket."""
    return pieces.groupBy("length").agg(F.countDistinct("sequence_id").alias("n_sequences"), F.sum("length").alias("n_tokens"))
