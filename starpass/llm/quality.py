"""Quality rules: base counts, and a logistic regression over hashed word and character n-grams.

A text is four blocks of hashed grams: bytes by three and by four, words, and pairs of words. A block's features are the shares of
its grams, so a text's score is a bias plus the mean weight of each block, which whole batches get with a few numpy
operations. Weights are fitted on labelled rows, the probability is calibrated on labelled rows that the fit has not seen, and both
samples are bounded by documented parameters; scoring and the base counts cover every whole text.

Edge cases: a null, empty or blank text has no words and fails the base rules; repeated rows are judged each by itself; labels that are null,
or of documents that are not there, are not used; with labels of one kind only, or none, the base rules decide alone; empty tables give no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from starpass.llm.tokens import give_back, sub_batches, text_slices
from starpass.session import show_package_to_workers

BITS = 16
BLOCKS = 4
BATCH_BYTES = 1 << 19
#: Features that one step of the fit handles at a time on the driver.
FIT_SLICE = 1 << 19
PAD = b"\0\0\0"
#: The symbols that are counted.
SYMBOLS = b"#*$%&|<>"
_MIX32, _MIX64, _PAIR, _BASE = np.uint32(0x9E3779B1), np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F), 0x100000001B3
_SPACE = np.zeros(256, bool)
_SPACE[[0, 32, 9, 10, 11, 12, 13]] = True  # 0 is the padding between texts
_NOT_SYMBOL = bytes(x for x in range(256) if x not in SYMBOLS)
_CONTINUES = bytes(range(0x80, 0xC0)) + b" \t\n\x0b\x0c\r"

_powers: list[np.ndarray] = []


def _power_tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of an odd base modulo 2**64, and of its inverse."""
    if not _powers or len(_powers[0]) < n:
        size = max(n, BATCH_BYTES + 4096)
        base, inverse = np.full(size, _BASE, np.uint64), np.full(size, pow(_BASE, -1, 1 << 64), np.uint64)
        base[0] = inverse[0] = 1
        _powers[:] = [np.cumprod(base), np.cumprod(inverse)]
    return _powers[0][:n], _powers[1][:n]


def gram_blocks(texts: list[bytes]) -> list[tuple[np.ndarray, np.ndarray]]:
    """Each block's hashed grams of all texts, and how many each text has."""
    joined = PAD + b"".join(t + PAD for t in texts)
    b = np.frombuffer(joined, np.uint8)
    sizes = np.array([len(t) + len(PAD) for t in texts], np.int64)
    wide = b.astype(np.uint32)
    three = wide[:-2] << np.uint32(16) | wide[1:-1] << np.uint32(8) | wide[2:]
    four = three[:-1] << np.uint32(8) | wide[3:]
    ends = np.cumsum(sizes)
    total = int(ends[-1]) if len(texts) else 0
    out = []
    for k, grams in enumerate((three[:total], four[:total])):  # a text's grams begin with the padding before it
        hashed = ((grams * _MIX32) >> np.uint32(32 - BITS)).astype(np.int64) + (k << BITS)
        out.append((hashed, sizes if len(grams) == total else np.zeros(len(texts), np.int64)))
    space = _SPACE[b]
    starts = np.flatnonzero(~space[1:] & space[:-1]) + 1
    stops = np.flatnonzero(space[1:] & ~space[:-1]) + 1
    power, inverse = _power_tables(len(b))
    prefix = np.concatenate([[np.uint64(0)], np.cumsum((b.astype(np.uint64) + np.uint64(1)) * power)])
    word = (prefix[stops] - prefix[starts]) * inverse[starts]
    owner = np.searchsorted(ends, starts - len(PAD), side="right")
    counts = np.bincount(owner, minlength=len(texts)).astype(np.int64)
    out.append((((word * _MIX64) >> np.uint64(64 - BITS)).astype(np.int64) + (2 << BITS), counts))
    same = owner[1:] == owner[:-1] if len(owner) else np.zeros(0, bool)
    pair = ((word[:-1] * _PAIR + word[1:]) * _MIX64 >> np.uint64(64 - BITS)).astype(np.int64)[same] + (3 << BITS)
    out.append((pair, np.maximum(counts - 1, 0)))
    return out


@dataclass
class QualityModel:
    """Fitted weights, and the line that turns a score into a calibrated log-odds of good quality."""

    weights: np.ndarray
    bias: float
    slope: float
    shift: float
    threshold: float = 0.5
    trained: bool = True

    def probabilities(self, texts: list[bytes]) -> np.ndarray:
        score = np.full(len(texts), self.bias)
        for grams, counts in gram_blocks(texts):
            some = np.flatnonzero(counts)
            if len(some):
                at = (np.cumsum(counts) - counts)[some]
                score[some] += np.add.reduceat(self.weights[grams], at, dtype=np.float64) / counts[some]
        return 1 / (1 + np.exp(-np.clip(self.slope * score + self.shift, -30, 30)))


def base_counts(data: bytes) -> tuple[int, int, int, int, int]:
    """Words, code points in words, symbols, repeated lines, and words in repeated windows of three."""
    words = data.split()
    n = len(words)
    chars = len(data.translate(None, _CONTINUES))
    symbols = len(data.translate(None, _NOT_SYMBOL))
    lines = [x for x in data.split(b"\n") if x and not x.isspace()]
    dup_lines = len(lines) - len(set(lines))
    repeats = 0
    if n > 3:
        ids: dict[bytes, int] = {}
        seq = np.array([ids.setdefault(w, len(ids)) for w in words], np.int64)
        m = len(ids)
        windows = (seq[:-2] * m + seq[1:-1]) * m + seq[2:] if m < 1 << 20 else np.unique(np.stack([seq[:-2], seq[1:-1], seq[2:]], axis=1), axis=0, return_inverse=True)[1].ravel()
        order = np.argsort(windows, kind="stable")
        equal = windows[order[1:]] == windows[order[:-1]]
        twice = np.zeros(n - 2, bool)
        twice[order[1:][equal]] = True
        twice[order[:-1][equal]] = True
        covered = np.zeros(n, bool)
        for k in range(3):
            covered[k : n - 2 + k] |= twice
        repeats = int(covered.sum())
    return n, chars, symbols, dup_lines, repeats


def base_failed(n_words: int, n_repeat_words: int) -> bool:
    return n_words < 50 or 100 * n_repeat_words > 50 * n_words


# -- training


def _features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Sparse features of labelled texts: columns doc_id, quality, text."""
    for batch in text_slices(batches, 2):
        index, share = [], []
        for t in batch.column(2).to_pylist():
            parts = [np.unique(g, return_counts=True) for g, _ in gram_blocks([(t or "").encode("utf-8", "surrogatepass")])]
            index.append(np.concatenate([u for u, _ in parts]).astype(np.int32))
            share.append(np.concatenate([c / max(1, c.sum()) for _, c in parts]).astype(np.float32))
        arrays = [batch.column(0), batch.column(1), pa.array(index, pa.list_(pa.int32())), pa.array(share, pa.list_(pa.float32()))]
        yield pa.RecordBatch.from_arrays(arrays, ["doc_id", "quality", "grams", "shares"])


def fit(docs: DataFrame, labels: DataFrame, *, rows_per_class: int = 1000, held_out: float = 0.25, rounds: int = 80, penalty: float = 1e-7, threshold: float = 0.5, id_col: str = "doc_id", text_col: str = "text") -> QualityModel:
    """Fit on at most rows_per_class labelled documents of each kind (the first by a hash of the id); a share of them calibrates."""
    show_package_to_workers(docs.sparkSession)
    known = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("quality").cast("int").alias("quality")).where("doc_id is not null and quality in (0, 1)")
    totals = {r["quality"]: r["n"] for r in known.groupBy("quality").agg(F.count("*").alias("n")).collect()}
    size = BLOCKS << BITS
    blank = QualityModel(np.zeros(size, np.float32), 0.0, 1.0, 30.0, threshold, trained=False)
    if len(totals) < 2:
        return blank
    order = [F.xxhash64("doc_id"), F.col("doc_id"), F.col("quality")]
    picked = known.where("quality = 0").orderBy(*order).limit(rows_per_class).unionAll(known.where("quality = 1").orderBy(*order).limit(rows_per_class))
    texts = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    # Both samples are bounded, so the join sends them to every executor.
    found = texts.join(F.broadcast(picked), "doc_id").select("doc_id", "quality", "text").mapInArrow(_features, "doc_id long, quality int, grams array<int>, shares array<float>").toArrow()
    found = found.sort_by([("doc_id", "ascending"), ("quality", "ascending")])  # the same fit whatever order tasks end in
    y = np.asarray(found["quality"], np.float64)
    if len(set(y.tolist())) < 2:
        return blank
    grams = found["grams"].combine_chunks()
    index, share = np.array(grams.flatten(), np.int32), np.array(found["shares"].combine_chunks().flatten(), np.float32)
    row = np.repeat(np.arange(len(y), dtype=np.int32), np.diff(np.asarray(grams.offsets, np.int64)))
    del found, grams
    test = np.random.default_rng(7).random(len(y)) < held_out
    if len(set(y[test].tolist())) < 2 or len(set(y[~test].tolist())) < 2:
        test[:] = False
    weight = np.where(test, 0, np.where(y == 1, 1 / max(1, ((y == 1) & ~test).sum()), 1 / max(1, ((y == 0) & ~test).sum()))) / 2
    w, bias, squares, bias_square = np.zeros(size), 0.0, np.full(size, 1e-12), 1e-12

    slices = [slice(a, a + FIT_SLICE) for a in range(0, len(index), FIT_SLICE)]

    def scores() -> np.ndarray:
        return sum((np.bincount(row[x], w[index[x]] * share[x], len(y)) for x in slices), np.zeros(len(y))) + bias

    for _ in range(rounds):  # full-batch gradient steps, scaled for each feature by what its gradients have been
        slope = (1 / (1 + np.exp(-np.clip(scores(), -30, 30))) - y) * weight
        g = sum((np.bincount(index[x], slope[row[x]] * share[x], size) for x in slices), penalty * w)
        squares += g * g
        w -= 2.0 * g / np.sqrt(squares)
        bias_square += slope.sum() ** 2
        bias -= 0.2 * slope.sum() / np.sqrt(bias_square)
    # Calibration: a line from score to log-odds, by Newton steps on the rows held out, weighted as the labels are overall.
    use = test if test.any() else np.ones(len(y), bool)
    s, t = scores()[use], y[use]
    prior = np.where(t == 1, totals[1] / max(1, (t == 1).sum()), totals[0] / max(1, (t == 0).sum())) / (totals[0] + totals[1])
    line = np.array([1.0, 0.0])
    x = np.stack([s, np.ones(len(s))], axis=1)
    for _ in range(30):
        p = 1 / (1 + np.exp(-np.clip(x @ line, -30, 30)))
        grad = x.T @ (prior * (p - t)) + 1e-3 * (line - [1.0, 0.0])
        line = line - np.linalg.solve((x * (prior * p * (1 - p))[:, None]).T @ x + 1e-3 * np.eye(2), grad)
    del index, share, row, squares
    give_back()
    return QualityModel(w.astype(np.float32), float(bias), float(line[0]), float(line[1]), threshold)


# -- scoring


def _judged(batches: Iterator[pa.RecordBatch], model: QualityModel) -> Iterator[pa.RecordBatch]:
    for batch in text_slices(batches, 1):
        texts = [(t or "").encode("utf-8", "surrogatepass") for t in batch.column(1).to_pylist()]
        counts = np.array([base_counts(t) for t in texts], np.int64).reshape(-1, 5)
        parts = [model.probabilities(texts[a:b]) for a, b in sub_batches(np.array([len(t) for t in texts], np.int64), BATCH_BYTES)]
        p = np.concatenate(parts) if parts else np.zeros(0)
        failed = np.array([base_failed(int(c[0]), int(c[4])) for c in counts], bool)
        columns = [batch.column(0), *(pa.array(counts[:, k], pa.int64()) for k in range(5)), pa.array(failed), pa.array(~failed & (p >= model.threshold)), pa.array(p, pa.float64())]
        yield pa.RecordBatch.from_arrays(columns, ["doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "probability"])


def judge(docs: DataFrame, model: QualityModel, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Base counts, verdict and calibrated probability of every document. No shuffle."""
    show_package_to_workers(docs.sparkSession)
    sent = docs.sparkSession.sparkContext.broadcast(model)
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    schema = "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean, probability double"
    return rows.mapInArrow(lambda it: _judged(it, sent.value), schema)


def _kept_rows(batches: Iterator[pa.RecordBatch], model: QualityModel, at: int) -> Iterator[pa.RecordBatch]:
    for batch in text_slices(batches, at, BATCH_BYTES):
        texts = pa.RecordBatch.from_arrays([pa.nulls(batch.num_rows, pa.int64()), batch.column(at)], ["doc_id", "text"])
        kept = [x for judged in _judged(iter([texts]), model) for x in judged.column(7).to_pylist()]
        yield batch.filter(pa.array(kept, pa.bool_()))


def keep_good(docs: DataFrame, model: QualityModel, *, text_col: str = "text") -> DataFrame:
    """The documents that are kept, with all their columns."""
    show_package_to_workers(docs.sparkSession)
    sent, at = docs.sparkSession.sparkContext.broadcast(model), docs.columns.index(text_col)
    return docs.mapInArrow(lambda it: _kept_rows(it, sent.value, at), docs.schema)
