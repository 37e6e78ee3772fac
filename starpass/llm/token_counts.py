"""Token counts by a transducer that is compiled from a tokenizer file.

The transducer reads the bytes of a pre-token. A transition's count is the change in the number of tokens that the byte brings, which may be
negative where it lets tokens merge; counts along a text add up to its tokens. States and transitions are compiled from the vocabulary
and its merges: the last token of a text is the one token at its end that stands beside the last token of what is before it, as merging both
alone shows. So a state is the longest end of the text that begins some token, with the last token and the relative
count at each place of it; texts with equal ends share states. States are determinised as texts ask for them, and kept in a flat hash table, so that
one numpy step moves all lanes. The library counts nothing here; tests compare with it.

Where pre-tokens begin follows from the classes of neighbouring characters; there the state starts anew. Texts are cut into chunks that
run in parallel: a chunk's state map leads from an entry state to its exit state and count, and the part behind its first
beginning of a pre-token is the same for every entry. Maps compose by a parallel prefix scan in rounds that double. A chunk that lies within one pre-token is entered in
the state that the bytes before it suggest; where the scan finds another state there, its map is extended by that state and the scan is run again.

Edge cases: a null or empty text has 0 bytes and 0 tokens; very long texts and pre-tokens are cut into chunks like others; special strings inside texts are
single tokens, as the library has it; repeated rows are counted each; an empty table gives no rows. Files of other kinds than byte-level ones are
counted by the library.
"""

from __future__ import annotations

import json
import re
import threading
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from starpass.llm.tokens import CharClasses, byte_letters, is_byte_level, pretoken_starts, text_slices
from starpass.session import show_package_to_workers

#: Bytes of a chunk, and those before one that suggest its entry state.
CHUNK, WARM_UP = 128, 48
BATCH_BYTES = 2 << 20
#: Most transitions that a worker keeps; the table is then started anew.
MOST_EDGES = 2_000_000
_MULTIPLY = np.uint64(0x9E3779B97F4A7C15)


class Merges:
    """The vocabulary as bytes, and which tokens stand beside each other, from the merges alone."""

    def __init__(self, model: dict):
        byte_of = {c: b for b, c in enumerate(byte_letters())}
        self.spelling = {i: bytes(byte_of[c] for c in token) for token, i in model["vocab"].items()}
        self.single = {b[0]: i for i, b in self.spelling.items() if len(b) == 1}
        self.rank: dict[tuple[int, int], tuple[int, int]] = {}
        for k, pair in enumerate(model["merges"]):
            a, b = pair.split(" ") if isinstance(pair, str) else pair
            self.rank.setdefault((model["vocab"][a], model["vocab"][b]), (k, model["vocab"][a + b]))
        whole = {b: i for i, b in self.spelling.items()}
        #: Tokens that merging their own bytes gives, by their bytes; and the beginnings of these.
        self.tokens = {b: i for b, i in whole.items() if len(b) == 1 or self.merge(b) == [i]}
        self.begins = {b[:k] for b in self.tokens for k in range(1, len(b))}
        self.beside: dict[tuple[int, int], bool] = {}

    def merge(self, data: bytes) -> list[int]:
        ids = [self.single[x] for x in data]
        while len(ids) > 1:
            known = [(r, p) for p in zip(ids, ids[1:], strict=False) if (r := self.rank.get(p))]
            if not known:
                break
            a, b = min(known)[1]
            out, k = [], 0
            while k < len(ids):
                if k + 1 < len(ids) and ids[k] == a and ids[k + 1] == b:
                    out.append(self.rank[a, b][1])
                    k += 2
                else:
                    out.append(ids[k])
                    k += 1
            ids = out
        return ids

    def stand(self, a: int, b: int) -> bool:
        """Whether merging the bytes of both gives just these two."""
        found = self.beside.get((a, b))
        if found is None:
            found = self.beside[a, b] = self.merge(self.spelling[a] + self.spelling[b]) == [a, b]
        return found


class CountTransducer:
    """Lazily determinised transducer of one byte-level tokenizer file. State 0 is the beginning of a pre-token."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        tokenizer = Tokenizer.from_file(path)
        if not is_byte_level(tokenizer):
            raise ValueError("not a byte-level file")
        added = tokenizer.get_added_tokens_decoder().values()
        self.specials = re.compile(b"|".join(re.escape(t.content.encode()) for t in sorted(added, key=lambda t: -len(t.content)))) if added else None
        self.classes = CharClasses(tokenizer.pre_tokenizer)
        self.merges = Merges(json.loads(tokenizer.to_str())["model"])
        self.clear()

    def clear(self) -> None:
        #: Of each state: the end of the text, the last token at each place of it (-1: none) and the count there, against the count here.
        self.states: list[tuple[bytes, tuple[int, ...], tuple[int, ...]]] = [(b"", (-1,), (0,))]
        self.number = {self.states[0]: 0}
        self.n_edges = 0
        self._table(1 << 16)

    def _table(self, size: int) -> None:
        self.shift = np.uint64(64 - (size.bit_length() - 1))
        self.mask = size - 1
        self.keys = np.full(size, -1, np.int64)
        self.target = np.zeros(size, np.int32)
        self.emit = np.zeros(size, np.int32)

    # -- compiling

    def _step(self, state: int, byte: int) -> tuple[int, int]:
        """The state after one more byte, and by how much the count grows."""
        end, lasts, counts = self.states[state]
        text, m = end + bytes([byte]), self.merges
        for k in range(len(text)):  # the longest token first; just one stands beside what is before it
            token = m.tokens.get(text[k:])
            if token is not None and (lasts[k] < 0 or m.stand(lasts[k], token)):
                break
        grown = counts[k] + 1
        lasts, counts = (*lasts, token), (*counts, grown)
        start = next((k for k in range(len(text)) if text[k:] in m.begins), len(text))
        key = text[start:], lasts[start:], tuple(c - grown for c in counts[start:])
        to = self.number.setdefault(key, len(self.states))
        if to == len(self.states):
            self.states.append(key)
        return to, grown

    def _compile(self, keys: np.ndarray) -> None:
        made = [self._step(k >> 8, k & 255) for k in keys.tolist()]
        self._put(keys, np.array([x for x, _ in made], np.int64), np.array([x for _, x in made], np.int64))

    def _put(self, keys: np.ndarray, to: np.ndarray, emitted: np.ndarray) -> None:
        """Enter transitions with different new keys, all lanes at once."""
        if 2 * (self.n_edges + len(keys)) > self.mask:
            full = self.keys >= 0
            old = self.keys[full], self.target[full], self.emit[full]
            size = self.mask + 1
            while 2 * (self.n_edges + len(keys)) > size - 1:
                size *= 2
            self._table(size)
            self.n_edges = 0
            self._put(*old)
        at = ((keys.view(np.uint64) * _MULTIPLY) >> self.shift).astype(np.int64)
        left = np.arange(len(keys))
        while len(left):
            free = left[self.keys[at[left]] < 0]
            self.keys[at[free]] = keys[free]  # of several on one slot the last stays
            won = free[self.keys[at[free]] == keys[free]]
            self.target[at[won]], self.emit[at[won]] = to[won], emitted[won]
            left = left[self.keys[at[left]] != keys[left]]
            at[left] = (at[left] + 1) & self.mask
        self.n_edges += len(keys)

    def _probe(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Slots of the transitions, and which of them are not compiled yet."""
        at = ((keys.view(np.uint64) * _MULTIPLY) >> self.shift).astype(np.int64)
        got = self.keys[at]
        wrong = np.flatnonzero(got != keys)
        missing = []
        while len(wrong):
            found = got[wrong]
            missing.append(wrong[found < 0])
            wrong = wrong[found >= 0]
            at[wrong] = (at[wrong] + 1) & self.mask
            got[wrong] = self.keys[at[wrong]]
            wrong = wrong[got[wrong] != keys[wrong]]
        return at, np.concatenate(missing) if missing else wrong

    def _find(self, keys: np.ndarray) -> np.ndarray:
        """Slots of the transitions, which are compiled first if they are new."""
        at, missing = self._probe(keys)
        if len(missing):
            mask = self.mask
            self._compile(np.unique(keys[missing]))
            if self.mask != mask:
                return self._find(keys)
            at[missing] = self._probe(keys[missing])[0]
        return at

    # -- running

    def run(self, b: np.ndarray, opens: np.ndarray, starts: np.ndarray, ends: np.ndarray, states: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Read b[start:end] in each lane from its state: the states and the counts."""
        lengths = ends - starts
        order = np.argsort(-lengths, kind="stable")  # longest first, so that the lanes still running are a prefix
        at, state, got = starts[order], states[order].astype(np.int64), np.zeros(len(starts), np.int64)
        lengths = lengths[order]
        live = np.searchsorted(-lengths, -np.arange(1, int(lengths.max(initial=0)) + 1), side="right")
        for n in live.tolist():
            here = at[:n]
            slot = self._find(np.where(opens[here], 0, state[:n]) << 8 | b[here])
            got[:n] += self.emit[slot]
            state[:n] = self.target[slot]
            at[:n] += 1
        out, counts = np.empty_like(state), np.empty_like(got)
        out[order], counts[order] = state, got
        return out, counts

    def count_bytes(self, b: np.ndarray, bounds: np.ndarray) -> np.ndarray:
        """Tokens of each text b[bounds[i]:bounds[i + 1]] of UTF-8 bytes, none of which holds a special string."""
        if self.n_edges > MOST_EDGES:
            self.clear()
        out = np.zeros(len(bounds) - 1, np.int64)
        if not len(b):
            return out
        first = np.zeros(len(b), bool)
        first[bounds[:-1][bounds[:-1] < len(b)]] = True
        opens = pretoken_starts(b, self.classes.of_bytes(b), first)
        # Chunks, each within one text.
        sizes = np.diff(bounds)
        n_chunks = -(-sizes // CHUNK)
        text = np.repeat(np.arange(len(sizes)), n_chunks)
        upto = np.cumsum(n_chunks)
        starts = bounds[text] + CHUNK * (np.arange(len(text)) - (upto - n_chunks)[text])
        ends = np.minimum(starts + CHUNK, bounds[text + 1])
        fresh = first[starts]
        # The part of each map behind the first beginning of a pre-token: the same for every entry state.
        places = np.append(np.flatnonzero(opens), len(b))
        reset = np.minimum(places[np.searchsorted(places, starts)], ends)
        constant = reset < ends
        exits, counts = np.zeros(len(starts), np.int64), np.zeros(len(starts), np.int64)
        exits[constant], counts[constant] = self.run(b, opens, reset[constant], ends[constant], np.zeros(int(constant.sum()), np.int64))
        # The part before it, from the exit of the chunk before, or from what the last bytes suggest where that exit is not constant.
        entry = np.zeros(len(starts), np.int64)
        entry[1:] = exits[:-1]
        entry[fresh] = 0
        guess = np.flatnonzero(~fresh & ~np.append(True, constant[:-1]))
        if len(guess):
            entry[guess] = self.run(b, opens, np.maximum(starts[guess] - WARM_UP, bounds[text[guess]]), starts[guess], np.zeros(len(guess), np.int64))[0]
        heads = np.zeros(len(starts), np.int64)
        rows = np.flatnonzero(reset > starts)
        while len(rows):
            states, heads[rows] = self.run(b, opens, starts[rows], reset[rows], entry[rows])
            exits[rows] = np.where(constant[rows], exits[rows], states)
            whole, total, leads = compose(fresh, entry, exits, counts + heads)
            # Chunks that are entered in a state their map does not have yet, the first of each text; what comes before them is settled.
            bad = np.flatnonzero(~whole & np.append(True, whole[:-1]) & ~fresh)
            if not len(bad):
                break
            entry[bad] = leads[bad - 1]
            rows = bad
        else:
            whole, total, leads = compose(fresh, entry, exits, counts)
        some = n_chunks > 0
        out[some] = total[upto[some] - 1]
        return out

    def count_all(self, texts: pa.Array | list[str | None]) -> np.ndarray:
        """Tokens of any texts: special strings are cut out and count one each."""
        texts = pc.fill_null(pa.array(texts, pa.large_string()) if isinstance(texts, list) else texts.cast(pa.large_string()), "")
        if not len(texts):
            return np.zeros(0, np.int64)
        bounds = np.frombuffer(texts.buffers()[1], np.int64)[texts.offset : texts.offset + len(texts) + 1]
        lo = int(bounds[0])
        data = texts.buffers()[2]
        b = np.frombuffer(data, np.uint8)[lo : int(bounds[-1])] if data is not None and data.size else np.zeros(0, np.uint8)
        bounds = bounds - lo
        found = [m.span() for m in self.specials.finditer(b.tobytes())] if self.specials else []
        owner = np.searchsorted(bounds, [s for s, _ in found], side="right") - 1
        if any(e > bounds[t + 1] for (_, e), t in zip(found, owner, strict=True)):  # over the border of two texts: each is looked at alone
            return np.concatenate([self.count_all(texts.slice(k, 1)) for k in range(len(texts))])
        if found:
            keep = np.ones(len(b), bool)
            for s, e in found:
                keep[s:e] = False
            moved = np.concatenate([[0], np.cumsum(keep)])
            cuts = np.sort(np.concatenate([bounds[:-1], [e for _, e in found]]), kind="stable")
            n = self.count_bytes(b[keep], moved[np.append(cuts, len(b))])
            of = np.searchsorted(bounds, cuts, side="right") - 1
            # A piece that begins where empty texts stand belongs to the last of them, and is empty or its own.
            return np.bincount(np.minimum(of, len(texts) - 1), n, len(texts)).astype(np.int64) + np.bincount(owner, minlength=len(texts))
        return self.count_bytes(b, bounds)


def compose(fresh: np.ndarray, entry: np.ndarray, exits: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Parallel prefix scan of the chunks' state maps within each text (fresh: its first chunk).

    Gives for each chunk whether all maps up to it fit together (each is entered in the state that the one before it is left in), the count
    up to it, and the state it is left in. A round composes each map with the one that ends a power of two before it.
    """
    ok = fresh.copy()
    ok[1:] |= entry[1:] == exits[:-1]
    done, total, step = fresh.copy(), counts.copy(), 1
    while not done.all():
        before, more = slice(None, -step), np.flatnonzero(~done[step:]) + step
        if not len(more):
            break
        ok_, total_, done_ = ok[before][more - step], total[before][more - step], done[before][more - step]
        ok[more] &= ok_
        total[more] += total_
        done[more] = done_
        step *= 2
    return ok, total, exits


_lock = threading.Lock()


@lru_cache(maxsize=2)
def _open(path: str) -> CountTransducer:
    return CountTransducer(path)


def transducer(path: str) -> CountTransducer:
    """One transducer for each file and Python worker."""
    with _lock:
        return _open(path)


@lru_cache(maxsize=2)
def _library(path: str):
    """The tokenizer of a file that cannot be compiled, None for others."""
    from tokenizers import Tokenizer

    tokenizer = Tokenizer.from_file(path)
    return None if is_byte_level(tokenizer) else tokenizer


def _counted(batches: Iterator[pa.RecordBatch], path: str, limit: int) -> Iterator[pa.RecordBatch]:
    for batch in text_slices(batches, 1, BATCH_BYTES):
        library = _library(path)
        if library:
            n = np.array([len(library.encode(t or "", add_special_tokens=False).ids) for t in batch.column(1).to_pylist()], np.int64)
        else:
            n = transducer(path).count_all(batch.column(1))
        size = pc.fill_null(pc.binary_length(batch.column(1)), 0).cast(pa.int64())
        yield pa.RecordBatch.from_arrays([batch.column(0), size, pa.array(n, pa.int64()), pa.array(n > limit)], ["doc_id", "n_bytes", "n_tokens", "over_limit"])


def count_tokens(docs: DataFrame, path: str, *, id_col: str = "doc_id", text_col: str = "text", limit: int = 1024) -> DataFrame:
    """Bytes and tokens of every text, and whether they exceed a limit. One pass, no shuffle."""
    show_package_to_workers(docs.sparkSession)
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    return rows.mapInArrow(lambda it: _counted(it, path, limit), "doc_id long, n_bytes long, n_tokens long, over_limit boolean")
