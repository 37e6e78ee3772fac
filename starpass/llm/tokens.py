"""Exact token ids for many texts, at less than the tokenizer's usual cost.

The tokenizers library decides every id. A byte-level tokenizer cuts a text into pre-tokens before anything else, and where it
cuts depends on the classes of neighbouring characters alone; so whole batches of texts are cut by numpy. Each different pre-token
goes through the library's own model once, and its ids are kept in a bounded table that one numpy step looks all pre-tokens up in. The table's
keys are the pre-token's bytes themselves, not hashes. Other kinds of tokenizer files, and texts that hold special strings, go to the library whole.
"""

from __future__ import annotations

import ctypes
import os
import threading
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: Character classes.
SPACE, LETTER, DIGIT, OTHER = 0, 1, 2, 3
#: What may follow an apostrophe to make a pre-token of its own.
CONTRACTIONS = ("'s", "'t", "'re", "'ve", "'m", "'ll", "'d")
#: Pre-tokens in each of the two generations of the table (about 80 bytes each); beyond these the library is called again.
CACHE_SEGMENTS = 600_000
#: Bytes of a pre-token that is kept in the table of numbers; longer ones are kept by a dictionary of at most LONG_SEGMENTS.
KEY_BYTES, LONG_SEGMENTS = 15, 50_000
#: Bytes of text that are encoded at once; what numpy makes of them meanwhile is some forty times as much.
ENCODED_BYTES = 1 << 19
PAD = 16
_MASKS = np.array([(1 << (8 * k)) - 1 for k in range(9)], np.uint64)
_MIX, _MIX2 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)


def byte_letters() -> list[str]:
    """The character that stands for each byte in a byte-level vocabulary: itself if it can be printed, else the next one from U+0100 on."""
    shown = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
    rest = iter(range(0x100, 0x200))
    return [chr(b) if b in shown else chr(next(rest)) for b in range(256)]


def is_byte_level(tokenizer) -> bool:
    """Whether pre-tokens are cut by character classes, and their bytes merged without further options."""
    import json

    spec = json.loads(tokenizer.to_str())
    pre, model = spec.get("pre_tokenizer") or {}, spec["model"]
    plain = not any(model.get(k) for k in ("dropout", "unk_token", "continuing_subword_prefix", "end_of_word_suffix", "fuse_unk", "byte_fallback", "ignore_merges"))
    cuts = pre.get("type") == "ByteLevel" and pre.get("use_regex", True) and not pre.get("add_prefix_space")
    return bool(cuts and plain and model.get("type") == "BPE" and not spec.get("normalizer"))


class CharClasses:
    """Classes of characters as the tokenizer's own pre-tokenizer has them; each is asked for once."""

    def __init__(self, pre_tokenizer):
        self.pre = pre_tokenizer
        self.table = np.full(0x110000, 255, np.uint8)
        self.of(np.arange(128))
        self.ascii = np.zeros(256, np.uint8)
        self.ascii[:128] = self.table[:128]

    def _ask(self, code: int) -> int:
        if 0xD800 <= code < 0xE000:
            return OTHER
        for cls, probe in ((LETTER, "a"), (DIGIT, "1"), (OTHER, "!")):
            if len(self.pre.pre_tokenize_str(probe + chr(code))) == 1:
                return cls
        return SPACE

    def of(self, codes: np.ndarray) -> np.ndarray:
        got = self.table[codes]
        if (got == 255).any():
            for code in np.unique(codes[got == 255]).tolist():
                self.table[code] = self._ask(code)
            got = self.table[codes]
        return got

    def of_bytes(self, b: np.ndarray) -> np.ndarray:
        """The class of the character that each byte of UTF-8 text is part of."""
        cls = self.ascii[b]
        high = np.flatnonzero(b >= 0x80)
        if len(high):
            lead = high[b[high] >= 0xC0]
            first = b[lead].astype(np.int64)
            width = 2 + (first >= 0xE0) + (first >= 0xF0)
            last = len(b) - 1
            code = np.where(first >= 0xF0, first & 0x07, np.where(first >= 0xE0, first & 0x0F, first & 0x1F))
            for k in range(1, 4):
                more = width > k
                code[more] = code[more] << 6 | b[np.minimum(lead[more] + k, last)] & 0x3F
            found = self.of(np.minimum(code, 0x10FFFF))
            for k in range(4):
                some = width > k
                cls[np.minimum(lead[some] + k, last)] = found[some]
        return cls


def pretoken_starts(b: np.ndarray, cls: np.ndarray, first: np.ndarray) -> np.ndarray:
    """Which bytes open a pre-token. cls: the class of each byte's character; first: where texts begin."""
    start = first.copy()
    n = len(b)
    if n < 2:
        return start
    start[1:] |= cls[1:] != cls[:-1]
    # The last white space before something else stands apart from those before it; a blank joins what follows.
    last = np.flatnonzero((cls[:-1] == SPACE) & (cls[1:] != SPACE) & ~first[1:])
    opens = last.copy()
    while (inside := (b[opens] & 0xC0) == 0x80).any():
        opens[inside] -= 1
    start[opens] = True
    start[last[b[last] == 32] + 1] = False
    quote = np.flatnonzero(b[:-1] == 39)
    if len(quote):
        before = np.maximum(quote - 1, 0)
        quote = quote[(first[quote] | ((cls[before] != OTHER) & (b[before] != 32))) & ~first[quote + 1]]
        second = np.minimum(quote + 2, n - 1)
        there = (quote + 2 < n) & ~first[second]
        for c in CONTRACTIONS:
            hit = b[quote + 1] == ord(c[1])
            if len(c) == 3:
                hit &= there & (b[second] == ord(c[2]))
            at = quote[hit]
            start[at + 1] = False
            end = at + len(c)
            start[end[end < n]] = True
    return start


class _Generation:
    """An open hash table from the bytes of a pre-token to its ids, which lie in one long array."""

    def __init__(self, size: int = 1 << 14):
        self.pool, self.pool_used, self.used = np.zeros(size, np.uint32), 0, 0
        self._table(size)

    def _table(self, size: int) -> None:
        self.mask, self.shift = size - 1, np.uint64(64 - (size.bit_length() - 1))
        self.low, self.high = np.zeros(size, np.uint64), np.zeros(size, np.uint64)  # high holds the length, so 0 is a free slot
        self.at, self.n = np.zeros(size, np.int64), np.zeros(size, np.int32)

    def _home(self, low: np.ndarray, high: np.ndarray) -> np.ndarray:
        mixed = low * _MIX ^ high * _MIX2
        mixed ^= mixed >> np.uint64(29)
        return ((mixed * _MIX) >> self.shift).astype(np.int64)

    def find(self, low: np.ndarray, high: np.ndarray) -> np.ndarray:
        """Slots of the keys, -1 for those that are not there."""
        slot = self._home(low, high)
        open_ = np.flatnonzero((self.low[slot] != low) | (self.high[slot] != high))
        while len(open_):
            here = slot[open_]
            free = self.high[here] == 0
            slot[open_[free]] = -1
            open_ = open_[~free]
            here = (slot[open_] + 1) & self.mask
            slot[open_] = here
            open_ = open_[(self.low[here] != low[open_]) | (self.high[here] != high[open_])]
        return slot

    def _place(self, low: np.ndarray, high: np.ndarray, at: np.ndarray, n: np.ndarray) -> None:
        slot, left = self._home(low, high), np.arange(len(low))
        while len(left):
            free = left[self.high[slot[left]] == 0]
            order = np.full(len(free), -1)
            _, one = np.unique(slot[free], return_index=True)
            order[one] = 1
            won = free[order > 0]
            s = slot[won]
            self.low[s], self.high[s], self.at[s], self.n[s] = low[won], high[won], at[won], n[won]
            done = np.zeros(len(low), bool)
            done[won] = True
            left = left[~done[left]]
            slot[left] = (slot[left] + 1) & self.mask

    def put(self, low: np.ndarray, high: np.ndarray, ids: np.ndarray, n: np.ndarray) -> None:
        """Enter different new keys, with their ids one after another."""
        while self.pool_used + len(ids) > len(self.pool):
            self.pool = np.concatenate([self.pool, np.zeros(len(self.pool), np.uint32)])
        self.pool[self.pool_used : self.pool_used + len(ids)] = ids
        at = self.pool_used + np.cumsum(n) - n
        self.pool_used += len(ids)
        if 2 * (self.used + len(low)) > self.mask:
            full = self.high != 0
            old = self.low[full], self.high[full], self.at[full], self.n[full]
            size = self.mask + 1
            while 2 * (self.used + len(low)) > size - 1:
                size *= 2
            self._table(size)
            self._place(*old)
        self._place(low, high, at, n)
        self.used += len(low)

    def ids_at(self, slots: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        n = self.n[slots].astype(np.int64)
        return self.pool[spread(self.at[slots], n)], n


def spread(starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """The places start, start + 1, ... of every run, one run after another."""
    ends = np.cumsum(lengths)
    return np.repeat(starts - (ends - lengths), lengths) + np.arange(int(ends[-1]) if len(ends) else 0)


class SegmentEncoder:
    """Ids of whole texts under one tokenizer file of the tokenizers library."""

    def __init__(self, path: str, cache_segments: int = CACHE_SEGMENTS):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")  # a task has one core, and threads keep memory of their own
        from tokenizers import Tokenizer
        from tokenizers.pre_tokenizers import CharDelimiterSplit

        self.tokenizer = Tokenizer.from_file(path)
        self.specials = [t.content.encode() for t in self.tokenizer.get_added_tokens_decoder().values()]
        self.cache_segments = cache_segments
        self.table, self.older = _Generation(), _Generation()
        self.long: dict[bytes, np.ndarray] = {}
        self.byte_level = is_byte_level(self.tokenizer)
        if self.byte_level:
            self.classes = CharClasses(self.tokenizer.pre_tokenizer)
            # The same model, told where pre-tokens end by blanks, which stand for no byte.
            self.pieces = Tokenizer(self.tokenizer.model)
            self.pieces.pre_tokenizer = CharDelimiterSplit(" ")
            self.letters = dict(enumerate(byte_letters()))
            vocab = self.tokenizer.get_vocab()
            self.n_bytes = np.zeros(max(vocab.values(), default=0) + 1, np.int64)
            for token, i in vocab.items():
                self.n_bytes[i] = len(token)

    def raw(self, text: str) -> np.ndarray:
        """Ids of one text by the library alone."""
        return np.asarray(self.tokenizer.encode(text, add_special_tokens=False).ids, np.uint32)

    def _learn(self, pieces: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of pre-tokens, one after another, and how many each has."""
        got, counts = [], []
        for i in range(0, len(pieces), 4000):
            part = pieces[i : i + 4000]
            text = b"\n".join(x.replace(b"\n", b"\x00") if b"\n" in x else x for x in part) if not any(b"\x00" in x for x in part) else None
            if text is None:
                joined = " ".join(x.decode("latin-1").translate(self.letters) for x in part)
            else:  # a new line parts the pieces, those inside them are written as zero bytes meanwhile
                joined = text.decode("latin-1").translate(self.letters | {10: " ", 0: self.letters[10]})
            ids = np.asarray(self.pieces.encode_batch_fast([joined], add_special_tokens=False)[0].ids, np.uint32)
            ends = np.searchsorted(np.cumsum(self.n_bytes[ids]), np.cumsum([len(x) for x in part])) + 1
            got.append(ids)
            counts.append(np.diff(ends, prepend=0))
        return (np.concatenate(got), np.concatenate(counts).astype(np.int64)) if got else (np.zeros(0, np.uint32), np.zeros(0, np.int64))

    def _long_ids(self, pieces: list[bytes]) -> list[np.ndarray]:
        if len(self.long) > LONG_SEGMENTS:
            self.long = {}
        new = [x for x in dict.fromkeys(pieces) if x not in self.long]
        ids, n = self._learn(new)
        found = dict(zip(new, np.split(ids, np.cumsum(n)[:-1]), strict=True)) if new else {}
        out = [found[x] if x in found else self.long[x] for x in pieces]
        self.long.update((k, v) for k, v in found.items() if len(k) <= 256)
        return out

    def encode_bytes(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of the texts data[offsets[i]:offsets[i + 1]] of UTF-8 bytes, one after another, and where each text's ids begin and end."""
        lo, hi = int(offsets[0]), int(offsets[-1])
        offsets = offsets.astype(np.int64) - lo
        padded = np.zeros(hi - lo + PAD, np.uint8)
        padded[: hi - lo] = data[lo:hi]
        b = padded[: hi - lo]
        n_texts = len(offsets) - 1
        if not len(b):
            return np.zeros(0, np.uint32), np.zeros(n_texts + 1, np.int64)
        first = np.zeros(len(b), bool)
        first[offsets[:-1][offsets[:-1] < len(b)]] = True
        starts = np.flatnonzero(pretoken_starts(b, self.classes.of_bytes(b), first))
        sizes = np.diff(starts, append=len(b))
        words = np.ndarray((len(b) + PAD - 7,), "<u8", padded, strides=(1,))
        short = sizes <= KEY_BYTES
        at, size = (starts, sizes) if short.all() else (starts[short], sizes[short])
        low = words[at] & _MASKS[np.minimum(size, 8)]
        high = words[at + 8] & _MASKS[np.maximum(size - 8, 0)] | size.astype(np.uint64) << np.uint64(56)
        if self.table.used > self.cache_segments:
            self.older, self.table = self.table, _Generation()
        slots, mask = self.table.find(low, high), self.table.mask
        missing = np.flatnonzero(slots < 0)
        if len(missing):
            order = missing[np.lexsort((high[missing], low[missing]))]
            new = np.ones(len(order), bool)
            new[1:] = (low[order[1:]] != low[order[:-1]]) | (high[order[1:]] != high[order[:-1]])
            one = order[new]
            if self.older.used:
                held = self.older.find(low[one], high[one])
                again = one[held >= 0]
                self.table.put(low[again], high[again], *self.older.ids_at(held[held >= 0]))
                one = one[held < 0]
            memory = padded.tobytes()
            self.table.put(low[one], high[one], *self._learn([memory[s : s + k] for s, k in zip(at[one].tolist(), size[one].tolist(), strict=True)]))
            # Other slots may have moved as well, if the table has grown.
            if self.table.mask != mask:
                slots = self.table.find(low, high)
            else:
                slots[missing] = self.table.find(low[missing], high[missing])
        counts = np.zeros(len(starts), np.int64)
        counts[short] = self.table.n[slots]
        long = np.flatnonzero(~short)
        extra = self._long_ids([b[s : s + k].tobytes() for s, k in zip(starts[long].tolist(), sizes[long].tolist(), strict=True)]) if len(long) else []
        counts[long] = [len(x) for x in extra]
        if len(long):
            pool = np.concatenate([self.table.pool[: self.table.pool_used], *extra])
            places = np.zeros(len(starts), np.int64)
            places[short] = self.table.at[slots]
            places[long] = self.table.pool_used + np.cumsum(counts[long]) - counts[long]
        else:
            pool, places = self.table.pool, self.table.at[slots]
        ids = pool[spread(places, counts)]
        upto = np.concatenate([[0], np.cumsum(counts)])
        return ids, upto[np.searchsorted(starts, offsets)]

    def encode_array(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of an Arrow string array's texts, one after another, and where each text's begin and end. A null text counts as empty."""
        texts = pc.fill_null(texts.cast(pa.large_string()), "")
        offsets = np.frombuffer(texts.buffers()[1], np.int64)[texts.offset : texts.offset + len(texts) + 1] if len(texts) else np.zeros(1, np.int64)
        memory = texts.buffers()[2]
        data = np.frombuffer(memory, np.uint8) if memory is not None and memory.size else np.zeros(0, np.uint8)
        if not self.byte_level:
            return self._by_library(texts, np.ones(len(texts), bool), None)
        inside = memoryview(data)[int(offsets[0]) : int(offsets[-1])].tobytes() if self.specials else b""
        odd = np.zeros(len(texts), bool)
        for s in self.specials:  # cut out by the library before anything else
            at = inside.find(s) if s else -1
            while at >= 0:
                row = int(np.searchsorted(offsets, int(offsets[0]) + at, side="right")) - 1
                odd[row] = True
                at = inside.find(s, max(at + 1, int(offsets[row + 1] - offsets[0]) - len(s) + 1))
        if not odd.any():
            return self.encode_bytes(data, offsets)
        return self._by_library(texts, odd, (data, offsets))

    def _by_library(self, texts: pa.Array, odd: np.ndarray, plain: tuple[np.ndarray, np.ndarray] | None) -> tuple[np.ndarray, np.ndarray]:
        """The odd texts by the library, the others as usual."""
        parts: list[np.ndarray] = []
        rows = np.flatnonzero(np.diff(odd, prepend=~odd[:1], append=~odd[-1:])) if len(odd) else np.zeros(0, np.int64)
        for a, b in zip(rows[:-1].tolist(), rows[1:].tolist(), strict=True):
            if odd[a]:
                parts += [self.raw(texts[k].as_py()) for k in range(a, b)]
            else:
                ids, ends = self.encode_bytes(plain[0], plain[1][a : b + 1])
                parts += np.split(ids, ends[1:-1])
        return np.concatenate([np.zeros(0, np.uint32), *parts]), np.cumsum([0, *map(len, parts)])

    def encode(self, texts: list[str | None]) -> list[np.ndarray]:
        """Ids of each text."""
        ids, ends = self.encode_array(pa.array([t if t is None else t.encode("utf-8", "replace").decode() for t in texts], pa.large_string()))
        return [ids[a:b] for a, b in zip(ends[:-1].tolist(), ends[1:].tolist(), strict=True)]


def with_end(ids: np.ndarray, ends: np.ndarray, end_id: int) -> tuple[np.ndarray, np.ndarray]:
    """The same texts, each followed by the end id."""
    more = ends + np.arange(len(ends))
    out = np.full(int(more[-1]), end_id, np.uint32)
    keep = np.ones(len(out), bool)
    keep[more[1:] - 1] = False
    out[keep] = ids
    return out, more


_lock = threading.Lock()


@lru_cache(maxsize=4)
def _open(path: str, cache_segments: int) -> SegmentEncoder:
    return SegmentEncoder(path, cache_segments)


def encoder(path: str, cache_segments: int = CACHE_SEGMENTS) -> SegmentEncoder:
    """One encoder for each file and Python worker."""
    with _lock:
        return _open(path, cache_segments)


def tokenizer_path(name: str = "byte_bpe_50k.json") -> str:
    """Where the named public vocabulary lies on the machine that asks."""
    from starpass import _tokenizer_assets

    return _tokenizer_assets.path(name)


def text_slices(batches: Iterator[pa.RecordBatch], column: int, budget: int = 1 << 20) -> Iterator[pa.RecordBatch]:
    """The same rows in batches with about so many bytes of text: what Python makes of a batch stays small."""
    for batch in batches:
        sizes = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False).astype(np.int64)
        for a, b in sub_batches(sizes, budget):
            yield batch.slice(a, b - a)
    give_back()


def give_back() -> None:
    """Return what a task has freed to the system: a worker that runs task after task would else keep its highest use."""
    pa.default_memory_pool().release_unused()
    libc = ctypes.CDLL(None)
    if hasattr(libc, "malloc_trim"):
        libc.malloc_trim(0)


def sub_batches(lengths: np.ndarray, budget: int) -> list[tuple[int, int]]:
    """Row ranges whose lengths sum to about the budget; a longer row stands alone."""
    if not len(lengths):
        return []
    marks = np.cumsum(lengths) // max(1, budget)
    cuts = np.flatnonzero(np.diff(marks)) + 1
    edges = [0, *cuts.tolist(), len(lengths)]
    return list(zip(edges[:-1], edges[1:], strict=True))
