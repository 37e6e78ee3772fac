"""Token files, counts, packing, lines, quality and licences against brute force and on awkward rows."""

from __future__ import annotations

import hashlib
import random
import re
import textwrap
import zlib
from collections import Counter

import numpy as np
import pytest
from conftest import MEDIUM, SMALL
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from starpass.llm import licences, line_dedup, packing, quality, queries, token_counts, token_files
from starpass.llm.tokens import CharClasses, SegmentEncoder, encoder, sub_batches, tokenizer_path

PATH = tokenizer_path()
SCHEMA = "doc_id bigint, text string, source string, n_chars bigint, drops string, pattern string, position int, tokens int"
AWKWARD = [None, "", " ", "\n\n", "a", "it's  'll done\n\n\n x", "Ünï çödé 日本語テキスト", "x<|endoftext|>y <|endoftext|>", "word " * 4000, "a" * 3000, "\t\x0b\x0c\r\x1c ", "é" * 700 + " 1234567890" * 90, "!!!???" * 200, "​ 　 x"]


def awkward(spark, repeat: bool = True):
    rows = [(i, t, "s", 1, "x", "y", 2, 3) for i, t in enumerate(AWKWARD)]
    rows += [(5, AWKWARD[5], "s", 1, "x", "y", 2, 3), (None, "no id", None, None, None, None, None, None)] if repeat else []
    return spark.createDataFrame(rows, SCHEMA)


@pytest.fixture(scope="module")
def library():
    return Tokenizer.from_file(PATH)


def ids_of(library, text):
    return [*library.encode(text or "", add_special_tokens=False).ids, 0]


def crc(ids):
    return zlib.crc32(np.array(ids, "<u4").tobytes())


TEXTS = st.lists(st.sampled_from([" ", "\n", "'", "s", "re", "ll", "a", "B", "é", "1", "!", ".", "日", "\t", "\xa0", "<|endoftext|>", "word", "\x1c"]), max_size=30).map("".join)


@given(TEXTS)
@settings(max_examples=300, deadline=None)
def test_encoder_and_transducer_equal_the_library(text):
    lib = encoder(PATH).tokenizer
    want = lib.encode(text, add_special_tokens=False).ids
    assert encoder(PATH).encode([text])[0].tolist() == want
    assert token_counts.transducer(PATH).count_all([text])[0] == len(want)


MARKS = ["-", ".", "'", '"', "(", ")", "->", "'s", "'ll", " '", "\u2000", "\u2003", "\u2009", "\u200a", "\u200b", "\u3000", "\xa0", "\x85", "\x1c", " ", "  ", "\n", "x", "bar", "é", "ß", "1", "²", "日", "\U0001f600", "\x00"]


@pytest.mark.parametrize("cache", [600_000, 50])
def test_many_texts_at_once(library, cache):
    """Fresh and warm tables, two generations, texts that hold much punctuation and all kinds of white space."""
    rng, e = random.Random(cache), SegmentEncoder(PATH, cache)
    texts = ["".join(rng.choice(MARKS) for _ in range(rng.randint(0, 30))) for _ in range(3000)] + ["'-,xbar(see(seeend.foo-)", "a" * 2000, None, "x" * 16, " " * 40]
    want = [library.encode(t or "", add_special_tokens=False).ids for t in texts]
    for size in (7, 500, 10_000):
        assert [x.tolist() for i in range(0, len(texts), size) for x in e.encode(texts[i : i + size])] == want


def test_classes_are_the_libraries():
    """White space by the library's own pattern, for every character of the first plane."""
    classes = CharClasses(Tokenizer.from_file(PATH).pre_tokenizer)
    white = {c for c in range(0x10000) if not 0xD800 <= c < 0xE000 and classes.of(np.array([c]))[0] == 0}
    assert white == {9, 10, 11, 12, 13, 32, 0x85, 0xA0, 0x1680, *range(0x2000, 0x200B), 0x2028, 0x2029, 0x202F, 0x205F, 0x3000} and ord("-") not in white


def test_other_tokenizer_files_go_to_the_library():
    path = tokenizer_path("word_bpe_49k.json")
    lib, e = Tokenizer.from_file(path), SegmentEncoder(path)
    assert not e.byte_level and [x.tolist() for x in e.encode(["Some words, it's", "", None, "é-"])] == [lib.encode(t, add_special_tokens=False).ids for t in ("Some words, it's", "", "", "é-")]


def test_files_and_pieces_of_the_table(spark, library):
    """Every id of every document, as the library gives it."""
    docs = {r["doc_id"]: r["text"] for r in queries.documents(spark, MEDIUM).collect()}
    ids, at = {d: ids_of(library, t) for d, t in docs.items()}, 0
    files = {r["doc_id"]: r for r in queries.op2_token_files(spark, MEDIUM).collect()}
    assert files.keys() == ids.keys()
    for d in sorted(ids):
        assert (files[d]["start"], files[d]["n_tokens"], files[d]["ids_crc32"]) == (at, len(ids[d]), crc(ids[d]))
        at += len(ids[d])
    pieces = queries.op8_power_of_two_packing(spark, MEDIUM).collect()
    assert sum(r["length"] for r in pieces) == at and all(r["ids_crc32"] == crc(ids[r["doc_id"]][r["start"] : r["start"] + r["length"]]) for r in pieces)
    counts = {r["doc_id"]: r["n_tokens"] for r in queries.op4_token_counts(spark, MEDIUM).collect()}
    assert counts == {d: len(x) - 1 for d, x in ids.items()}


def test_transducer_over_chunks_and_clears(library):
    rng = random.Random(1)
    t = token_counts.CountTransducer(PATH)
    texts = ["".join(rng.choice("ab '\n!1é日 slrevtmd ") for _ in range(n)) for n in (5000, 1, 129, 700)] + ["x" * 1000, " " * 1000, "9" * 400 + "a'b" * 300]
    want = [len(library.encode(x, add_special_tokens=False).ids) for x in texts]
    assert t.count_all(texts).tolist() == want
    t.n_edges = token_counts.MOST_EDGES + 1
    assert t.count_all(texts).tolist() == want and t.n_edges < token_counts.MOST_EDGES


@pytest.mark.parametrize("warm_up", [48, 1, 0])
def test_state_maps_compose(library, monkeypatch, warm_up):
    """Pre-tokens over many chunks, entered in states that are guessed from few bytes or none: what was wrong is found and run again."""
    monkeypatch.setattr(token_counts, "WARM_UP", warm_up)
    rng, t = random.Random(warm_up), token_counts.CountTransducer(PATH)
    texts = ["".join(rng.choice("etaoinshrdlu") for _ in range(n)) for n in (1, 127, 128, 129, 1000, 5000)] + ["a" * 1000, "9" * 700, " " * 600 + "x", "日本" * 300, "", "<|endoftext|>" * 20 + "ab" * 400, "x<|endoftext|>"]
    assert t.count_all(texts).tolist() == [len(library.encode(x, add_special_tokens=False).ids) for x in texts]


def test_prefix_scan():
    rng = np.random.default_rng(5)
    for n in (1, 2, 7, 100):
        fresh = rng.random(n) < 0.2
        fresh[0] = True
        entry, exits, counts = rng.integers(0, 2, n), rng.integers(0, 2, n), rng.integers(-3, 9, n)
        ok, total, left = token_counts.compose(fresh, entry, exits, counts)
        for k in range(n):
            a = max(i for i in range(k + 1) if fresh[i])
            assert total[k] == counts[a : k + 1].sum() and ok[k] == all(entry[i] == exits[i - 1] for i in range(a + 1, k + 1)) and left[k] == exits[k]


def test_transducer_equals_the_library_on_many_texts(library):
    rng, t = random.Random(12), token_counts.CountTransducer(PATH)
    marks = [*MARKS, "<|endoftext|>", "<|endof", "text|>", "the", "ing", "\u0301", "٣"]
    texts = ["".join(rng.choice(marks) for _ in range(rng.randint(0, 30))) for _ in range(10_000)]
    want = [len(library.encode(x, add_special_tokens=False).ids) for x in texts]
    assert [n for i in range(0, len(texts), 700) for n in t.count_all(texts[i : i + 700]).tolist()] == want


def test_merges_are_the_librarys(library):
    m = token_counts.transducer(PATH).merges
    assert len(m.tokens) > 50_000 and all(m.merge(x.encode()) == library.encode(x, add_special_tokens=False).ids for x in ("hello", "zzzz", "Ünïcödé", "abababab", "9999999"))


@given(st.lists(st.one_of(st.integers(0, 1), st.integers(0, 60_000), st.integers(0, 2**64 - 1)), max_size=900))
@settings(max_examples=150, deadline=None)
def test_simple8b_round_trip(ids):
    words, per_block = token_files.encode_blocks(np.array(ids, np.uint64))
    assert token_files.decode_blocks(words, per_block, len(ids)).tolist() == ids


def test_simple8b_packs_small_ids():
    for value, n in ((0, 120), (1, 60), (3, 30), (200, 7), (50_000, 3)):
        words, _ = token_files.encode_blocks(np.full(240, value, np.uint64))
        assert len(words) == -(-240 // n)


def test_token_files(spark, library):
    got = token_files.token_digests(awkward(spark), PATH).collect()
    by = sorted(got, key=lambda r: r["start"])
    assert [r["doc_id"] for r in by] == sorted([r["doc_id"] for r in by], key=lambda x: (x is not None, x or 0))
    at = 0
    for r in by:
        assert r["start"] == at
        at += r["n_tokens"]
        ids = ids_of(library, "no id" if r["doc_id"] is None else AWKWARD[r["doc_id"]])
        assert (r["n_tokens"], r["ids_crc32"]) == (len(ids), crc(ids))
    assert len(by) == len(AWKWARD) + 2


def test_token_files_hold_ids_and_empty_tables(spark, library, tmp_path):
    docs = awkward(spark, repeat=False)
    token_files.write_token_files(docs, str(tmp_path / "t"), PATH)
    for r in token_files.read_token_files(spark, str(tmp_path / "t"), with_ids=True).collect():
        assert r["ids"] == ids_of(library, AWKWARD[r["doc_id"]])
    assert token_files.token_digests(docs.where("false"), PATH).count() == 0


def test_ranges_are_numbered(spark):
    rows = spark.createDataFrame([(i,) for i in (*range(-50, 400, 3), None)], "doc_id bigint")
    for bounds in ([], [5], [0, 10, 20], list(range(-40, 390, 7))):
        for r in rows.select("doc_id", token_files.range_number(bounds).alias("n")).collect():
            assert r["n"] == (0 if r["doc_id"] is None else sum(b <= r["doc_id"] for b in bounds))


def test_counts(spark, library):
    for r in token_counts.count_tokens(awkward(spark), PATH, limit=1000).collect():
        t = "no id" if r["doc_id"] is None else AWKWARD[r["doc_id"]] or ""
        n = len(library.encode(t, add_special_tokens=False).ids)
        assert (r["n_bytes"], r["n_tokens"], r["over_limit"]) == (len(t.encode()), n, n > 1000)
    assert token_counts.count_tokens(awkward(spark).where("false"), PATH).count() == 0


def test_counts_of_the_table(spark, library):
    docs = {r["doc_id"]: r["text"] for r in queries.documents(spark, SMALL).collect()}
    for r in queries.op4_token_counts(spark, SMALL).collect():
        assert r["n_tokens"] == len(library.encode(docs[r["doc_id"]] or "", add_special_tokens=False).ids)


def test_packing(spark, library):
    rows = packing.pack_documents(awkward(spark), PATH, with_ids=True).collect()
    assert len({r["sequence_id"] for r in rows}) == len(rows)
    for doc, text in [*enumerate(AWKWARD), (None, "no id")]:
        ids, mine = ids_of(library, text), sorted((r for r in rows if r["doc_id"] == doc), key=lambda r: (r["start"], r["sequence_id"]))
        times = 2 if doc == 5 else 1
        assert sum(r["length"] for r in mine) == times * len(ids)
        for r in mine:
            part = ids[r["start"] : r["start"] + r["length"]]
            assert r["ids"] == part and r["ids_crc32"] == crc(part) and r["doc_tokens"] == len(ids) and r["offset"] == 0
            assert r["length"] & (r["length"] - 1) == 0 and r["length"] <= 1024
    assert packing.pack_documents(awkward(spark).where("false"), PATH).count() == 0
    assert all(r["bucket"] == r["length"].bit_length() - 1 == r["sequence_id"] >> 57 for r in rows)
    dealt = packing.batches(packing.pack_documents(awkward(spark), PATH), tokens_per_batch=2048).collect()
    assert len(dealt) == len(rows) and all(len({r["length"] for r in dealt if r["batch_id"] == b}) == 1 for b in {r["batch_id"] for r in dealt})
    report = {r["length"]: r["n_tokens"] for r in packing.bucket_report(packing.pack_documents(awkward(spark), PATH)).collect()}
    assert sum(report.values()) == sum(r["length"] for r in rows)
    with pytest.raises(ValueError):
        packing.pack_documents(awkward(spark), PATH, longest=1000)


@given(st.integers(0, 10_000), st.sampled_from([1, 2, 64, 1024]))
def test_binary_lengths(n, longest):
    got = packing.binary_lengths(n, longest)
    assert sum(got) == n and got == sorted(got, reverse=True) and all(x & (x - 1) == 0 for x in got)


def test_pieces_of_all_documents_at_once():
    tokens = np.array([1, 5, 1024, 1023, 4096, 3000, 2])
    for longest in (1, 8, 1024):
        doc, start, length = packing.cut_pieces(tokens, longest)
        for d, n in enumerate(tokens.tolist()):
            want = packing.binary_lengths(n, longest)
            assert length[doc == d].tolist() == want and start[doc == d].tolist() == [sum(want[:k]) for k in range(len(want))]


def test_sub_batches():
    assert sub_batches(np.zeros(0, np.int64), 5) == []
    cut = sub_batches(np.array([3, 3, 10, 1, 1]), 5)
    assert cut[0][0] == 0 and cut[-1][1] == 5 and all(a[1] == b[0] for a, b in zip(cut, cut[1:], strict=False))


# -- lines


def key_of(line):
    return line.strip(line_dedup.BLANK).translate(str.maketrans(line_dedup.UPPER, line_dedup.LOWER))


def clean_by_hand(docs, least_length=20, least_docs=3):
    holders = {}
    for d, t in docs:
        for line in (t or "").split("\n"):
            if len(key_of(line)) >= least_length:
                holders.setdefault(key_of(line), set()).add(d)
    last = {k: max(h, key=lambda x: (x is not None, x or 0)) for k, h in holders.items() if len(h) >= least_docs}
    return [(d, "\n".join(x for x in (t or "").split("\n") if last.get(key_of(x), d) == d)) for d, t in docs]


def make_lines(seed=3, n=60):
    rng = random.Random(seed)
    pool = [f"line number {i} that many documents share" for i in range(12)] + ["short", "", "  Padded LINE with Capitals that is shared \t", "padded line with capitals that is shared"]
    return [(i, None if i == 7 else "\n".join(rng.choice(pool) if rng.random() < 0.6 else f"own line of document {i} and number {k}" for k in range(rng.randint(0, 9)))) for i in range(n)]


def test_line_dedup(spark):
    docs = [*make_lines(), (3, make_lines()[3][1]), (None, "line number 1 that many documents share\nown")]
    got = line_dedup.drop_repeated_lines(spark.createDataFrame(docs, "doc_id bigint, text string"), with_text=True).collect()
    want = Counter((d, hashlib.sha256(t.encode()).hexdigest(), t) for d, t in clean_by_hand(docs))
    assert Counter((r["doc_id"], r["kept_sha256"], r["kept_text"]) for r in got) == want
    assert any(r["n_dropped"] for r in got)


def test_line_dedup_awkward(spark):
    got = line_dedup.drop_repeated_lines(awkward(spark)).collect()
    assert len(got) == len(AWKWARD) + 2 and all(r["n_dropped"] == 0 for r in got)
    assert line_dedup.drop_repeated_lines(awkward(spark).where("false")).count() == 0
    stripped = line_dedup.strip_documents(awkward(spark))
    assert stripped.columns == awkward(spark).columns and Counter(map(tuple, stripped.collect())) == Counter(map(tuple, awkward(spark).collect()))


def test_cuckoo_filter():
    rng = np.random.default_rng(2)
    h1, h2 = (rng.integers(-(2**63), 2**63 - 1, 5000) for _ in range(2))
    f = line_dedup.CuckooFilter.of(h1, h2)
    assert f.contains(h1, h2).all()
    other = rng.integers(-(2**63), 2**63 - 1, 20_000)
    assert f.contains(other, other[::-1]).mean() < 0.01
    f.remove(h1[:2500], h2[:2500])
    assert f.contains(h1[2500:], h2[2500:]).all() and f.contains(h1[:2500], h2[:2500]).mean() < 0.01
    again = line_dedup.CuckooFilter.from_bytes(f.to_bytes())
    assert again.insert(h1[:2500], h2[:2500]) and again.contains(h1, h2).all()
    tight = line_dedup.CuckooFilter(8)
    assert not tight.insert(h1, h2)


def test_filter_chain():
    rng = np.random.default_rng(4)
    h1, h2 = (rng.integers(-(2**63), 2**63 - 1, 6000) for _ in range(2))
    chain = line_dedup.FilterChain()
    for a in range(0, 6000, 500):
        chain.insert(h1[a : a + 500], h2[a : a + 500])
    assert 1 < len(chain.filters) < 12 and chain.contains(h1, h2).all()
    chain.remove(h1[:3000], h2[:3000])
    assert chain.contains(h1[:3000], h2[:3000]).mean() < 0.01 and chain.contains(h1[3000:], h2[3000:]).mean() > 0.99
    chain.remove(h1[3000:], h2[3000:])
    assert not any(f.table.any() for f in chain.filters)


def table_of(index):
    return sorted(map(tuple, index.references().select("h1", "h2", "doc_id").collect()), key=str)


def test_line_index_is_reversible(spark):
    docs = make_lines(5, 30)
    frame = spark.createDataFrame(docs, "doc_id bigint, text string")
    index = line_dedup.LineIndex(spark, shards=4)
    index.insert(frame.where("doc_id < 20"))
    first = table_of(index)
    index.insert(frame.where("doc_id >= 20"))
    got = {r["doc_id"]: r["kept_text"] for r in index.clean(frame).collect()}
    assert got == dict(clean_by_hand(docs))
    both = table_of(index)
    index.insert(frame.where("doc_id > 10"))  # again: nothing changes
    assert table_of(index) == both
    gone = index.delete(frame.where("doc_id >= 20").select("doc_id"))
    assert table_of(index) == first
    assert gone.count() and index.may_hold(gone).where("maybe").count() <= 1
    held = index.references().select("h1", "h2").distinct()
    assert index.may_hold(held).where("not maybe").count() == 0
    left = {r["doc_id"]: r["kept_text"] for r in index.clean(frame.where("doc_id < 20")).collect()}
    assert left == dict(clean_by_hand(docs[:20]))
    index.close()


def test_line_index_on_awkward_documents(spark):
    """Nothing inserted, null and repeated ids, an id that is not there."""
    index = line_dedup.LineIndex(spark, shards=3)
    empty = spark.createDataFrame([], "doc_id bigint, text string")
    assert index.insert(empty).count() == 0 and index.clean(empty).count() == 0 and index.delete(empty.select("doc_id")).count() == 0
    line = "one line that is long enough to count"
    frame = spark.createDataFrame([(None, line), (1, line), (1, line), (2, line), (3, None)], "doc_id bigint, text string")
    assert index.insert(frame).count() == 1
    assert Counter((r["doc_id"], r["n_dropped"]) for r in index.clean(frame).collect()) == Counter([(None, 1), (1, 1), (1, 1), (2, 0), (3, 0)])
    index.delete(spark.createDataFrame([(None,), (77,)], "doc_id bigint"))
    assert all(r["n_dropped"] == 0 for r in index.clean(frame).collect())
    assert index.delete(spark.createDataFrame([(1,), (2,)], "doc_id bigint")).count() == 1 and index.references().count() == 0


# -- quality


def base_by_hand(t):
    w = re.findall(r"[^\x20\x09-\x0D]+", t or "")
    lines = [x for x in (t or "").split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    windows = Counter(zip(w, w[1:], w[2:], strict=False))
    covered = {i + k for i in range(len(w) - 2) if windows[w[i], w[i + 1], w[i + 2]] > 1 for k in range(3)}
    return len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t or "")), len(lines) - len(set(lines)), len(covered)


@given(st.lists(st.sampled_from(["a", "b", "é#", "\n", " ", "  ", "word", "\t", "日|", "\x1c", "\x0b"]), max_size=60).map("".join))
@settings(max_examples=200, deadline=None)
def test_base_counts(text):
    assert quality.base_counts(text.encode()) == base_by_hand(text)


@pytest.fixture(scope="module")
def model(spark):
    return quality.fit(queries.documents(spark, "/root/testdata/sf0.01"), spark.read.parquet("/root/testdata/sf0.01/labels.parquet").where("doc_id % 2 = 0"))


def test_quality_on_held_out_labels(spark, model):
    docs, labels = queries.documents(spark, "/root/testdata/sf0.01"), spark.read.parquet("/root/testdata/sf0.01/labels.parquet").where("doc_id % 2 = 1")
    rows = quality.judge(docs, model).join(labels, "doc_id").where("not base_failed").collect()
    right = sum(r["kept"] == bool(r["quality"]) for r in rows)
    assert right / len(rows) > 0.97
    assert abs(sum(r["probability"] for r in rows) / len(rows) - sum(r["quality"] for r in rows) / len(rows)) < 0.05


def test_quality_scores_do_not_depend_on_batches(model):
    texts = [(t or "").encode() for t in AWKWARD] + [b"", b"one more"]
    whole = model.probabilities(texts)
    assert np.allclose(whole, [model.probabilities([t])[0] for t in texts], rtol=1e-12)


def test_quality_awkward(spark, model):
    rows = quality.judge(awkward(spark), model).collect()
    assert len(rows) == len(AWKWARD) + 2
    for r in rows:
        t = "no id" if r["doc_id"] is None else AWKWARD[r["doc_id"]]
        assert (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"]) == base_by_hand(t)
        assert r["base_failed"] == (r["n_words"] < 50 or 100 * r["n_repeat_words"] > 50 * r["n_words"]) and not (r["base_failed"] and r["kept"])
    kept = quality.keep_good(awkward(spark), model)
    assert kept.columns == awkward(spark).columns and sorted(r["doc_id"] for r in kept.collect()) == sorted(r["doc_id"] for r in rows if r["kept"])
    assert quality.judge(awkward(spark).where("false"), model).count() == 0


def test_quality_without_labels(spark):
    labels = spark.createDataFrame([], "doc_id bigint, quality int")
    m = quality.fit(awkward(spark), labels)
    assert not m.trained and all(r["kept"] != r["base_failed"] for r in quality.judge(awkward(spark), m).collect())
    one_kind = spark.createDataFrame([(1, 1), (2, None), (None, 0)], "doc_id bigint, quality int")
    assert not quality.fit(awkward(spark), one_kind).trained


# -- licences


def test_licence_model_on_changed_paragraphs():
    model, rng = licences.fit(), random.Random(4)
    right = total = 0
    for family, texts in licences.TEMPLATES.items():
        for t in texts:
            words = licences.words_of(t)
            for _ in range(5):
                kept = [w for w in words if rng.random() > 0.05]
                right += model.families[int(model.probabilities(" ".join(kept)).argmax())] == family
                total += 1
    assert right / total > 0.9 and len(licences.TEMPLATES) >= 15


def test_unknown_is_calibrated():
    """Paragraphs of words that the fit has not joined so: the class unknown, about as often as its probability says."""
    model, rng = licences.fit(), random.Random(9)
    words = sorted({w for t in licences.OTHERS for w in licences.words_of(t)})
    p = [float(model.probabilities(" ".join(rng.choice(words) for _ in range(rng.randint(3, 15))))[-1]) for _ in range(300)]
    assert sum(x > 0.5 for x in p) / len(p) > 0.9 and abs(sum(p) / len(p) - sum(x > 0.5 for x in p) / len(p)) < 0.1


def scan_by_hand(text, model):
    """Families and number of confirmed paragraphs, without any filter before the model."""

    def judge(paragraph):
        words = licences.words_of(paragraph)
        p, pairs = model.probabilities(paragraph), set(licences.pairs_of(words))
        family = model.families[int(p.argmax())]
        share, matched = max([(len(pairs & set(x)) / len(x), len(pairs & set(x))) for name, x in licences.template_pairs() if name == family] or [(0, 0)])
        return [(family, share, matched)] if family != licences.UNKNOWN and p.max() >= licences.LEAST_PROBABILITY and share >= licences.LEAST_SHARE else []

    found = []
    for block in re.split(licences.BLANK_LINES, text or ""):
        lines = [f for line in block.split("\n") for f in judge(line)]
        more = [f for f in judge(block) if f[2] > max([x[2] for x in lines], default=0)]
        found += [x[0] for x in lines if not (more and x[1] < more[0][1])] + [x[0] for x in more]
    return ",".join(sorted(set(found))), len(found)


def test_licences_of_the_table(spark):
    """Every document against all lines and blocks scored in plain Python."""
    model = licences.fit()
    docs = {r["doc_id"]: r["text"] for r in queries.documents(spark, MEDIUM).collect()}
    got = {r["doc_id"]: (r["families"], r["n_confirmed"]) for r in queries.op9_licence_scan(spark, MEDIUM).collect()}
    assert got == {d: scan_by_hand(t, model) for d, t in docs.items()} and any(f for f, _ in got.values())


def test_licence_scan(spark):
    model = licences.fit()
    texts = [None, "", "The license plate was found near the river.", "Intro.\nReleased under the MIT License.\nMore", "licensed under cc by-nc 4.0.", "Licensed under the Apache License, Version 2.0.\nLicensed under CC BY-NC 4.0.", "word " * 5000 + "\nThis work is licensed under the GNU General Public License, version 3.", "permission"]
    docs = spark.createDataFrame([(i, t, "x", "y") for i, t in enumerate(texts)] + [(3, texts[3], "x", "y")], "doc_id bigint, text string, found string, words string")
    got = {r["doc_id"]: r for r in licences.licence_rows(docs, model).collect()}
    assert [got[i]["families"] for i in range(8)] == ["", "", "", "MIT", "CC-BY-NC-4.0", "Apache-2.0,CC-BY-NC-4.0", "GPL-3.0", ""]
    assert got[0]["n_paragraphs"] == 1 and got[3]["n_paragraphs"] == 3 and licences.licence_rows(docs, model).count() == 9
    for i in (3, 4, 6):
        line = max(texts[i].split("\n"), key=lambda x: "license" in x.lower())
        assert abs(got[i]["probability"] - model.probabilities(line).max()) < 1e-5
    assert licences.licence_rows(docs.where("false"), model).count() == 0


def test_every_paragraph_at_the_share_is_scored(spark):
    """Also where only the share itself is left of a template, or a header line as it is wrapped."""
    texts = []
    for t in (t for ts in licences.TEMPLATES.values() for t in ts):
        words = licences.words_of(t)
        n = next(n for n in range(len(words) + 1) if len(set(licences.pairs_of(words[:n])) & set(licences.pairs_of(words))) >= licences.needed(licences.pairs_of(words)))
        texts += [" ".join(words[:n]), "So. " + " ".join(words[:n]) + " Then more.", " ".join(words[: n - 1])]
    rows = {r["doc_id"]: r["n_scored"] for r in licences.licence_rows(spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")).collect()}
    shares = [max(len(set(licences.pairs_of(licences.words_of(x))) & set(p)) / len(p) for _, p in licences.template_pairs()) for x in texts]
    assert all(rows[i] == (shares[i] >= licences.LEAST_SHARE) for i in rows) and not all(rows.values())
    docs = spark.createDataFrame([(1, "This Source Code Form is subject to the terms of the Mozilla Public")], "doc_id bigint, text string")
    assert [(r["n_scored"], r["families"]) for r in licences.licence_rows(docs).collect()] == [(1, "MPL-2.0")]


def test_wrapped_notices(spark):
    """Each template in lines of 80 and of 50 columns, plain and as a comment, between other paragraphs."""
    wanted, rows = [], []
    for family, texts in licences.TEMPLATES.items():
        for t in texts:
            for width, mark in ((80, ""), (50, " * ")):
                lines = textwrap.wrap(t, width)
                if len(lines) > 1:
                    rows.append((len(rows), f"Some words about the weather.\nAnd of the river.\n{mark}\n" + "\n".join(mark + x for x in lines) + "\n\nint main() {\n}"))
                    wanted.append(family)
    got = {r["doc_id"]: r["families"] for r in licences.licence_rows(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    assert [got[i] for i in range(len(rows))] == wanted and {"MIT", "BSD", "BSD-3-Clause", "Apache-2.0", "ISC", "MPL-2.0", "Zlib", "GPL", "GPL-2.0", "GPL-3.0"} <= set(wanted)
