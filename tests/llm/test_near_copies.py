"""The near-copy stage of the pipeline against brute force over exact shingle sets."""

from __future__ import annotations

import itertools
import random

import corpus_pipeline
import numpy as np
import pytest
from conftest import MEDIUM
from test_graphs import components_by_hand

from starpass.llm import near_copies


def shingles_by_hand(text, width=5):
    words = "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "").split()
    return {" ".join(words[i : i + width]) for i in range(max(1, len(words) - width + 1))}


def near_by_hand(texts):
    """Component of each text: links are Jaccard similarities of 0.8 or more."""
    sets, holders, shared = [shingles_by_hand(t) for t in texts], {}, {}
    for i, s in enumerate(sets):
        for g in s:
            holders.setdefault(g, []).append(i)
    for held in holders.values():
        for p in itertools.combinations(held, 2):
            shared[p] = shared.get(p, 0) + 1
    return components_by_hand(range(len(texts)), [(a, b) for (a, b), n in shared.items() if 5 * n >= 4 * (len(sets[a]) + len(sets[b]) - n)])


def edited(seed=2):
    """Chains of texts, each with some words of its predecessor changed; many hold one passage."""
    rng = random.Random(seed)
    words = [f"word{i}" for i in range(3000)]
    passage = [rng.choice(words) for _ in range(60)]
    out = [None, "", " \n", "one two", "ONE two", "one two three"]
    for _ in range(40):
        text = [rng.choice(words) for _ in range(rng.choice([4, 5, 20, 60, 200]))] + (passage if rng.random() < 0.5 else [])
        for _ in range(rng.choice([1, 2, 5, 9])):
            out.append(" ".join(text))
            for _ in range(rng.choice([0, 1, 1, 2, 4, 6])):
                text[rng.randrange(len(text))] = rng.choice(words)
    return out


@pytest.mark.parametrize(("fan", "sample"), [(64, 20_000), (1, 1)])
def test_stage_is_exact(spark, monkeypatch, fan, sample):
    monkeypatch.setattr(near_copies, "FAN", fan)
    monkeypatch.setattr(near_copies, "SAMPLE", sample)
    monkeypatch.setattr(near_copies, "BLOCK", 512 if fan > 1 else 3)  # and lists that are dealt out as pairs of blocks
    texts = edited()
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    want = set(near_by_hand(texts).values())
    got = corpus_pipeline.near_copies(spark, docs, "")
    assert sorted(r["doc_id"] for r in got.collect()) == sorted(want) and got.columns == docs.columns and 40 < len(want) < len(texts)
    assert corpus_pipeline.near_copies(spark, docs.where("false"), "").count() == 0


def test_stage_on_the_table(spark):
    """Real near copies, such as 2 and 56, go; none at the similarity stay."""
    rows = spark.read.parquet(f"{MEDIUM}/documents.parquet").select("doc_id", "text").orderBy("doc_id").collect()
    docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    want = {rows[i]["doc_id"] for i in set(near_by_hand([r["text"] for r in rows]).values())}
    assert {r["doc_id"] for r in corpus_pipeline.near_copies(spark, docs, "").collect()} == want and 56 not in want


def test_first_shingles_of_near_sets_meet():
    rng = np.random.default_rng(3)
    for n in (1, 4, 5, 6, 46, 300):
        a = np.unique(rng.integers(0, 2**63, n).astype(np.uint64))
        b = np.unique(np.concatenate([a[: -(-4 * len(a) // 5)]]))
        common = a[::3]
        pa, pb = (near_copies.prefix_of(x, common, np.arange(2, 2 + len(common))) for x in (a, b))
        assert len(pa) == n + 1 - -(-4 * n // 5) and set(pa.tolist()) & set(pb.tolist())
