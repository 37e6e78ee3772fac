"""Near duplicates of texts and vectors, mixing, preferences and the pipeline against brute force."""

from __future__ import annotations

import itertools
import math
import random
from collections import Counter

import corpus_pipeline
import duckdb
import numpy as np
import pytest
import xxhash
from conftest import SMALL

from starpass.llm import embedding_dedup, mixing, preferences, quality, queries, simhash
from starpass.llm.components import connected_components
from starpass.schemas import TABLES


def components_by_hand(nodes, links):
    parent = {n: n for n in nodes}

    def root(n):
        while parent[n] != n:
            n = parent[n]
        return n

    for a, b in links:
        a, b = sorted((root(a), root(b)))
        parent[b] = a
    return {n: root(n) for n in nodes}


def test_components(spark):
    rng = random.Random(8)
    for links in ([], [(1, 1)], [(i, i + 1) for i in range(40)], [(0, i) for i in range(1, 50)], [(rng.randrange(300), rng.randrange(300)) for _ in range(180)]):
        frame = spark.createDataFrame([*links, *links[:3], (None, 1), (2, None)], "a bigint, b bigint")
        got = {r["id"]: r["component"] for r in connected_components(frame).collect()}
        assert got == components_by_hand({x for p in links for x in p}, links)


def fingerprint_by_hand(text, width):
    words = [w for w in "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "").replace("\t", " ").replace("\n", " ").split(" ") if w]
    shingles = [" ".join(words[i : i + width]) for i in range(max(1, len(words) - width + 1))] if words else []
    h = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def near_texts(seed=5):
    rng = random.Random(seed)
    words = [f"word{i}" for i in range(400)]
    base = [[rng.choice(words) for _ in range(rng.choice([1, 2, 3, 60, 300]))] for _ in range(25)]
    out = [None, "", "  ", "One two", "one TWO"]
    for b in base:
        for _ in range(rng.choice([1, 1, 2, 6])):
            c = list(b)
            for _ in range(rng.choice([0, 0, 1, 2])):
                c[rng.randrange(len(c))] = rng.choice(words)
            out.append(" ".join(c))
    return out


@pytest.mark.parametrize("bucket", [128, 1])
def test_simhash(spark, bucket):
    texts = near_texts()
    docs = spark.createDataFrame([(i, t, "x", 1) for i, t in enumerate(texts)] + [(9, texts[9], "x", 1)], "doc_id bigint, text string, component string, fp int")
    fps = {i: fingerprint_by_hand(t, 3) for i, t in enumerate(texts)}
    links = [(a, b) for a, b in itertools.combinations(fps, 2) if (fps[a] ^ fps[b]).bit_count() <= 2]
    want = components_by_hand(fps, links)
    got = simhash.near_duplicates(docs, width=3, radius=2, bucket=bucket).collect()
    assert len(got) == len(texts) + 1 and links
    for r in got:
        assert (int(r["fingerprint"], 16), r["component_id"]) == (fps[r["doc_id"]], want[r["doc_id"]])
    kept = simhash.keep_first(docs, width=3, radius=2).collect()
    assert {r["doc_id"] for r in kept} == set(want.values())


def test_simhash_hot_group_of_near_fingerprints(spark):
    """All points within two bits of one: more than a bucket holds."""
    center = 0x0123456789ABCDEF
    rng = random.Random(3)
    points = {center ^ (1 << a) ^ (1 << b) for a in range(64) for b in range(64)} | {rng.getrandbits(64) for _ in range(300)}
    signed = [p - (1 << 64) if p >> 63 else p for p in points]
    fps = spark.createDataFrame([(s,) for s in signed], "fp bigint")
    got = {r["id"]: r["component"] for r in connected_components(simhash.near_pairs(fps, 2)).collect()}
    hot = {s for p, s in zip(points, signed, strict=True) if (p ^ center).bit_count() <= 2}
    assert {got[s] for s in hot} == {min(hot)} and not set(got) - hot


def test_search_plan_obeys_the_pigeonhole():
    rng = np.random.default_rng(0)
    bits = (rng.random((500, 64)) < np.linspace(0.1, 0.9, 64)).astype(float)
    both = bits.T @ bits
    for m in (1, 2, 3, 4):
        groups = simhash.correlated_groups(500, both, m)
        assert sorted(b for g in groups for b in g) == list(range(64))
        costs = [[float(rng.integers(1, 100)) * 10**t for t in range(3)] for _ in groups]
        cost, thresholds = simhash.allot_thresholds(costs, 2)
        assert sum(thresholds) == 2 - m + 1
        options = [t for t in itertools.product(range(-1, 3), repeat=m) if sum(t) == 2 - m + 1]
        assert math.isclose(cost, min(sum(c[t] for c, t in zip(costs, ts, strict=True) if t >= 0) for ts in options))


@pytest.mark.parametrize("plan", [[(list(range(32)), 1), (list(range(32, 64)), 0)], [(list(range(64)), 2)]])
def test_unequal_thresholds_lose_nothing(spark, monkeypatch, plan):
    monkeypatch.setattr(simhash, "plan_search", lambda fps, radius: plan)
    rng = random.Random(6)
    points = [rng.getrandbits(63) for _ in range(30)]
    points += [p ^ (1 << rng.randrange(63)) ^ (1 << rng.randrange(63)) for p in points for _ in range(2)]
    points = sorted(set(points))
    want = components_by_hand(points, [(a, b) for a, b in itertools.combinations(points, 2) if (a ^ b).bit_count() <= 2])
    for bucket in (128, 2):
        got = {r["id"]: r["component"] for r in connected_components(simhash.near_pairs(spark.createDataFrame([(p,) for p in points], "fp bigint"), 2, bucket)).collect()}
        assert {p: got.get(p, p) for p in points} == want


@pytest.mark.parametrize("radius", [0, 1, 2, 3, 4])
@pytest.mark.parametrize("bucket", [None, 1])
def test_simhash_is_exact_for_every_radius(spark, radius, bucket):
    """Also where all fingerprints of a bucket name points instead of being paired up."""
    rng = random.Random(radius)
    points = [rng.getrandbits(64) for _ in range(12)]
    for p in list(points):
        for _ in range(4):
            p ^= sum(1 << b for b in rng.sample(range(64), rng.choice([1, 2, 3, 4, 5])))
            points.append(p)
    signed = sorted({p - (1 << 64) if p >> 63 else p for p in points})
    want = components_by_hand(signed, [(a, b) for a, b in itertools.combinations(signed, 2) if ((a ^ b) & (1 << 64) - 1).bit_count() <= radius])
    got = {r["id"]: r["component"] for r in connected_components(simhash.near_pairs(spark.createDataFrame([(p,) for p in signed], "fp bigint"), radius, bucket)).collect()}
    assert {p: got.get(p, p) for p in signed} == want


def test_keep_first_tells_rows_of_one_id_apart(spark):
    """A text without any copy stays, whatever other rows its id has."""
    a, b = "one text that is here twice with some words", "another text without any copy of its own here"
    rows = [(3, a), (5, a), (5, b), (None, a), (None, None), (7, None), (8, "")]
    kept = simhash.keep_first(spark.createDataFrame(rows, "doc_id bigint, text string"), width=3).collect()
    assert Counter(map(tuple, kept)) == Counter([(3, a), (5, b), (None, a), (None, None), (7, None)])


def test_estimates_heed_correlated_bits():
    """Four bits that are always equal differ in none or all, which independent bits would do once in eight."""
    rng = np.random.default_rng(1)
    fp = rng.integers(0, 2**60, 300).astype(np.uint64) & ~np.uint64(15) | np.where(rng.random(300) < 0.5, 15, 0).astype(np.uint64)
    i, j = np.triu_indices(300, 1)
    none, one = simhash.estimated_pairs(300, fp[i] ^ fp[j], [0, 1, 2, 3], 1)
    assert none == one and 0.4 < none / (300 * 300 / 2) < 0.6


def test_simhash_empty_table(spark):
    assert simhash.near_duplicates(spark.createDataFrame([], "doc_id bigint, text string")).count() == 0


# -- vectors


def near_vectors(seed=1, dim=16):
    rng = np.random.default_rng(seed)
    out = []
    for _ in range(40):
        c = rng.standard_normal(dim)
        out += [(c + rng.standard_normal(dim) * rng.choice([0.02, 0.15, 0.3])).tolist() for _ in range(int(rng.choice([1, 2, 5])))]
    hot = rng.standard_normal(dim)
    out += [(hot + rng.standard_normal(dim) * 0.02).tolist() for _ in range(300)]
    out += [out[0]] * 5 + [[2 * x for x in out[0]], None, [], [0.0] * dim, [float("nan")] * dim, [float("inf")] + [0.0] * (dim - 1), [None] + [1.0] * (dim - 1), out[1][:8]]
    return out


@pytest.mark.parametrize("block", [1024, 40])
def test_embeddings(spark, monkeypatch, block):
    """Also where buckets are dealt out as pairs of blocks."""
    monkeypatch.setattr(embedding_dedup, "BLOCK", block)
    vectors = near_vectors()
    got = embedding_dedup.near_duplicates(spark.createDataFrame([(i, v, 0, 1) for i, v in enumerate(vectors)], "vec_id bigint, embedding array<double>, label int, copies int")).collect()
    want = embedding_dedup.brute_force(list(enumerate(vectors)))
    assert len(got) == len(vectors)
    assert all(r["n_links"] <= want[r["vec_id"]][0] for r in got)
    assert sum(r["n_links"] for r in got) >= 0.97 * sum(n for n, _ in want.values())
    same = sum(r["component_id"] == want[r["vec_id"]][1] for r in got)
    assert same >= 0.97 * len(got) and all(r["kept"] == (r["vec_id"] == r["component_id"]) for r in got)
    assert all(r["n_links"] == 0 and r["kept"] for r in got if vectors[r["vec_id"]] in (None, []))


def test_embeddings_table_and_empty(spark):
    rows = queries.op6_hyperplane_embedding_dedup(spark, SMALL).collect()
    table = [(r["vec_id"], r["embedding"]) for r in spark.read.parquet(f"{SMALL}/embeddings.parquet").collect()]
    assert {r["vec_id"]: (r["n_links"], r["component_id"]) for r in rows} == embedding_dedup.brute_force(table)
    assert embedding_dedup.near_duplicates(spark.createDataFrame([], "vec_id bigint, embedding array<float>")).count() == 0


def test_embeddings_of_extreme_magnitudes(spark):
    """Nearly equal vectors link and others do not, whatever their scale."""
    v, w, x = [1.0, 2.0, -3.0, 0.5], [1.0, 2.01, -3.0, 0.5], [-2.0, 1.0, 0.1, 3.0]
    rows = [(k, [scale * c for c in one]) for k, (one, scale) in enumerate((one, scale) for scale in (1e200, 1e-200, 1e307, 1e-320, 1.0) for one in (v, w, x))]
    got = {r["vec_id"]: (r["n_links"], r["component_id"]) for r in embedding_dedup.near_duplicates(spark.createDataFrame(rows, "vec_id bigint, embedding array<double>")).collect()}
    assert got == embedding_dedup.brute_force(rows) and got[0] == (9, 0) and got[2] == (4, 2)


def test_embeddings_at_the_threshold(spark):
    """Pairs whose cosine is just above the threshold are the hardest to meet: the recall is what the tables were chosen for."""
    rng, rows = np.random.default_rng(3), []
    for k in range(1500):
        a = rng.standard_normal(64)
        b = rng.standard_normal(64)
        a /= np.linalg.norm(a)
        b -= (a @ b) * a
        b /= np.linalg.norm(b)
        rows += [(2 * k, a.tolist()), (2 * k + 1, (0.9505 * a + math.sqrt(1 - 0.9505**2) * b).tolist())]
    got = embedding_dedup.near_duplicates(spark.createDataFrame(rows, "vec_id bigint, embedding array<double>")).where("n_links > 0").count()
    assert got >= 0.97 * len(rows)


def test_tables_reach_the_recall():
    for n in (10, 10_000, 10**9):
        bits, tables = embedding_dedup.choose_tables(n, 0.95, 0.99)
        p = (1 - math.acos(0.95) / math.pi) ** bits
        assert 1 - (1 - p) ** tables >= 0.99


# -- mixing


def test_targets():
    sizes, weights = {"a": 10, "b": 1000, None: 1000}, {"a": 1, "b": 2, None: 3}
    got = mixing.capped_targets(sizes, weights, 3, 2010)
    assert got["a"] == 30 and math.isclose(sum(got.values()), 2010) and math.isclose(got["b"] / got[None], 2 / 3)
    assert mixing.capped_targets({"a": 0}, {"a": 1}, 3, 0) == {"a": 0.0}
    assert mixing.capped_targets({}, {}, 3, 0) == {}


def cheapest_by_hand(patterns, quotas, passes):
    """Least cost over whole units, by trying all ways to deal out small patterns."""
    names, best = list(quotas), math.inf
    options = [[f for f in itertools.product(range(passes * n + 1), repeat=len(p)) if sum(f) <= passes * n] for p, n in patterns.items()]
    for flows in itertools.product(*options):
        into = dict.fromkeys(names, 0)
        for p, f in zip(patterns, flows, strict=True):
            for s, x in zip(p, f, strict=True):
                into[s] += x
        if all(into[s] == quotas[s] for s in names):
            best = min(best, sum(max(0, sum(f) - k * n) for n, f in zip(patterns.values(), flows, strict=True) for k in range(1, passes)))
    return best


@pytest.mark.parametrize(("patterns", "quotas"), [({("a",): 2, ("a", "b"): 2, ("b",): 1}, {"a": 3, "b": 4}), ({("a",): 1, ("a", "b"): 3}, {"a": 5, "b": 1}), ({("a",): 2, ("b",): 2}, {"a": 4, "b": 1})])
def test_flow_is_cheapest(patterns, quotas):
    flow = mixing.route(patterns, quotas, 3)
    for s, q in quotas.items():
        assert math.isclose(sum(x for (_, t), x in flow.items() if t == s), q)
    cost = sum(max(0.0, sum(x for (p, _), x in flow.items() if p == pattern) - k * n) for pattern, n in patterns.items() for k in (1, 2))
    assert math.isclose(cost, cheapest_by_hand(patterns, quotas, 3))


def mixture_docs(spark, n=400):
    rng = random.Random(2)
    rows = [(i, None if i == 4 else "w " * rng.randint(0, 40), rng.choice(["a", "b", "b", "c", None]), "clash", 5) for i in range(n)] + [(0, "w w w", "a", "clash", 5)]
    return spark.createDataFrame(rows, "doc_id bigint, text string, source string, pattern string, size int")


def test_mixture(spark):
    docs = mixture_docs(spark)
    got = mixing.mix_single(docs).collect()
    again = mixing.mix_single(docs.repartition(7)).collect()
    assert sorted(got) == sorted(again) and len(got) == docs.count()
    taken, target = {}, {}
    for r in got:
        assert r["size"] == 0 or r["taken"] % r["size"] == 0
        assert r["taken"] <= 3 * r["size"]
        key = (r["source_size"], r["target"])
        taken[key] = taken.get(key, 0) + r["taken"]
        target[key] = r["target"]
    assert all(abs(taken[k] - target[k]) <= 3 for k in taken)
    copies = Counter(r["doc_id"] for r in mixing.mixed_documents(docs).collect())
    want = Counter()
    for r in got:
        want[r["doc_id"]] += r["taken"] // r["size"] if r["size"] else 0
    assert copies == +want and mixing.mixed_documents(docs).columns == docs.columns


def test_mixture_of_overlapping_sources(spark):
    rng = random.Random(4)
    rows = [(i, "w " * 10, rng.choice([["a"], ["b", "a"], ["a", "b", "b"], ["b"], None, []])) for i in range(300)]
    out, report = mixing.mix(spark.createDataFrame(rows, "doc_id bigint, text string, sources array<string>"), {"a": 3, "b": 1, None: 1})
    taken = sum(r["taken"] for r in out.collect())
    assert abs(taken - sum(report["targets"].values())) <= 10 * len(report["members"])
    assert all(s in p for p, s in report["flow"])


def test_mixture_of_nothing(spark):
    empty = spark.createDataFrame([], "doc_id bigint, text string, source string")
    assert mixing.mix_single(empty).count() == 0 and mixing.mixed_documents(empty).count() == 0
    blank = spark.createDataFrame([(1, None, None), (2, "", "a")], "doc_id bigint, text string, source string")
    assert [r["taken"] for r in mixing.mix_single(blank).collect()] == [0, 0] and mixing.mixed_documents(blank).count() == 0


# -- preferences


def test_preferences(spark):
    turns = [(0, 0, "user", "hi"), (0, 1, "assistant", "yes"), (0, 2, "user", "more"), (0, 3, "assistant", "good"), (1, 0, "user", "hi"), (1, 1, "assistant", "yes"), (1, 2, "user", "more"), (1, 3, "assistant", "bad é"),
             (2, 0, "user", "a"), (3, 0, "user", "a"), (3, 1, "assistant", None), (4, 0, "user", "alone"), (6, 5, None, None), (7, 5, None, None), (None, 0, "user", "x")]
    frame = spark.createDataFrame([(*t, "extra") for t in turns], "conv_id bigint, turn bigint, role string, text string, side string")
    got = {r["pair_id"]: r for r in preferences.adjacent_pairs(frame).collect()}
    assert set(got) == {0, 1, 3}
    r = got[0]
    assert (r["prompt_turns"], r["prompt"]) == (3, "<user>\nhi\n<assistant>\nyes\n<user>\nmore\n") and r["chosen"] == "<assistant>\ngood\n" and r["rejected"] == "<assistant>\nbad é\n"
    a, b = map(int, r["rejected_spans"].split("-"))
    assert r["rejected"][a:b] == "bad é\n"
    assert (got[1]["prompt_turns"], got[1]["chosen"], got[1]["chosen_spans"], got[1]["rejected_spans"]) == (1, "", "", "12-13")
    assert (got[3]["prompt_turns"], got[3]["prompt"], got[3]["rejected"]) == (1, "<>\n\n", "")
    pairs = spark.createDataFrame([(7, 1, 0), (8, 1, 99)], "pair_id int, chosen_id bigint, rejected_id bigint")
    named = preferences.preference_rows(frame, pairs).collect()
    assert [x["pair_id"] for x in named] == [7] and named[0]["chosen"] == got[0]["rejected"]
    assert preferences.adjacent_pairs(frame.where("false")).count() == 0


@pytest.mark.parametrize("name", sorted(queries.ORACLES))
def test_oracles(spark, name):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"create view {t} as select * from '{SMALL}/{t}.parquet'")
    rel = con.sql(queries.ORACLES[name])
    df = queries.QUERIES[name](spark, SMALL)
    assert sorted(map(tuple, df.select(*rel.columns).collect()), key=str) == sorted(rel.fetchall(), key=str)


# -- pipeline


def test_pipeline_stages(spark):
    """Each stage against its own input, by hand."""
    from test_near_copies import near_by_hand
    from test_texts import clean_by_hand

    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    kept = corpus_pipeline.quality_rules(spark, docs, SMALL)
    verdicts = {r["doc_id"]: r["kept"] for r in quality.judge(docs, quality.fit(docs, spark.read.parquet(f"{SMALL}/labels.parquet"))).collect()}
    rows = kept.collect()
    assert {r["doc_id"] for r in rows} == {k for k, v in verdicts.items() if v} and kept.columns == docs.columns
    lines = corpus_pipeline.repeated_lines(spark, kept, SMALL)
    got = {r["doc_id"]: r for r in lines.collect()}
    assert {k: r["text"] or "" for k, r in got.items()} == dict(clean_by_hand([(r["doc_id"], r["text"]) for r in rows]))
    assert lines.schema == docs.schema and all(r["n_chars"] == len(r["text"] or "") for r in got.values())
    ids = sorted(got)
    single = corpus_pipeline.near_copies(spark, lines, SMALL)
    assert {r["doc_id"] for r in single.collect()} == {ids[i] for i in set(near_by_hand([got[i]["text"] for i in ids]).values())} and single.columns == docs.columns
    mixture = corpus_pipeline.source_mixture(spark, single, SMALL)
    assert mixture.columns == docs.columns
    pieces = corpus_pipeline.packed(spark, mixture, SMALL)
    whole = corpus_pipeline.run(spark, SMALL)
    columns = [c for c in whole.columns if c not in ("sequence_id", "ids")]
    assert Counter(map(tuple, whole.select(*columns).collect())) == Counter(map(tuple, pieces.select(*columns).collect()))
    assert whole.select("sequence_id").distinct().count() == whole.count()


def test_pipeline_stages_on_awkward_rows(spark, tmp_path):
    """Nulls in any column, empty and repeated rows, missing labels, empty tables, columns with clashing names: a defined result for each stage."""
    spark.createDataFrame([], "doc_id bigint, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    long = " ".join(f"word{i}" for i in range(80))
    shared = "a line that several of these documents share with each other"
    rows = [(1, long, "en", "a", 5), (1, long, "en", "a", 5), (2, None, None, None, None), (None, long + " more", "en", None, 1), (4, "", "en", "a", 0), (5, f"{shared}\n{long} five", "en", "b", 9)]
    rows += [(6, f"{shared}\n" + " ".join(f"other{i}" for i in range(90)), "en", "b", 9), (7, f"{shared}\n" + " ".join(f"third{i}" for i in range(90)), "en", "b", 9)]
    docs = spark.createDataFrame([(*r, 0, "m", 1) for r in rows], "doc_id bigint, text string, lang string, source string, n_chars bigint, bucket int, mark string, fp bigint")
    kept = corpus_pipeline.quality_rules(spark, docs, str(tmp_path))
    assert sorted((r["doc_id"] or 0 for r in kept.collect())) == [0, 1, 1, 5, 6, 7] and kept.columns == docs.columns
    lines = {r["doc_id"]: r["text"] for r in corpus_pipeline.repeated_lines(spark, docs, str(tmp_path)).collect()}
    assert shared not in lines[5] and shared not in lines[6] and shared in lines[7] and lines[2] is None and lines[4] == ""
    single = corpus_pipeline.near_copies(spark, docs, str(tmp_path)).collect()
    assert Counter(r["doc_id"] for r in single) == Counter([1, 1, 2, 6, 7])  # null and empty texts are copies, the row without an id is one of 1, and 5 holds most of 1
    mixture = corpus_pipeline.source_mixture(spark, docs, str(tmp_path))
    assert mixture.columns == docs.columns and not {r["doc_id"] for r in mixture.collect()} & {2, 4}
    pieces = corpus_pipeline.packed(spark, docs, str(tmp_path)).collect()
    assert Counter(r["doc_id"] for r in pieces if r["start"] == 0) == Counter(r[0] for r in rows)
    for name, stage in corpus_pipeline.STAGES:
        assert stage(spark, docs.where("false"), str(tmp_path)).count() == 0, name


def test_registered_names():
    numbers = sorted(int(k[2:].split("_")[0]) for k in queries.QUERIES)
    assert numbers == list(range(1, 11)) and [n for n, _ in corpus_pipeline.STAGES] == ["quality", "lines", "near copies", "mixture", "packing"]
