"""The pipeline's near-dedup stage takes its candidates from fingerprints in BK-trees first."""

import numpy as np

import corpus_pipeline
from spangraph.llm import shingle_near_dedup


def test_fingerprints_take_a_vote_a_shingle(monkeypatch):
    monkeypatch.setattr(shingle_near_dedup, "VOTES", 7)
    rng = np.random.default_rng(1)
    size = np.array([1, 2, 30, 5])
    h = rng.integers(0, 1 << 64, size.sum(), dtype=np.uint64)
    begin = np.cumsum(size) - size
    want = [sum(1 << b for b in range(64) if 2 * sum(int(x) >> b & 1 for x in h[i : i + n]) > n) for i, n in zip(begin, size)]
    assert shingle_near_dedup.fingerprints(h, begin, size).tolist() == want


def test_the_stage_searches_fingerprints(spark, monkeypatch):
    words = [f"w{k}" for k in range(400)]
    far = [f"v{k}" for k in range(60)]
    texts = [words, words[:-1] + ["x"], far, far[:-2] + ["y", "z"], [f"u{k}" for k in range(50)]]
    docs = spark.createDataFrame([(k, " ".join(t), "en", "a", 1) for k, t in enumerate(texts)], "doc_id long, text string, lang string, source string, n_chars long")
    seen, search = [], shingle_near_dedup.fingerprint_links
    monkeypatch.setattr(shingle_near_dedup, "fingerprint_links", lambda prints, radius: seen.append(prints.count()) or search(prints, radius))
    kept = corpus_pipeline.near_duplicates(spark, docs, "")
    assert sorted(r.doc_id for r in kept.collect()) == [0, 2, 4]
    assert len(seen) == 1 and 3 <= seen[0] <= 5  # near sets may have one fingerprint


def test_sketches_never_rule_out_what_sets_share():
    rng, sets = np.random.default_rng(3), []
    for n in (1, 2, 31, 32, 33, 400, 520, 5000):
        base = rng.integers(0, 1 << 64, n, dtype=np.uint64)
        sets += [np.concatenate([base[: n - k], rng.integers(0, 1 << 64, k, dtype=np.uint64)]) for k in {0, n // 10, n // 2, n}]
    size = np.array([len(x) for x in sets])
    marks = shingle_near_dedup.sketches(np.concatenate(sets), size).to_pylist()
    ruled_out = 0
    for x, a in zip(sets, marks):
        for y, b in zip(sets, marks):
            common, most = len(np.intersect1d(x, y)), shingle_near_dedup.most_common(a, b, len(x), len(y))
            assert common <= most <= min(len(x), len(y))
            ruled_out += 9 * most < 4 * (len(x) + len(y)) and 9 * common >= 4 * (len(x) + len(y))
    assert ruled_out == 0
    whole = [(len(x), a) for x, a in zip(sets, marks) if len(x) == 400]
    assert shingle_near_dedup.most_common(whole[0][1], whole[-1][1], 400, 400) < 355


def test_whole_sets_are_sent_for_likely_pairs_only(spark, monkeypatch):
    part = {x: " ".join(f"{x}{k}" for k in range(100)) for x in ("ab", "ac", "ad", "bc", "bd", "cd")}
    texts = [" ".join(part[x] for x in part if y in x) for y in "abcd"]  # a third of each is in each other
    texts += [" ".join(f"e{k}" for k in range(300)), " ".join([*(f"e{k}" for k in range(298)), "y", "z"])]
    docs = spark.createDataFrame([(k, t, "en", "a", 1) for k, t in enumerate(texts)], "doc_id long, text string, lang string, source string, n_chars long")
    sent, settle = [], shingle_near_dedup.settle
    monkeypatch.setattr(shingle_near_dedup, "settle", lambda df, what: (out := settle(df, what), what == "whole" and sent.append(out.count()))[0])
    assert sorted(r.doc_id for r in corpus_pipeline.near_duplicates(spark, docs, "").collect()) == [0, 1, 2, 3, 4]
    assert sum(sent) == 2
