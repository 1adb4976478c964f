"""Cases where an operator once did less than the whole job."""

import random

import numpy as np
import pytest

from spangraph.llm import best_fit_packing, embedding_near_dedup, line_dedup, shingle_near_dedup
from spangraph.llm.queries import vocabulary


def test_near_duplicates_of_the_pipeline_match_brute_force(spark):
    import corpus_pipeline

    rng = random.Random(5)
    words = [f"w{i}" for i in range(400)]
    rows = []
    for i in range(40):
        base = [rng.choice(words) for _ in range(rng.choice([3, 8, 60, 200, 300]))]
        for copy in range(rng.randint(1, 4)):
            text = list(base)
            for _ in range(rng.randint(0, len(base) // 40)):
                text[rng.randrange(len(text))] = rng.choice(words)
            rows.append((" ".join(text).title() if copy == 2 else " ".join(text)))
    rng.shuffle(rows)
    rows = [(k, t, "s", 0) for k, t in enumerate(rows)] + [(900, None, "s", 0), (901, " \n", "s", 0), (None, rows[0], "s", 0)]

    def shingles(text):
        w = (text or "").lower().split()
        return {tuple(w[k : k + 5]) for k in range(len(w) - 4)} or {tuple(w)}

    sets = {r[0]: shingles(r[1]) for r in rows if r[0] is not None}
    root = {k: k for k in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    links = 0
    for a in sets:
        for b in sets:
            if a < b and 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b]):
                links += sets[a] != sets[b]
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    assert links > 10
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string, n_chars long").repartition(3)
    got = sorted((r.doc_id for r in corpus_pipeline.near_duplicates(spark, docs, "").collect()), key=str)
    assert got == sorted([k for k in root if root[k] == k] + [None], key=str)
    assert shingle_near_dedup.keep_one(docs.limit(0)).count() == 0


def test_line_dedup_of_documents_out_of_order(spark):
    a, b = "one two three four five six seven eight nine", "one two three four five six seven eight ten"
    docs = [(50, a), (10, a), (30, b), (70, "k l m n o p q r s t"), (60, "k l m n o p q r s u"), (55, "k l m n o p q r s u")]
    frame = spark.createDataFrame(docs, "doc_id long, text string").coalesce(1)
    assert {tuple(r) for r in line_dedup.repeated_lines(frame).collect()} == {(30, 0), (50, 0), (60, 0), (70, 0)}


def test_line_dedup_of_short_lines(spark):
    docs = [(1, "All rights reserved.\n\n日本語の行\na b c d"), (2, "x\nall rights  reserved.\n\n日本語の行"), (3, "a b c d e\n\nx\na b c"), (4, " \nd c b\na b c d d")]
    done = {r.doc_id: (r.text, r.n_removed) for r in line_dedup.dedup_lines(spark.createDataFrame(docs, "doc_id long, text string").coalesce(1)).collect()}
    # four words of five are similar, three of four are not
    assert done == {1: (docs[0][1], 0), 2: ("x\n", 2), 3: ("\na b c", 2), 4: (" \nd c b", 1)}


def test_sequences_follow_the_mix(spark, tmp_path):
    import corpus_pipeline

    rows = [(k, "some words to pack " * (1 + k % 3), "b" if k % 4 == 0 else "a", 0) for k in range(1200)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string, n_chars long")
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")
    corpus_pipeline.mixing(spark, docs, "").write.parquet(f"{tmp_path}/mix")
    spark.conf.unset("spark.sql.adaptive.coalescePartitions.enabled")
    read = spark.read.parquet(f"{tmp_path}/mix")
    assert len(read.inputFiles()) > 1
    got = best_fit_packing.packed_in_order(best_fit_packing.with_places(read), vocabulary("word_bpe_49k.json"), size=256, group=64).collect()
    assert sorted(r.doc_id for r in got) == list(range(1200))
    got.sort(key=lambda r: (r.sequence_id, r.offset))
    # square roots of 900 and 300: b weighs 0.366 until it runs out, and holds 0.25 of the rows
    for n in (200, 400, 600):
        assert abs(sum(r.doc_id % 4 == 0 for r in got[:n]) / n - 0.366) < 0.06
    assert sorted(r.doc_id for r in corpus_pipeline.packing(spark, read, "").collect()) == list(range(1200))


@pytest.mark.parametrize("small", [False, True])
def test_line_dedup_of_hot_words_and_mixed_rows(spark, monkeypatch, small):
    """Brute force over rows in any order; with small pieces, each word is dealt and many lines ask again."""
    if small:
        for name, value in {"PIECE": 4, "SECOND_PIECE": 3, "ASKING": 2, "LOOK": 2, "NEAREST": 1, "_SPLIT": int(8 * np.log2(4)), "AT_ONCE": 8}.items():
            monkeypatch.setattr(line_dedup, name, value)
    rng = random.Random(8)
    words = [f"w{i}" for i in range(40)]
    base = [[rng.choice(words) for _ in range(rng.randint(1, 14))] for _ in range(20)]
    docs = []
    for d in range(150):
        lines = []
        for _ in range(rng.randint(0, 5)):
            line = list(rng.choice(base))
            for _ in range(rng.randint(0, 3)):
                line[rng.randrange(len(line))] = rng.choice(words)
            lines.append(" ".join(line))
        docs.append((d * 7 % 151, "\n".join(lines)))
    seen, want = [], set()
    for d, text in sorted(docs):
        for k, line in enumerate(text.split("\n")):
            if s := set(line.split()):
                if any(5 * len(s & o) >= 4 * len(s | o) for o in seen):
                    want.add((d, k))
                seen.append(s)
    frame = spark.createDataFrame(docs, "doc_id long, text string").repartition(3)
    assert {tuple(r) for r in line_dedup.repeated_lines(frame, min_words=1, nearest=line_dedup.NEAREST).collect()} == want


@pytest.mark.parametrize("parts", [1, 8, 64])
def test_embedding_links_on_any_number_of_partitions(spark, parts):
    """A dense group over many windows, a common direction, copies and spread-out pairs: exact counts, full recall."""
    rng = np.random.default_rng(parts)
    common = rng.standard_normal(24) * 1.5
    dense = common + 0.06 * rng.standard_normal((150, 24))
    pairs = rng.standard_normal((300, 24)) + common
    x = np.concatenate([dense, pairs, pairs + 0.05 * rng.standard_normal((300, 24)), dense[:5]])
    rows = [(int(i), v.tolist(), "a") for i, v in enumerate(x)]
    unit = x / np.linalg.norm(x, axis=1, keepdims=True)
    link = unit @ unit.T >= 0.93
    np.fill_diagonal(link, False)
    spark.conf.set("spark.sql.shuffle.partitions", parts)
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")
    try:
        frame = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label string")
        got = {r.vec_id: r for r in embedding_near_dedup.near_duplicates(frame, window=32).collect()}
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", 4)
        spark.conf.unset("spark.sql.adaptive.coalescePartitions.enabled")
    true, found = link.sum(axis=1), np.array([got[i].n_links for i in range(len(x))])
    # windows are an eighth of the production ones, and some pairs stand just above the threshold
    assert (found <= true).all() and found.sum() >= 0.998 * true.sum()
    root = np.arange(len(x))
    while True:
        new = np.minimum(root, np.where(link, root[None, :], len(x)).min(axis=1))
        if (new == root).all():
            break
        root = new
    assert np.mean([got[i].component_id == r for i, r in enumerate(root)]) >= 0.99


def test_counts_of_links_by_blocks(spark):
    rng = np.random.default_rng(4)
    x = rng.standard_normal(8) + 0.35 * rng.standard_normal((40, 8))
    classes = spark.createDataFrame([(i, 1 + i % 3, v.tolist()) for i, v in enumerate(x)], "rep long, m long, v array<double>")
    found = spark.createDataFrame([(i, i // 30) for i in range(40)], "rep long, root long")
    unit = x / np.linalg.norm(x, axis=1, keepdims=True)
    near = (unit @ unit.T >= 0.93) & (np.arange(40)[:, None] // 30 == np.arange(40) // 30) & ~np.eye(40, dtype=bool)
    want = (near * (1 + np.arange(40) % 3)).sum(axis=1).tolist()
    for block in (7, 1000):
        got = dict(tuple(r) for r in embedding_near_dedup.link_counts(classes, found, 0.93, block).select("rep", "others").collect())
        assert [got[i] for i in range(40)] == want
