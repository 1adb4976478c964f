"""Nulls, empties, repeats, very long rows, odd columns and hot groups, operator by operator."""

import random
import time
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from spangraph.llm import best_fit_packing, document_fingerprints, embedding_near_dedup, html_extraction, line_dedup, quality_classifier, shingle_near_dedup, simhash_near_dedup, source_mixing, token_files, warc
from spangraph.llm.common import ranked, unused
from spangraph.llm.queries import vocabulary
from spangraph.llm.tokens import PieceEncoder, as_ids

CLASHING = "doc_id long, text string, source string, key string, taken string, place long, _gone int, _doc int, _id int, _at int, score double, n_chars long"


def clash(spark, rows):
    return spark.createDataFrame([(d, t, s, "k", "t", 7, 1, 2, 3, 4, 0.25, 9) for d, t, s in rows], CLASHING)


# --- 1, 5: clashing names -------------------------------------------------------
def test_columns_that_clash_pass_through(spark):
    docs = clash(spark, [(1, "a b c d e f", "s"), (2, "a b c d e f\nx", "s"), (None, None, None)])
    done = {r.doc_id: r for r in line_dedup.dedup_lines(docs).collect()}
    assert done[2].text == "x" and (done[2].key, done[2].taken, done[2]._gone, done[2]._doc) == ("k", "t", 1, 2)
    mix = source_mixing.in_mixed_order(docs)
    assert mix.columns == docs.columns and mix.count() == 3 and mix.where("place = 7 and _at = 4").count() == 3
    assert unused("key", docs) == "_key" and unused("_gone", docs) == "__gone"


def test_ranks_by_ranges(spark):
    rng = random.Random(1)
    rows = [(rng.choice(["a", "b", "b", "b", None]), rng.choice([None, *range(50)]), k) for k in range(400)]
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")
    got = ranked(spark.createDataFrame(rows, "g string, o long, k long").repartition(7), ["g"], ["o"], "r").collect()
    every = ranked(spark.createDataFrame(rows, "g string, o long, k long"), [], ["g", "o"], "r").collect()
    spark.conf.unset("spark.sql.adaptive.coalescePartitions.enabled")
    for g in ("a", "b", None):
        mine = sorted((r for r in got if r.g == g), key=lambda r: r.r)
        assert [r.r for r in mine] == list(range(sum(x[0] == g for x in rows)))
        assert [(r.o is not None, r.o) for r in mine] == sorted(((r.o is not None, r.o) for r in mine), key=lambda x: (x[0], x[1] or 0))
    assert sorted(r.r for r in every) == list(range(400))


def test_mixing_against_one_line_of_slots(spark):
    """The whole mix by a plain simulation: earliest deadline first, block by block, sources that end close up."""
    rows = [(i * 1_000_003, ["a", "b", "c"][(i * i) % 7 % 3]) for i in range(500)]
    weights = {"a": 0.6, "b": 0.3, "c": 0.1}
    got = [r.doc_id for r in source_mixing.mixed(spark.createDataFrame(rows, "doc_id long, source string"), weights, block=4, slots=64).orderBy("position").collect()]
    share = source_mixing.whole_weights(weights, 64)
    left = {s: sorted(d for d, x in rows if x == s) for s in weights}
    blocks = []
    for s in weights:
        for j in range(-(-len(left[s]) // 4)):
            blocks.append((s, j))
    slots, done, t = {}, dict.fromkeys(weights, 0), 0
    while len(slots) < 64 * 12:
        ready = [(-(-(done[s] + 1) * 64 // share[s]), -share[s], s) for s in weights if done[s] * 64 // share[s] <= t]
        s = min(ready)[2]
        slots[(s, done[s])] = t
        done[s] += 1
        t += 1
    want = [d for s, j in sorted(blocks, key=slots.get) for d in left[s][4 * j : 4 * j + 4]]
    assert got == want


def test_weights_that_need_long_periods():
    sizes = {f"s{i}": 1 for i in range(5000)} | {"big": 40_000}
    shares = source_mixing.whole_weights({s: float(n) for s, n in sizes.items()}, source_mixing.period_slots({s: float(n) for s, n in sizes.items()}))
    total = sum(shares.values())
    assert all(abs(shares[s] / total - n / 45_000) <= n / 45_000 / 16 for s, n in sizes.items())
    with pytest.raises(ValueError):
        source_mixing.period_slots({"a": 1.0, "b": 1e-9})


# --- 2 ----------------------------------------------------------------------------
def test_html_goes_by_neighbours_where_names_say_nothing():
    tree = html_extraction.train()
    x, y = html_extraction.labelled_blocks()
    says = lambda rows: np.array([tree.says(r) for r in rows])
    assert (says(x) == y).mean() > 0.99 and (says(html_extraction.untold(x)) == y).mean() > 0.95
    x, y = html_extraction.labelled_blocks(html_extraction.plain_pages(60, seed=99))
    assert (says(x) == y).mean() > 0.95 and (says(html_extraction.untold(x)) == y).mean() > 0.9
    used = set()

    def walk(node):
        if node.feature >= 0:
            used.add(html_extraction._FEATURES[node.feature])
            walk(node.low)
            walk(node.high)

    walk(tree)
    assert {"words_before", "words_after", "words", "aside", "main"} <= used and used & {"link_before", "link_after"}
    w = lambda n: " ".join(["word"] * n)
    page = f"<body><div><p>Home</p><p>News</p><p>Shop</p><p>About us</p></div><div><h1>{w(7)}</h1><p>{w(60)}</p><p>{w(45)}</p><p>{w(80)}</p></div><div><p>Jo</p><p>{w(18)}</p><p><a href=/r>Reply</a></p></div><div><p>{w(6)} us</p></div>"
    assert html_extraction.main_text(page, tree) == "\n".join([w(7), w(60), w(45), w(80)])


def test_html_of_hostile_and_odd_pages(spark):
    tree = html_extraction.train()
    for piece in ("<div>", "<svg><p>x", "<div class=a>x", "</span></div>", "<iframe>", "<li>", "<!--", "<a href='", "<p", "&#"):
        began = time.time()
        html_extraction.main_text(piece * 20_000, tree)
        assert time.time() - began < 6, piece
    long = "<article>" + "<p>some words to read</p>" * 50_000 + "</article>"
    rows = [(1, "u", long, "x"), (1, "u", long, "y"), (None, None, None, "z"), (2, "v", "<p>&amp;&nbsp;</p>", "")]
    frame = spark.createDataFrame(rows, "page_id long, url string, html string, text string")
    got = html_extraction.extracted(frame).collect()
    assert sorted(r.n_chars for r in got) == [0, 1, 50_000 * 19 - 1, 50_000 * 19 - 1]
    assert html_extraction.extracted(frame.limit(0)).count() == 0


# --- 3, 9 -------------------------------------------------------------------------
@pytest.mark.parametrize("name", ["byte_bpe_50k.json", "word_bpe_49k.json"])
def test_special_strings_are_what_the_bare_library_makes_of_them(name):
    from tokenizers import Tokenizer

    bare, encode = Tokenizer.from_file(vocabulary(name)), PieceEncoder(vocabulary(name))
    texts = ["hello <|endoftext|> world", "<|endoftext|>", "a<|startoftext|>b", "<|ENDOFTEXT|>", "plain words", "", "x\n<|endoftext|>\n\n y"]
    assert [as_ids(x).tolist() for x in encode.encode(texts)] == [bare.encode(t, add_special_tokens=False).ids for t in texts]


def test_token_files_are_read_by_many_tasks_in_order(spark, monkeypatch):
    monkeypatch.setattr(token_files, "FILE_TOKENS", 50)
    docs = spark.createDataFrame([(k * 7919 % 1000, f"text number {k} " * (k % 9)) for k in range(200)] + [(None, None)], "doc_id long, text string").repartition(6)
    manifest = token_files.write(docs, vocabulary("byte_bpe_50k.json"), 0)
    back = token_files.read(manifest)
    assert manifest.count() > 20 and back.rdd.getNumPartitions() == manifest.count()
    encode, at = PieceEncoder(vocabulary("byte_bpe_50k.json")), 0
    texts = {r.doc_id: r.text or "" for r in docs.collect()}
    for r in sorted(back.collect(), key=lambda r: (r.doc_id is not None, r.doc_id)):
        ids = encode.encode_whole([texts[r.doc_id]])[0] + bytes(4)
        assert (r.start, r.n_tokens, r.ids_crc32) == (at, len(ids) // 4, zlib.crc32(ids))
        at += r.n_tokens


def test_packing_gains_on_best_fit_and_keeps_pieces():
    rng = random.Random(2)
    for lengths, gain in (([rng.randint(700, 1400) for _ in range(1500)], 10), ([rng.randint(1300, 1420) for _ in range(900)], 15), ([rng.randint(1, 4095) for _ in range(500)], 0)):
        plain = best_fit_packing.best_fit(lengths, 4096)
        bins = best_fit_packing.pack(lengths, 4096)
        assert sorted(i for b in bins for i in b) == list(range(len(lengths))) and all(sum(lengths[i] for i in b) <= 4096 for b in bins)
        assert -(-sum(lengths) // 4096) <= len(bins) <= len(plain) - gain


def test_packing_digests_against_the_bare_library(spark):
    from tokenizers import Tokenizer

    bare = Tokenizer.from_file(vocabulary("word_bpe_49k.json"))
    rows = [(k, "many words here " * k) for k in range(0, 60, 3)] + [(99, None), (None, "x"), (99, None)]
    got = best_fit_packing.packed(spark.createDataFrame(rows, "doc_id long, text string"), vocabulary("word_bpe_49k.json"), size=32).collect()
    want = []
    for d, t in rows:
        ids = bare.encode(t or "", add_special_tokens=False).ids + [1]
        want += [(d, k, at, len(ids[at : at + 32]), zlib.crc32(np.array(ids[at : at + 32], "<u4").tobytes())) for k, at in enumerate(range(0, len(ids), 32))]
    assert sorted(((r.doc_id, r.piece, r.start, r.length, r.ids_crc32) for r in got), key=str) == sorted(want, key=str)


# --- 4 ----------------------------------------------------------------------------
def test_embeddings_of_odd_rows(spark):
    v = [1.0, 2.0, 3.0]
    rows = [(1, v, "a"), (1, v, "a"), (2, v, "a"), (None, v, "a"), (3, v, "b"), (4, [1e300, 2e300, 3e300], "a"), (5, [float("inf"), 1.0, 1.0], "a"), (6, [1.0, 2.0], "a"), (7, [x * 1e-200 for x in v], "a")]
    frame = spark.createDataFrame([(*r, 0) for r in rows], "vec_id long, embedding array<double>, label string, n_links int")
    got = sorted((tuple(r) for r in embedding_near_dedup.near_duplicates(frame).collect()), key=str)
    # rows 1, 1, 2, 4 and 7 point one way: each links with the four others
    assert got == sorted([(1, 4, 1, True), (1, 4, 1, True), (2, 4, 1, False), (4, 4, 1, False), (7, 4, 1, False), (None, 0, None, True), (3, 0, 3, True), (5, 0, 5, True), (6, 0, 6, True)], key=str)
    assert embedding_near_dedup.near_duplicates(frame.limit(0)).count() == 0


# --- 6, 10 ------------------------------------------------------------------------
def bits(weighted):
    total, votes = 0, [0] * 64
    for h, w in weighted:
        total += w
        for k in range(64):
            votes[k] += w * (h >> k & 1)
    return sum(1 << k for k in range(64) if 2 * votes[k] > total)


def test_fingerprints_against_brute_force(spark):
    import xxhash

    rng = random.Random(6)
    texts = ["", None, "One", "one  TWO", "a b c", "a b c a b c a b c", "É é Ω x"] + [" ".join(rng.choices("aa bb Cc dd ee ff \n\t".split(" "), k=rng.randint(1, 60))) for _ in range(30)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    fold = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")

    def shingled(t):
        words = [w for w in __import__("re").split(r"[\x20\x09-\x0D]+", (t or "").translate(fold)) if w]
        some = [" ".join(words[k : k + 3]) for k in range(len(words) - 2)] or ([" ".join(words)] if words else [])
        return bits((xxhash.xxh64(s.encode(), seed=42).intdigest(), 1) for s in some)

    got = {r.doc_id: r for r in simhash_near_dedup.near_duplicates(docs).collect()}
    want = [shingled(t) for t in texts]
    assert [int(got[k].fingerprint, 16) for k in range(len(texts))] == want
    root = list(range(len(texts)))
    for _ in texts:
        root = [min(root[b] for b in range(len(texts)) if (want[a] ^ want[b]).bit_count() <= 2) for a in range(len(texts))]
    assert [got[k].component_id for k in range(len(texts))] == root


def test_near_fingerprints_by_permuted_tables(spark):
    rng = random.Random(7)
    values = [rng.getrandbits(64) for _ in range(60)]
    values += [v ^ sum(1 << b for b in rng.sample(range(64), rng.randint(1, 5))) for v in values for _ in range(2)]
    signed = [v - (1 << 64) if v >> 63 else v for v in values]
    frame = spark.createDataFrame([(x,) for x in signed] + [(None,)], "fingerprint long")
    for radius, blocks in ((0, None), (1, None), (2, None), (3, None), (3, 5), (3, 4)):
        got = {tuple(r) for r in document_fingerprints.within_radius(frame, frame, radius, blocks).collect()}
        assert got == {(a, b, ((a ^ b) % (1 << 64)).bit_count()) for a in signed for b in signed if ((a ^ b) % (1 << 64)).bit_count() <= radius}
    docs = spark.createDataFrame([(k, " ".join(f"w{(k // 3 * 13 + j) % 97}" for j in range(40)) + (" tail" if k % 3 == 2 else "")) for k in range(200)] + [(None, "x")], "doc_id long, text string")
    prints = {r.doc_id: r.fingerprint for r in document_fingerprints.fingerprints(docs).collect()}
    near = {r.doc_id: r for r in document_fingerprints.neighbours_within(docs).collect()}
    assert set(near) == set(range(0, 200, 20))
    for k, r in near.items():
        apart = [((prints[k] ^ x) % (1 << 64)).bit_count() for x in prints.values()]
        assert r.n_within == sum(d <= 3 for d in apart) and r.nearest_other == min((d for d in apart if 0 < d <= 3), default=None)


@pytest.mark.parametrize("step", [1, 600, 10**12])
def test_next_documents_of_sparse_ids(spark, step):
    import hashlib

    texts = {k * step - 5: f"text {k} " * (k % 7 + 1) for k in range(40)}
    extra = [(None, "no id"), (None, None), (None, "no id")]
    docs = spark.createDataFrame([*texts.items(), *extra], "doc_id long, text string").repartition(5)
    got = document_fingerprints.edited_fingerprints(docs).collect()
    named, ids = {r.doc_id: r for r in got if r.doc_id is not None}, sorted(texts)
    assert len(got) == 43
    for a, b in zip(ids, ids[1:]):
        k = len(texts[a]) // 4
        assert named[a].edited_sha256 == hashlib.sha256((texts[a][: len(texts[a]) - k] + texts[b][:k]).encode()).hexdigest()


# --- 7 ----------------------------------------------------------------------------
def test_archives_keep_the_payloads_of_rows_that_share_an_id(spark, tmp_path):
    a, b = "a" * 2000, "b" * 2000
    rows = [(5, "u", a), (5, "u", b), (9, "u", a), (10, "u", b), (9, "u", a), (None, "u", a), (3, "u", "x" * 3_000_000)]
    frame = spark.createDataFrame([(*r, "x", 1) for r in rows], "page_id long, url string, html string, digest string, size int")
    got = sorted(((r.page_id, r.payload_digest[:4], r.record_type, r.refers_to) for r in warc.round_trip(frame, f"file://{tmp_path}/w").collect()), key=str)
    import hashlib

    d = lambda t: hashlib.sha1(t.encode()).hexdigest()[:4]
    assert got == sorted([(5, d(a), "revisit", 9), (5, d(b), "revisit", 10), (9, d(a), "response", None), (9, d(a), "response", None), (10, d(b), "response", None), (None, d(a), "response", None), (3, d("x" * 3_000_000), "response", None)], key=str)
    only = [(5, "u", a), (5, "u", b), (9, "u", a)]
    got = warc.round_trip(spark.createDataFrame(only, "page_id long, url string, html string"), f"file://{tmp_path}/v").collect()
    assert sorted((r.page_id, r.record_type) for r in got) == [(5, "response"), (5, "revisit"), (9, "response")]
    assert warc.round_trip(frame.limit(0), f"file://{tmp_path}/e").count() == 0


# --- 8 ----------------------------------------------------------------------------
def test_quality_against_plain_neighbours(spark):
    rng = random.Random(3)
    good, bad = [" ".join(rng.choices(["the", "river", "runs", "slowly", "past"], k=30)) + "." for _ in range(40)], ["$$ !! " * rng.randint(3, 9) + "0" * rng.randint(1, 9) for _ in range(40)]
    rows = [(k, t) for k, t in enumerate([x for y in zip(good, bad) for x in y])]
    docs = spark.createDataFrame([*rows, (None, "x"), (500, None), (501, ""), (3, "again, another text")], "doc_id long, text string")
    labels = spark.createDataFrame([(k, (k + 1) % 2) for k in range(80)] + [(7, 1), (None, 1), (8, None)], "doc_id long, quality int")
    model = quality_classifier.train(docs, labels)
    learned = [k for k in range(80) if k not in (7,) and zlib.crc32(str(k).encode()) % 3 != 1]
    assert len(model.labels) == len(learned)
    got = {(r.doc_id, r.score) for r in quality_classifier.classified(docs, labels).collect()}
    import pyarrow as pa

    counts = np.concatenate(list(quality_classifier._term_counts(pa.array([t for _, t in rows]))))
    x = quality_classifier._unit(quality_classifier.weighted(counts, model.idf) @ model.axes)
    for (k, _), v in zip(rows, x):
        if k == 3:
            continue
        near = sorted(((float(v @ u), float(label)) for u, label in zip(model.vectors, model.labels)), reverse=True)[: model.k]
        total = sum(max(s, 0) for s, _ in near)
        want = sum(max(s, 0) * label for s, label in near) / total
        assert any(i == k and abs(s - want) < 2e-3 for i, s in got), k
    assert {i for i, _ in got} == {*range(80), None, 500, 501} and all(0 <= s <= 1 for _, s in got)
    assert quality_classifier.classified(docs.limit(0), labels).count() == 0


# --- the pipeline's stages ----------------------------------------------------------
def test_stages_of_odd_tables(spark, sf, tmp_path):
    import corpus_pipeline

    rows = [(1, None, "a"), (2, "", None), (3, "one two three four five six\nx", "a"), (3, "one two three four five six\nx", "a"), (None, "lost words", "b"), (9, "One two three four five six", "b"), (10, "long " * 60_000, "b")]
    docs = clash(spark, rows).withColumn("lang", F.lit("en"))
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        for some in (docs, docs.limit(0)):
            some.write.mode("overwrite").parquet(f"{tmp_path}/{k}")
            out = stage(spark, spark.read.parquet(f"{tmp_path}/{k}"), sf)
            assert k == len(corpus_pipeline.STAGES) - 1 or out.columns == docs.columns, name
            out = out.collect()
            if some is not docs:
                assert out == [], name
            elif k < 4:
                assert all(r.score == 0.25 and r.key == "k" for r in out), name
    kept = [r.doc_id for r in shingle_near_dedup.keep_one(docs).collect()]
    assert sorted(kept, key=str) == sorted([1, 3, 3, None, 9, 10], key=str)
