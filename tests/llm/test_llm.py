"""Each operator against brute force on small tables, and on nulls, empties, ties and odd columns."""

import random
import zlib
from fractions import Fraction

import numpy as np
import pytest
from pyspark.sql import functions as F

from spangraph.llm import best_fit_packing, document_fingerprints, embedding_near_dedup, html_extraction, line_dedup, quality_classifier, simhash_near_dedup, source_mixing, token_files, warc
from spangraph.llm.queries import vocabulary
from spangraph.llm.tokens import PieceEncoder, as_ids

DOCS = "doc_id long, text string, source string, n_lines int, score string"
ODD = [(1, None, None, 3, "x"), (2, "", "a", None, None), (3, "one two three four five six seven\nab", "a", 1, "y"), (3, "one two three four five six seven\nab", "a", 1, "y"), (None, "lost words", "b", 1, ""), (9, "One two three four five six seven", "b", 1, ""), (10, "long " * 30000, "b", 1, "")]


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame(ODD, DOCS)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], DOCS)


def test_line_dedup_matches_brute_force(spark, odd, empty):
    rng = random.Random(2)
    words = [f"w{i}" for i in range(60)]
    base = [[rng.choice(words) for _ in range(rng.randint(4, 25))] for _ in range(25)]
    docs = []
    for d in range(60):
        lines = []
        for _ in range(rng.randint(0, 5)):
            line = list(rng.choice(base))
            for _ in range(rng.randint(0, 4)):
                line[rng.randrange(len(line))] = rng.choice(words)
            lines.append(" ".join(line))
        docs.append((d, "\n".join(lines)))
    seen, want = [], set()
    for d, text in docs:
        for k, line in enumerate(text.split("\n")):
            s = set(line.split())
            if len(s) < 5:
                continue
            if any(5 * len(s & o) >= 4 * len(s | o) for o in seen):
                want.add((d, k))
            seen.append(s)
    frame = spark.createDataFrame(docs, "doc_id long, text string").repartition(5)
    for nearest in (1, 4):
        assert {tuple(r) for r in line_dedup.repeated_lines(frame, nearest=nearest).collect()} == want
    done = {(r.doc_id, r.text, r.n_removed) for r in line_dedup.dedup_lines(odd).collect()}
    assert (3, ODD[2][1], 0) in done and (9, "", 1) in done and (1, None, 0) in done and (None, "lost words", 0) in done
    assert line_dedup.dedup_lines(empty).count() == 0


def test_html(spark):
    page = """<html><head><title>t</title><script>var x="<p>no</p>"</script></head><body><header class=site><a href=/>Home</a></header>
    <nav><ul><li><a href=/a>A menu</a><li><a href=/b>B menu</a></ul></nav><div class="cookie-banner">We use cookies to do things, do you agree with it?</div>
    <main><article><h1>Title&nbsp;of it</h1><p>First <b>bold</b> &amp; plain<br>text, with some words to read here.<p>Second   part of the text that is long enough.
    <div class="comments"><p>I do not agree with any of this at all, said a reader.</p></div></article><aside>Other things to look at</aside></main>
    <form><label>Name</label><input name=q></form><footer>Copyright &copy; us</footer>"""
    rows = [(1, "u", page), (2, "u", None), (3, None, ""), (4, "u", "<p"), (None, "u", "plain text that has no markup at all in it")]
    got = {r.page_id: r for r in html_extraction.extracted(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert got[1].text == "Title of it\nFirst bold & plain text, with some words to read here.\nSecond part of the text that is long enough."
    assert got[1].n_chars == len(got[1].text) and got[2].text == "" and got[3].text == "" and got[None].text.startswith("plain text")
    tree = html_extraction.train()
    for html, signs in html_extraction.labelled_pages():
        found = html_extraction.blocks(html)
        said = [tree.says(r) for r in html_extraction.features(found)]
        assert np.mean([s == (c == "+") for s, c in zip(said, signs)]) >= 0.9


@pytest.mark.parametrize("name", ["byte_bpe_50k.json", "word_bpe_49k.json"])
def test_pieces_give_the_library_s_ids(name):
    encode = PieceEncoder(vocabulary(name))
    rng = random.Random(4)
    letters = "abzAZ éÉßñœŒĀſ09 '.,!-\n\t|#İıΣς日́\xa0 \x1c\x85"
    texts = ["", "don't we'll 's", "a  b", " \n x", "<|endoftext|> z", "\x01a b", "a'b 'c it'S"] + ["".join(rng.choice(letters) for _ in range(rng.randint(1, 30))) for _ in range(1500)]
    assert encode.encode(texts) == encode.encode_whole(texts)


def test_token_files_round_trip(spark, odd, empty, tmp_path):
    manifest = token_files.write(odd, vocabulary("byte_bpe_50k.json"), 0)
    got = sorted(tuple(r) for r in token_files.read(manifest).select("start", "n_tokens", "ids_crc32", "doc_id").collect())
    encode = PieceEncoder(vocabulary("byte_bpe_50k.json"))
    at, every = 0, []
    for start, n, crc, doc_id in got:
        assert start == at
        ids = encode.encode_whole([dict((r[0], r[1]) for r in ODD)[doc_id] or ""])[0] + b"\0\0\0\0"
        assert (n, crc) == (len(ids) // 4, zlib.crc32(ids))
        every += as_ids(ids).tolist()
        at += n
    places = spark.createDataFrame([(i,) for i in range(0, at, 37)], "place long")
    assert {r.place: r.token for r in token_files.token_at(spark, manifest, places).collect()} == {i: every[i] for i in range(0, at, 37)}
    assert token_files.read(token_files.write(empty, vocabulary("byte_bpe_50k.json"), 0)).count() == 0
    ids = np.array([0, 255, 256, 70000, 2**32 - 1] * 300, "<u4")
    (tmp_path / "f").write_bytes(b"".join(token_files.file_bytes([7], [ids.tobytes()])))
    file = token_files.TokenFile(str(tmp_path / "f"))
    assert file.ids().tolist() == ids.tolist() and file.ids(513, 1029).tolist() == ids[513:1029].tolist() and [file.token(i) for i in range(1500)] == ids.tolist()


def test_embeddings(spark):
    rng = np.random.default_rng(1)
    base = rng.standard_normal((20, 16))
    rows = []
    for i in range(300):
        v = base[i % 20] + rng.standard_normal(16) * rng.choice([0, 0.05, 0.15])
        rows.append((i, v.tolist(), i % 3))
    rows += [(900, None, 1), (901, [0.0] * 16, 1), (902, [float("nan")] + [1.0] * 15, 1), (903, [None] + [1.0] * 15, 1), (904, base[0].tolist(), None), (905, [], 1)]
    got = {r.vec_id: r for r in embedding_near_dedup.near_duplicates(spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int")).collect()}
    x = np.array([r[1] for r in rows[:300]])
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    link = (x @ x.T >= 0.93) & (np.arange(300)[:, None] % 3 == np.arange(300) % 3) & ~np.eye(300, dtype=bool)
    assert sum(got[i].n_links for i in range(300)) == link.sum()
    for i in range(900, 906):
        assert (got[i].n_links, got[i].component_id, got[i].kept) == (0, i, True)


def test_mixing(spark, odd, empty):
    weights = source_mixing.whole_weights({f"s{i}": 1 + i % 5 for i in range(40)}, 512)
    done = dict.fromkeys(weights, 0)
    for t, (s, _) in enumerate(source_mixing.schedule(weights), 1):
        done[s] += 1
        assert all(abs(done[x] - Fraction(weights[x] * t, 512)) < 1 for x in weights)
    docs = spark.range(3000).select(F.col("id").alias("doc_id"), F.when(F.col("id") % 3 == 0, "a").when(F.col("id") % 5 == 0, "b").otherwise("c").alias("source"))
    got = source_mixing.mixed(docs, {"a": 0.5, "b": 0.3, "c": 0.2}, block=4).orderBy("position").collect()
    assert [r.position for r in got] == list(range(3000)) and len({r.doc_id for r in got}) == 3000
    first = [r.source for r in got[:1200]]
    assert abs(first.count("a") - 600) < 8 and abs(first.count("b") - 360) < 8
    assert source_mixing.mixed(odd).count() == 7 and source_mixing.mixed(empty).count() == 0
    assert source_mixing.in_mixed_order(odd).count() == 7


def test_simhash(spark, odd, empty):
    tree = simhash_near_dedup.BKTree()
    rng = random.Random(1)
    values = [rng.getrandbits(64) for _ in range(200)]
    values += [v ^ (1 << rng.randrange(64)) ^ (1 << rng.randrange(64)) for v in values[:50]]
    for v in values:
        tree.add(v)
    for q in values[::7]:
        assert sorted(set(tree.within(q, 2))) == sorted({v for v in values if (v ^ q).bit_count() <= 2})
    signed = [(v - (1 << 64) if v >> 63 else v,) for v in values]
    prints = spark.createDataFrame(signed, "fingerprint long")
    for shard in (1 << 15, 2):
        links = {tuple(sorted(r)) for r in simhash_near_dedup.fingerprint_links(prints, shard_size=shard).collect()}
        plain = sorted({x for x, in signed})
        assert links == {(a, b) for i, a in enumerate(plain) for b in plain[i + 1 :] if ((a ^ b) % (1 << 64)).bit_count() <= 2}
    got = {r.doc_id: r for r in simhash_near_dedup.near_duplicates(odd).collect()}
    assert got[1].component_id == got[2].component_id == 1 and got[1].fingerprint == "0" * 16
    assert simhash_near_dedup.near_duplicates(empty).count() == 0
    assert simhash_near_dedup.keep_one(odd).where("doc_id = 2").count() == 0


def test_warc(spark, tmp_path):
    big = "x" * 1500 + "é"
    rows = [(1, "http://a", big), (2, None, big), (3, "http://c\r\nX: y", "small"), (4, "u", "small"), (5, "u", None), (6, "u", big), (7, "u", "y" * 5000)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    folder = f"file://{tmp_path}/w"
    got = {r.page_id: r for r in warc.round_trip(pages, folder).collect()}
    assert (got[1].record_type, got[1].refers_to, got[2].refers_to, got[6].record_type) == ("revisit", 6, 6, "response")
    assert got[1].payload_bytes == 1502 and got[1].payload_digest == got[6].payload_digest and got[5].payload_bytes == 0 and got[4].record_type == "response"
    heads = warc.read_archive(spark, folder, payload=False)
    assert heads.where("record_type = 'revisit'").count() == 2
    assert heads.where("record_id = 'urn:page:7'").select("payload_bytes").first()[0] == 5000
    import gzip

    one = next(p for p in (tmp_path / "w").iterdir() if p.name.endswith(".gz"))
    assert gzip.decompress(one.read_bytes()).startswith(b"WARC/1.1\r\n")


def test_quality(spark, sf, odd):
    docs, labels = spark.read.parquet("/root/testdata/sf0.01/documents.parquet"), spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    got = quality_classifier.classified(docs, labels).join(labels, "doc_id").where("held_out")
    assert got.where("predicted = quality").count() / got.count() > 0.95
    none = quality_classifier.classified(odd, labels.limit(0))
    assert [r.score for r in none.collect()] == [0.5] * 7


def test_packing(spark, odd, empty):
    rng = random.Random(3)
    for lengths in ([rng.randint(1, 4000) for _ in range(900)], [rng.randint(300, 800) for _ in range(400)], [2049] * 9, []):
        bins = best_fit_packing.pack(lengths, 4096)
        assert sorted(i for b in bins for i in b) == list(range(len(lengths))) and all(sum(lengths[i] for i in b) <= 4096 for b in bins)
        assert len(bins) <= len(best_fit_packing.best_fit(lengths, 4096))
    got = best_fit_packing.packed(odd, vocabulary("word_bpe_49k.json")).collect()
    fill = {}
    for r in sorted(got, key=lambda r: (r.sequence_id, r.offset)):
        assert fill.get(r.sequence_id, 0) == r.offset
        fill[r.sequence_id] = r.offset + r.length
    assert max(fill.values()) <= 4096 and sum(r.length for r in got if r.doc_id == 10) == 30001
    assert best_fit_packing.packed(empty, vocabulary("word_bpe_49k.json")).count() == 0


def test_fingerprints(spark, odd, empty):
    import hashlib

    texts = {i: " ".join(random.Random(i).choices([f"word{k}" for k in range(300)], k=120)) for i in range(40)}
    texts[7] = texts[3]
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    got = {r.doc_id: r for r in document_fingerprints.edited_fingerprints(docs).collect()}
    for i, t in texts.items():
        k, after = len(t) // 4, texts[(i + 1) % 40]
        assert got[i].edited_sha256 == hashlib.sha256((t[: len(t) - k] + after[:k]).encode()).hexdigest() and got[i].n_chars == len(t)
    assert got[7].fingerprint == got[3].fingerprint
    assert np.mean([r.near_edited for r in got.values()]) > np.mean([r.near_next for r in got.values()]) + 0.15
    assert document_fingerprints.edited_fingerprints(odd).count() == 7 and document_fingerprints.edited_fingerprints(empty).count() == 0
    prints = document_fingerprints.fingerprints(docs)
    near = document_fingerprints.within_radius(prints, prints, 20).collect()
    values = sorted({r.fingerprint for r in prints.collect()})
    want = sum(((a ^ b) % (1 << 64)).bit_count() <= 20 for a in values for b in values)
    assert len(near) == want


def test_pipeline(spark, sf):
    import corpus_pipeline

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    got = corpus_pipeline.run(spark, sf)
    ids = {r.doc_id for r in got.select("doc_id").distinct().collect()}
    assert 0 < len(ids) <= docs.count() and got.where("offset + length > 4096").isEmpty()
