"""Near-deduplication of whole texts by the exact Jaccard similarity of shingles.

A text is the set of its five-word shingles (words as in ``simhash_near_dedup``;
a text of fewer words is one shingle of all of them). Texts link when their sets
have Jaccard similarity of at least ``THRESHOLD``, and groups are the components.

Candidates come from SimHash fingerprints of the sets first, one vote a shingle,
which BK-trees search as in ``simhash_near_dedup``. They are verified on the whole
sets. A fingerprint of 64 bits can't promise to hold all pairs: at 0.8 two of them
differ in about 10 bits, now and then in 20, and a search that wide meets nearly
everything. What fingerprints miss is completed by a set-similarity join: shingles
are ordered by rarity, then hash, and two similar sets must share one of their
rarest (the prefix). These candidates are verified too, so the result is exact.

Whole sets are sent only for candidates that their sketches don't rule out. A sketch
has a bit for each place that some shingle of the set hashes to; a bit that the other
set's sketch lacks stands for at least one shingle that the other set lacks.

Only components are wanted, so no list of all pairs of a group is made. Each round
of the join a set tries, of the sets that aren't in its component yet, the one it shares most
prefix shingles with; links that hold join components. When rounds find little,
all pairs of different components that are left are verified.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spangraph.llm.common import discard, lean, release, settle, ship, small
from spangraph.llm.components import components
from spangraph.llm.line_dedup import _chunks, _mix, prefix_length
from spangraph.llm.simhash_near_dedup import RADIUS, fingerprint_links

#: Words of a shingle, and least Jaccard similarity as a fraction.
WORDS, THRESHOLD = 5, (4, 5)
#: Hash buckets of the rarity table.
BUCKETS = 1 << 18
#: Buckets whose counts travel together.
_TALLY = 1 << 11
#: Pairs of postings that are looked at at once, and shingles whose votes are.
AT_ONCE, VOTES = 1 << 20, 1 << 16
#: Bits of a sketch for each shingle of its set, at least, and of any sketch.
SKETCH, LEAST_BITS = 2, 64
#: Rounds end when the new links are fewer than one in so many sets that still have candidates.
FEW = 100
_SALTS = np.random.default_rng(11).integers(1, 1 << 63, WORDS, dtype=np.uint64) | np.uint64(1)


def _shingles(texts: pa.Array) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(rows, shingle hashes, place in rows of each) over the rows that have text."""
    for rows, took in _chunks(texts):
        h, doc = took.hashes, took.line_doc[took.lines]
        n = len(h) - WORDS + 1
        out, of = [], []
        if n > 0:
            full = doc[:n] == doc[WORDS - 1 :]
            out.append(sum(h[k : k + n][full] * _SALTS[k] for k in range(WORDS)))
            of.append(doc[:n][full])
        counts = np.bincount(doc, minlength=len(rows))
        first = np.cumsum(counts) - counts
        for c in range(1, WORDS):
            short = np.flatnonzero(counts == c)
            out.append(sum((h[first[short] + k] * _SALTS[k] for k in range(c)), np.full(len(short), c, np.uint64)))
            of.append(short)
        yield rows, _mix(np.concatenate(out)), np.concatenate(of)


def _counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Shingles of a task by hash bucket, as rows of ``_TALLY`` neighbouring counts."""
    total = np.zeros(BUCKETS, np.int64)
    for batch in batches:
        for _, h, _ in _shingles(batch.column(0)):
            total += np.bincount((h % np.uint64(BUCKETS)).astype(np.int64), minlength=BUCKETS)
    rows = total.reshape(-1, _TALLY)
    used = np.flatnonzero(rows.any(axis=1))
    yield pa.RecordBatch.from_pydict({"chunk": pa.array(used, pa.int32()), "n": pa.array([rows[x].tobytes() for x in used], pa.binary())})


def _summed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The counts of a task's chunks, added up."""
    total: dict[int, np.ndarray] = {}
    for batch in batches:
        for chunk, n in zip(batch.column(0).to_pylist(), batch.column(1)):
            total[chunk] = total.get(chunk, 0) + np.frombuffer(n.as_buffer(), np.int64)
    yield pa.RecordBatch.from_pydict({"chunk": pa.array(list(total), pa.int32()), "n": pa.array([x.tobytes() for x in total.values()], pa.binary())})


def rarity(texts: DataFrame) -> np.ndarray:
    """Frequency class (eighths of a binary logarithm) by hash bucket."""
    got = texts.select("text").mapInArrow(lean(_counts), "chunk int, n binary").repartition("chunk").mapInArrow(lean(_summed), "chunk int, n binary").toArrow()
    out = np.zeros((BUCKETS // _TALLY, _TALLY), np.int64)
    for chunk, n in zip(got.column("chunk").to_pylist(), got.column("n")):
        out[chunk] = np.frombuffer(n.as_buffer(), np.int64)
    return np.minimum(8 * np.log2(out.ravel() + 1), 255).astype(np.uint8)


def fingerprints(h: np.ndarray, begin: np.ndarray, size: np.ndarray) -> np.ndarray:
    """The fingerprint of each run of hashes: a bit is 1 if set in over half of them."""
    sets, votes = np.repeat(np.arange(len(size)), size), np.zeros((len(size), 64), np.int64)
    for lo in range(0, len(h), VOTES):
        bits = np.unpackbits(h[lo : lo + VOTES].astype(">u8").view(np.uint8).reshape(-1, 8), axis=1)
        at, first = np.unique(sets[lo : lo + VOTES], return_index=True)
        votes[at] += np.add.reduceat(bits, first, axis=0, dtype=np.int64)
    return np.packbits(2 * votes > size[:, None], axis=1).view(">u8").ravel().astype(np.uint64)


def sketches(h: np.ndarray, size: np.ndarray) -> pa.Array:
    """The sketch of each run of hashes: as many bits as a power of two, set at the hashes' low bits."""
    bits = np.maximum(LEAST_BITS, 1 << np.ceil(np.log2(np.maximum(1, SKETCH * size))).astype(np.int64))
    ends = np.cumsum(bits)
    set_bits = np.zeros(int(ends[-1]) if len(ends) else 0, bool)
    set_bits[np.repeat(ends - bits, size) + (h & np.repeat(bits - 1, size).astype(np.uint64)).astype(np.int64)] = True
    offsets = np.concatenate([[0], ends // 8]).astype(np.int32)
    return pa.Array.from_buffers(pa.binary(), len(size), [None, pa.py_buffer(offsets.tobytes()), pa.py_buffer(np.packbits(set_bits).tobytes())])


def most_common(x: bytes, y: bytes, n: int, m: int) -> int:
    """How many shingles sets of ``n`` and ``m`` with these sketches can share at most."""
    width = min(len(x), len(y))
    a, b = (np.bitwise_or.reduce(np.frombuffer(s, np.uint8).reshape(-1, width), axis=0) for s in (x, y))
    return min(n - int(np.bitwise_count(a & ~b).sum()), m - int(np.bitwise_count(b & ~a).sum()))


def _possible(threshold: tuple[int, int]):
    """(a, b, n, m, x, y) -> the pairs that sketches x, y of sets of n, m shingles don't rule out."""
    p, q = threshold

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n, m, x, y = (batch.column(k).to_pylist() for k in range(2, 6))
            keep = [(p + q) * most_common(*r) >= p * (r[2] + r[3]) for r in zip(x, y, n, m, strict=True)]
            yield batch.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    return run


def _sets(classes, threshold: tuple[int, int], whole: bool):
    """(id, text) -> id, hash, size, fingerprint and sketch of the set, and its prefix or, with ``whole``, all of it and no sketch."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = classes.value

        def made(ids: pa.Array, same: np.ndarray, size: np.ndarray, mark: np.ndarray, sketch: pa.Array, length: np.ndarray, keys: np.ndarray) -> pa.RecordBatch:
            lists = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(length)]), pa.int32()), pa.array(keys.view(np.int64)))
            return pa.RecordBatch.from_arrays([ids, pa.array(same.view(np.int64)), pa.array(size, pa.int32()), pa.array(mark.view(np.int64)), sketch, lists], ["id", "same", "size", "fingerprint", "sketch", "keys"])

        bare = lambda n: pa.array([b""] * n, pa.binary())
        for batch in batches:
            none = np.ones(len(batch), bool)
            for rows, h, of in _shingles(batch.column(1)):
                order = np.lexsort((h, kinds[(h % np.uint64(BUCKETS)).astype(np.int64)], of))
                h, of = h[order], of[order]
                new = np.append(True, (h[1:] != h[:-1]) | (of[1:] != of[:-1]))[: len(h)]
                h, of = h[new], of[new]
                at, begin, size = np.unique(of, return_index=True, return_counts=True)
                if not len(at):
                    continue
                none[rows[at]] = False
                length = size if whole else prefix_length(size, threshold)
                keep = np.arange(len(h)) - np.repeat(begin, size) < np.repeat(length, size)
                yield made(batch.column(0).take(pa.array(rows[at])), np.add.reduceat(_mix(h), begin), size, np.zeros(len(size), np.int64) if whole else fingerprints(h, begin, size), bare(len(size)) if whole else sketches(h, size), length, h[keep])
            rest = np.flatnonzero(none)
            if len(rest):
                zero = np.zeros(len(rest), np.int64)
                yield made(batch.column(0).take(pa.array(rest)), zero, zero, zero, bare(len(rest)), zero, np.zeros(0, np.uint64))

    return run


def _shared(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Sorted (word, ...) -> the rows of words that come more than once."""
    last = None
    for batch in batches:
        if last is not None:
            batch = pa.Table.from_batches([last, batch]).combine_chunks().to_batches()[0]
        word = batch.column(0).to_numpy(zero_copy_only=False)
        if not len(word):
            continue
        cut = int(np.searchsorted(word, word[-1]))  # the last word may go on
        last, done = batch.slice(cut), word[:cut]
        if cut:
            alike = done[1:] == done[:-1]
            yield batch.slice(0, cut).filter(pa.array(np.append(alike, False) | np.append(False, alike)))
    if last is not None and len(last) > 1:
        yield last


def _pairs(threshold: tuple[int, int], every: bool):
    """Sorted postings (word, class, same, size, place) -> candidate pairs of different classes.

    Without ``every``, a posting takes the nearest posting of the class before
    its own and the first of the word.
    """
    p, q = threshold

    def pairs(word, kind, same, size, place):
        n = len(word)
        start = np.searchsorted(word, word)
        runs = np.append(True, (word[1:] != word[:-1]) | (kind[1:] != kind[:-1]))
        run = np.maximum.accumulate(np.where(runs, np.arange(n), 0))
        behind = size - place - 1
        before = run - start
        if not every:
            j = np.flatnonzero(before)
            sides = [(j, run[j] - 1), (j, start[j])]
        else:
            def blocks():
                live = np.flatnonzero(before)
                upto = np.cumsum(before[live])
                for lo in range(0, int(upto[-1]) if len(live) else 0, AT_ONCE):
                    k = np.arange(lo, min(lo + AT_ONCE, int(upto[-1])))
                    own = np.searchsorted(upto, k, side="right")
                    j = live[own]
                    yield j, start[j] + k - (upto[own] - before[j])
            sides = blocks()
        for j, i in sides:
            want = p * (size[i].astype(np.int64) + size[j])  # overlap * (p + q) must reach it
            ok = ((p + q) * (1 + np.minimum(behind[i], behind[j]).astype(np.int64)) >= want) & ((p + q) * np.minimum(size[i], size[j]).astype(np.int64) >= want)
            a, b = same[j[ok]], same[i[ok]]
            if len(a):
                yield pa.RecordBatch.from_pydict({"a": pa.array(a), "b": pa.array(b)})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[list[np.ndarray]] = []
        for batch in batches:
            held.append([batch.column(k).to_numpy(zero_copy_only=False) for k in range(5)])
            now = [np.concatenate(x) for x in zip(*held)]
            cut = int(np.searchsorted(now[0], now[0][-1])) if len(now[0]) else 0
            held = [[x[cut:] for x in now]]
            if cut:
                yield from pairs(*(x[:cut] for x in now))
        if held and len(held[0][0]):
            yield from pairs(*held[0])

    return run


def fingerprint_pairs(posted: DataFrame, radius: int = RADIUS) -> DataFrame:
    """(a, b): different sets whose fingerprints BK-trees find within ``radius``.

    Of the sets with one fingerprint, the one with the least hash meets the others,
    and the one of the fingerprint next to it.
    """
    first = settle(posted.groupBy("fingerprint").agg(F.min("same").alias("first")), "first-prints")
    alike = posted.join(first, "fingerprint").where("same <> first").select(F.col("same").alias("a"), F.col("first").alias("b"))
    met = fingerprint_links(first, radius)
    for end in ("a", "b"):
        met = met.join(first.select(F.col("fingerprint").alias(end), F.col("first").alias(f"first_{end}")), end)
    return alike.unionByName(met.select(F.col("first_a").alias("a"), F.col("first_b").alias("b"))).where("a <> b").distinct()


def groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", threshold: tuple[int, int] = THRESHOLD) -> DataFrame:
    """(id, group) of every row: rows of one group are joined by links.

    Null texts are empty texts; texts without words are equal. Null ids are
    compared like others.
    """
    spark = docs.sparkSession
    ship(spark)
    p, q = threshold
    texts = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text"))
    classes = spark.sparkContext.broadcast(rarity(texts))
    columns = "id long, same long, size int, fingerprint long, sketch binary, keys array<long>"
    full = settle(texts.mapInArrow(lean(_sets(classes, threshold, False)), columns), "shingle-prefixes")
    sets = settle(full.drop("keys"), "shingle-sets")

    # of equal sets the one with the least id is posted
    lead = F.coalesce("id", F.lit((1 << 63) - 1))
    often = settle(sets.groupBy("same").agg(F.count("*").alias("n"), F.min(lead).alias("lead")).where("n > 1").select("same", "lead"), "often")
    leads = lambda rows: rows.where("size > 0").join(small(often, often.count()), "same", "left").where(F.col("lead").isNull() | (F.col("lead") == lead))
    posted = leads(sets)
    postings = leads(full).select(F.posexplode("keys").alias("place", "word"), "same", "size").select("word", "same", "size", "place")
    postings = settle(postings.repartition("word").sortWithinPartitions("word").mapInArrow(lean(_shared), "word long, same long, size int, place int"), "postings")
    discard(full)
    release(spark)

    def candidates(found: DataFrame | None, every: bool) -> DataFrame:
        rows = postings
        if found is None:
            rows = rows.withColumn("class", F.col("same"))
        else:
            rows = rows.join(small(found, found.count()), "same", "left").withColumn("class", F.coalesce("class", "same"))
        rows = rows.select("word", "class", "same", "size", "place")
        return rows.repartition("word").sortWithinPartitions("word", "class", "same").mapInArrow(lean(_pairs(threshold, every)), "a long, b long")

    def ends(pairs: DataFrame) -> DataFrame:
        return settle(pairs.select(F.col("a").alias("same")).unionByName(pairs.select(F.col("b").alias("same"))).distinct(), "wanted")

    def possible(pairs: DataFrame, n: int) -> DataFrame:
        wanted = ends(pairs)
        of = settle(posted.join(small(wanted, wanted.count()), "same", "left_semi").groupBy("same").agg(F.first("size").alias("n"), F.first("sketch").alias("x")), "sketches")
        both = small(pairs, n).join(of.withColumnRenamed("same", "a"), "a").join(of.select(F.col("same").alias("b"), F.col("n").alias("m"), F.col("x").alias("y")), "b")
        out = settle(both.select("a", "b", "n", "m", "x", "y").mapInArrow(lean(_possible(threshold)), "a long, b long"), "possible")
        for df in (wanted, of):
            discard(df)
        return out

    def verified(pairs: DataFrame, n: int) -> DataFrame:
        pairs = possible(pairs, n)
        n = pairs.count()
        wanted = ends(pairs)
        ids = settle(posted.join(small(wanted, wanted.count()), "same", "left_semi").select("id").where("id is not null").distinct(), "ids")
        some = texts.join(small(ids, ids.count()), "id", "left_semi").unionByName(texts.where("id is null"))
        whole = some.mapInArrow(lean(_sets(classes, threshold, True)), columns)
        whole = settle(whole.join(small(wanted, wanted.count()), "same", "left_semi").groupBy("same").agg(F.first("keys").alias("keys")), "whole")
        both = whole.select(F.col("same").alias("a"), F.col("keys").alias("x")).join(small(pairs, n), "a")
        both = both.join(whole.select(F.col("same").alias("b"), F.col("keys").alias("y")), "b")
        common = F.size(F.array_intersect("x", "y"))
        out = settle(both.where(common * q >= p * (F.size("x") + F.size("y") - common)).select("a", "b"), "similar")
        for df in (pairs, wanted, ids, whole):
            discard(df)
        return out

    links, found = None, None
    pairs = settle(fingerprint_pairs(posted), "near-prints")
    near = pairs.count()
    if near:
        links = verified(pairs, near)
        if not links.isEmpty():
            found = settle(components(links, "a", "b", "same", "class"), "classes")
        else:
            links = None
    while True:
        some = candidates(found, False).groupBy("a", "b").agg(F.count("*").alias("n"))
        best = settle(some.groupBy("a").agg(F.max(F.struct("n", "b")).alias("t")).select("a", "t.b"), "best")
        live = best.count()
        if not live:
            break
        new = verified(best, live)
        discard(best)
        fresh = new.count()
        if fresh:
            links = new if links is None else links.unionByName(new)
            found = settle(components(links, "a", "b", "same", "class"), "classes")
        if fresh * FEW < live or not fresh:
            break
    if live:
        rest = settle(candidates(found, True).distinct(), "rest")
        new = verified(rest, rest.count())
        discard(rest)
        if not new.isEmpty():
            found = settle(components(new if links is None else links.unionByName(new), "a", "b", "same", "class"), "classes")
    discard(postings)
    release(spark)
    out = sets.select("id", "same")
    if found is not None:
        out = out.join(small(found, found.count()), "same", "left").select("id", F.coalesce("class", "same").alias("same"))
    return out.select(F.col("id").alias(id_col), F.col("same").alias("group"))


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", threshold: tuple[int, int] = THRESHOLD) -> DataFrame:
    """``docs`` with one row of each near-duplicate group: the one with the least id.

    Rows with a null id can't be told apart and stay.
    """
    rows = settle(groups(docs, id_col, text_col, threshold), "groups")
    leads = settle(rows.groupBy("group").agg(F.count("*").alias("n"), F.min(id_col).alias("lead")).where("n > 1").select("group", "lead"), "leads")
    gone = settle(rows.join(small(leads, leads.count()), "group").where(F.col(id_col) > F.col("lead")).select(id_col).distinct(), "gone")
    for df in (rows, leads):
        discard(df)
    return docs.join(small(gone, gone.count()), id_col, "left_anti")
