"""Line deduplication by an exact set-similarity join.

A line is the set of its words (ASCII letters lower-cased, divided by ASCII
white space). A line goes if an earlier one (by document id, then line number),
kept or not, has Jaccard similarity of at least ``THRESHOLD``; of two equal sets
the later goes. ``dedup_lines`` compares every line that has a word; only blank
lines are left alone. (``repeated_lines`` by default starts at ``MIN_WORDS``
distinct words.)

Words are ordered by rarity, then by hash. A set meets another above the
threshold only if their rarest words (the prefix) share one; at the first word
they share, what is left behind it must still reach the overlap wanted (position
and length filters), and two small sketches of the sets must not already differ
too much. What passes is verified on the whole sets.

Rarity is the corpus frequency of the word's hash bucket: ``RARITY_BUCKETS``
numbers, whatever the corpus. Any total order gives the same result; this one
keeps the prefixes rare.

No list of all pairs is made. A line needs one match to go, so at first each
takes at most ``NEAREST`` candidates per word; only lines that found no match
among them and may have more go through all the rest.

The postings of a frequent word are dealt into pieces, and in the second round
lines without a match are sent to all pieces of their words, so no task holds a
word.

Sets are taken for equal by size and a 64-bit sum over their words' 46-bit keys
(unequal sets of two words with one key, at odds of 2**-38 a pair, would pass);
all other matches are verified on the words' 64-bit hashes.

Texts are taken apart by numpy over their bytes, a few megabytes at a time.
"""

from __future__ import annotations

from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from spangraph.llm.common import lean, settle, ship, small, unused

#: Least Jaccard similarity, as a fraction.
THRESHOLD = (4, 5)
#: Fewest distinct words of a line that ``repeated_lines`` compares by default, and ``dedup_lines``.
MIN_WORDS, ANY_WORDS = 5, 1
RARITY_BUCKETS = 1 << 21
#: Buckets whose counts travel together.
_TALLY = 1 << 11
#: Candidates of a line and word in the first round: the most alike by sketch of so many.
NEAREST, LOOK = 2, 32
#: Postings that are compared at once, by whole words.
AT_ONCE = 1 << 16
#: Postings of a word in one piece: of its uses in the corpus in the first round, as counted in the second.
PIECE, SECOND_PIECE = 1 << 12, 1 << 9
#: Lines that ask one piece at once.
ASKING = 1 << 16
#: Bytes of text that are taken apart at once.
CHUNK = 1 << 20

#: A word's key: frequency class, then hash. Beside it stands the line in a chunk.
_HASH_BITS, _CLASS_BITS = 38, 8
_KEY_BITS = _HASH_BITS + _CLASS_BITS
_LINES = 1 << (64 - _KEY_BITS)
#: Frequency class of a bucket that may hold more than a piece.
_SPLIT = int(8 * np.log2(PIECE))
#: Where size, roles (1 may be asked for, 2 asks) and place stand in a posting's long.
_SIZE_AT, _ROLE_AT = 32, 30
_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_RANDOM = np.random.default_rng(7).integers(1, 1 << 63, 256, dtype=np.uint64)
_BASE = 0x9E3779B97F4A7C15 | 1
_powers = np.ones(1, np.uint64), np.ones(1, np.uint64)


def _powers_to(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the base and of its inverse modulo 2**64, at least n."""
    global _powers
    if len(_powers[0]) < n:
        size = 1 << (n - 1).bit_length()
        made = []
        for base in (_BASE, pow(_BASE, -1, 1 << 64)):
            steps = np.full(size, base, np.uint64)
            steps[0] = 1
            made.append(np.cumprod(steps))
        _powers = made[0], made[1]
    return _powers


def _mix(x: np.ndarray) -> np.ndarray:
    """Spreads 64-bit values; one to one."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


class Taken(NamedTuple):
    """The words of some texts: hash and line of each, and document and number of each line."""

    hashes: np.ndarray
    lines: np.ndarray
    line_doc: np.ndarray
    line_number: np.ndarray


def _take_apart(data: np.ndarray, starts: np.ndarray) -> Taken:
    """Words of texts that stand one after another, each of a byte at least."""
    data = _LOWER[data]
    space = _SPACE[data]
    word = ~space
    first, last = word.copy(), word.copy()
    first[1:] &= space[:-1]
    first[starts] = word[starts]
    last[:-1] &= space[1:]
    ends = np.append(starts[1:], len(data)) - 1
    last[ends] = word[ends]
    at, to = np.flatnonzero(first), np.flatnonzero(last)
    up, down = _powers_to(len(data))
    sums = np.cumsum(_RANDOM[data] * up[: len(data)])
    hashes = _mix((sums[to] - sums[at] + _RANDOM[data[at]] * up[at]) * down[at])
    breaks = np.flatnonzero(data == 10) + 1
    begin = np.concatenate([breaks, starts])
    order = np.argsort(begin, kind="stable")
    begin, is_doc = begin[order], order >= len(breaks)
    doc = np.cumsum(is_doc) - 1
    number = np.arange(len(begin)) - np.flatnonzero(is_doc)[doc]
    return Taken(hashes, np.searchsorted(begin, at, side="right") - 1, doc, number)


def _chunks(texts: pa.Array) -> Iterator[tuple[np.ndarray, Taken]]:
    """(row of each document, its words), over the rows that have text."""
    if isinstance(texts, pa.ChunkedArray):
        texts = texts.combine_chunks()
    wide = pa.types.is_large_string(texts.type)
    _, offsets, values = texts.buffers()
    n = len(texts)
    if not n or values is None:
        return
    offsets = np.frombuffer(offsets, np.int64 if wide else np.int32)[texts.offset : texts.offset + n + 1].astype(np.int64)
    data = np.frombuffer(values, np.uint8)
    sizes = np.diff(offsets)
    rows = np.flatnonzero((sizes > 0) & texts.is_valid().to_numpy(zero_copy_only=False))
    at = 0
    while at < len(rows):
        end = at + max(1, int(np.searchsorted(np.cumsum(sizes[rows[at:]]), CHUNK, side="right")))
        part = rows[at:end]
        starts = np.concatenate([[0], np.cumsum(sizes[part])[:-1]])
        joined = np.concatenate([data[offsets[r] : offsets[r + 1]] for r in part])
        yield part, _take_apart(joined, starts)
        at = end


def _word_counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Words of a task by hash bucket, as rows of ``_TALLY`` neighbouring counts."""
    total = np.zeros(RARITY_BUCKETS, np.int64)
    for batch in batches:
        for _, took in _chunks(batch.column(0)):
            total += np.bincount((took.hashes & np.uint64(RARITY_BUCKETS - 1)).astype(np.int64), minlength=RARITY_BUCKETS)
    rows = total.reshape(-1, _TALLY)
    used = np.flatnonzero(rows.any(axis=1))
    for k in range(0, len(used), 256):
        part = used[k : k + 256]
        yield pa.RecordBatch.from_pydict({"chunk": pa.array(part, pa.int32()), "n": pa.array([rows[x].tobytes() for x in part], pa.binary())})


def _summed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Sorted (chunk, counts) -> frequency classes of each chunk."""
    at, total = None, np.zeros(_TALLY, np.int64)
    classes = lambda: pa.RecordBatch.from_pydict({"chunk": pa.array([at], pa.int32()), "c": pa.array([np.minimum(8 * np.log2(total + 1), 255).astype(np.uint8).tobytes()], pa.binary())})
    for batch in batches:
        for chunk, n in zip(batch.column(0).to_pylist(), batch.column(1)):
            if at is not None and chunk != at:
                yield classes()
                total = np.zeros(_TALLY, np.int64)
            at = chunk
            total += np.frombuffer(n.as_buffer(), np.int64)
    if at is not None:
        yield classes()


def rarity(docs: DataFrame, text_col: str) -> np.ndarray:
    """Frequency class (eighths of a binary logarithm) by hash bucket, a byte each."""
    rows = docs.select(F.col(text_col).cast("string").alias("t")).mapInArrow(lean(_word_counts), "chunk int, n binary")
    got = rows.repartition("chunk").sortWithinPartitions("chunk").mapInArrow(lean(_summed), "chunk int, c binary").toArrow()
    out = np.zeros((RARITY_BUCKETS // _TALLY, _TALLY), np.uint8)
    for chunk, c in zip(got.column("chunk").to_pylist(), got.column("c").to_pylist()):
        out[chunk] = np.frombuffer(c, np.uint8)
    return out.ravel()


def prefix_length(size, threshold: tuple[int, int]):
    """Words of a set of which any similar set must share one."""
    p, q = threshold
    return size - -(-p * size // q) + 1


def _lines(classes, threshold: tuple[int, int], min_words: int):
    """(doc, text) -> compared lines, with set hash, size, sketches and rarest words.

    A set that this task has met already comes without words: the line it met
    first carries them for all, and may be later than others of the set.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds, met = classes.value, set()
        hash_mask, key_mask = np.uint64((1 << _HASH_BITS) - 1), np.uint64((1 << _KEY_BITS) - 1)
        for batch in batches:
            doc_ids = batch.column(0).to_numpy(zero_copy_only=False)
            for rows, took in _chunks(batch.column(1)):
                enough = np.bincount(took.lines, minlength=len(took.line_doc)) >= min_words
                every = np.flatnonzero(enough)
                for part in np.array_split(every, -(-len(every) // (_LINES - 1)) or 1):
                    if not len(part):
                        continue
                    place = np.full(len(enough), -1, np.int64)
                    place[part] = np.arange(len(part))
                    of = place[took.lines]
                    h, of = took.hashes[of >= 0], of[of >= 0].astype(np.uint64)
                    kind = kinds[(h & np.uint64(RARITY_BUCKETS - 1)).astype(np.int64)].astype(np.uint64)
                    both = np.sort(of << np.uint64(_KEY_BITS) | kind << np.uint64(_HASH_BITS) | (h >> np.uint64(64 - _HASH_BITS)) & hash_mask)
                    both = both[np.append(True, both[1:] != both[:-1])]
                    own, key = (both >> np.uint64(_KEY_BITS)).astype(np.int64), both & key_mask
                    size = np.bincount(own, minlength=len(part))
                    keep = size >= min_words
                    if not keep.any():
                        continue
                    mask = keep[own]
                    own, key, size = (np.cumsum(keep) - 1)[own[mask]], key[mask], size[keep]
                    part = part[keep]
                    begin = np.concatenate([[0], np.cumsum(size)[:-1]])
                    same = np.add.reduceat(_mix(key), begin)
                    spread = np.minimum(np.bincount(own * 16 + (key & np.uint64(15)).astype(np.int64), minlength=16 * len(size)).reshape(-1, 16), 15).astype(np.uint64)
                    counted = (spread << (np.arange(16, dtype=np.uint64) * np.uint64(4))).sum(axis=1, dtype=np.uint64)
                    odd = np.bitwise_xor.reduceat(np.uint64(1) << ((key >> np.uint64(4)) & np.uint64(63)), begin)
                    _, index = np.unique(same, return_index=True)
                    fresh = np.zeros(len(size), bool)
                    fresh[index] = True
                    fresh &= np.fromiter((x not in met for x in same.tolist()), bool, len(same))
                    if len(met) < 300_000:
                        met.update(same[fresh].tolist())
                    # a set too small to be similar to any but its equals needs no postings
                    length = np.where(fresh & (size * (threshold[1] - threshold[0]) >= threshold[0]), prefix_length(size, threshold), 0)
                    within = np.arange(len(own)) - begin[own] < length[own]
                    lists = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(length)]), pa.int32()), pa.array(key[within].view(np.int64)))
                    yield pa.RecordBatch.from_pydict({
                        "doc": pa.array(doc_ids[rows[took.line_doc[part]]], pa.int64()), "line": pa.array(took.line_number[part], pa.int32()), "same": pa.array(same.view(np.int64)),
                        "size": pa.array(size, pa.int32()), "counted": pa.array(counted.view(np.int64)), "odd": pa.array(odd.view(np.int64)), "first": pa.array(fresh), "prefix": lists,
                    })

    return run


def _sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(doc, text, wanted lines) -> the whole word sets of those lines."""
    for batch in batches:
        doc_ids, wanted = batch.column(0).to_numpy(zero_copy_only=False), batch.column(2).to_pylist()
        for rows, took in _chunks(batch.column(1)):
            start = np.flatnonzero(took.line_number == 0)
            last = np.append(start[1:], len(took.line_doc))
            asked = np.zeros(len(took.line_doc), bool)
            for k, row in enumerate(rows.tolist()):
                asked[[start[k] + x for x in set(wanted[row]) if x < last[k] - start[k]]] = True
            mask = asked[took.lines]
            h, of = took.hashes[mask], took.lines[mask]
            order = np.lexsort((h, of))
            h, of = h[order], of[order]
            new = np.append(True, (h[1:] != h[:-1]) | (of[1:] != of[:-1])) if len(h) else np.zeros(0, bool)
            h, of = h[new], of[new]
            part, begin = np.unique(of, return_index=True)
            lists = pa.ListArray.from_arrays(pa.array(np.append(begin, len(h)), pa.int32()), pa.array(h.view(np.int64)))
            yield pa.RecordBatch.from_pydict({"doc": pa.array(doc_ids[rows[took.line_doc[part]]], pa.int64()), "line": pa.array(took.line_number[part], pa.int32()), "words": lists})


def _candidates(threshold: tuple[int, int], nearest: int | None):
    """Sorted postings (word and piece, doc, line, size with role and place, counted, odd) -> candidate pairs.

    With ``nearest``, each line looks at the first earlier ones of the same word,
    up to ``LOOK`` (what copies were made of comes first), and takes the
    ``nearest`` that are most alike by sketch; if there may be more, a row without
    partner says so.
    """
    p, q = threshold

    def pairs(*columns):
        order = np.lexsort((columns[2], columns[1], columns[0]))
        word, doc, line, packed, counted, odd = (x[order] for x in columns)
        n = len(word)
        size, role, place = packed >> _SIZE_AT, packed >> _ROLE_AT & 3, packed & ((1 << _ROLE_AT) - 1)
        spread = (counted.view(np.uint64)[:, None] >> (np.arange(16, dtype=np.uint64) * np.uint64(4)) & np.uint64(15)).astype(np.int8)
        found = np.zeros(n, np.int32)
        behind, odd = size - place - 1, odd.view(np.uint64)
        member = np.flatnonzero(role & 1)
        start, end, d = np.searchsorted(member, np.searchsorted(word, word)), np.searchsorted(member, np.arange(n)), -1
        later, earlier, far = [], [], []
        j = np.flatnonzero(role & 2)
        while True:
            d += 1
            j = j[start[j] + d < end[j]]
            if nearest is not None:
                j = j[found[j] <= LOOK]
            if not len(j):
                break
            i = member[start[j] + d]
            want = p * (size[i] + size[j])  # overlap * (p + q) must reach it
            ok = (p + q) * (1 + np.minimum(behind[i], behind[j])) >= want
            a, b, want = i[ok], j[ok], want[ok]
            if len(a):
                total = size[a] + size[b]
                odds = np.bitwise_count(odd[a] ^ odd[b]).astype(np.int64)
                near = (total - odds) * (p + q) >= 2 * want
                a, b, want, total, odds = a[near], b[near], want[near], total[near], odds[near]
            if len(a):
                apart = np.abs(spread[a] - spread[b]).sum(axis=1, dtype=np.int64)
                good = (total - apart) * (p + q) >= 2 * want
                good &= (doc[a] != doc[b]) | (line[a] != line[b])
                a, b = a[good], b[good]
                found[b] += 1
                earlier.append(a)
                later.append(b)
                far.append((np.maximum(apart, odds)[good] << 20) // total[good])
        b = np.concatenate(later) if later else np.zeros(0, int)
        a = np.concatenate(earlier) if earlier else np.zeros(0, int)
        apart = np.concatenate(far) if far else np.zeros(0, int)
        o = np.zeros(0, int)
        key = word & ((1 << _KEY_BITS) - 1)
        if nearest is not None:
            o = np.flatnonzero((found > nearest) | (key >> _HASH_BITS >= _SPLIT))  # other pieces may hold more
            if len(b):
                order = np.lexsort((apart, b))
                b, a, apart = b[order], a[order], apart[order]
                close = np.arange(len(b)) - np.searchsorted(b, b) < nearest
                a, b, apart = a[close], b[close], apart[close]
        none, some = np.zeros(len(o), bool), np.zeros(len(a), bool)
        return pa.RecordBatch.from_pydict({
            "doc": pa.array(np.concatenate([doc[b], doc[o]])), "line": pa.array(np.concatenate([line[b], line[o]]), pa.int32()),
            "to_doc": pa.array(np.concatenate([doc[a], doc[o]]), mask=np.concatenate([some, ~none])), "to_line": pa.array(np.concatenate([line[a], line[o]]), pa.int32(), mask=np.concatenate([some, ~none])),
            "word": pa.array(np.concatenate([key[b], key[o]]), mask=np.concatenate([~some, none])), "far": pa.array(np.concatenate([apart, o]), pa.int32(), mask=np.concatenate([some, ~none])),
        })

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[list[np.ndarray]] = []
        rows = 0
        for batch in batches:
            held.append([batch.column(k).to_numpy(zero_copy_only=False) for k in range(6)])
            rows += len(batch)
            if rows < AT_ONCE:
                continue
            now = [np.concatenate(x) for x in zip(*held)]
            cut = int(np.searchsorted(now[0], now[0][-1]))  # the last word may go on
            held, rows = [[x[cut:] for x in now]], len(now[0]) - cut
            if cut:
                yield pairs(*(x[:cut] for x in now))
        if rows:
            yield pairs(*(np.concatenate(x) for x in zip(*held)))

    return run


_PAIR = "doc long, line int, to_doc long, to_line int, word long, far int"


def repeated_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", threshold: tuple[int, int] = THRESHOLD, min_words: int = MIN_WORDS, nearest: int = NEAREST) -> DataFrame:
    """(doc, line) of every line that an earlier one matches, lines counted from 0."""
    spark = docs.sparkSession
    ship(spark)
    texts = docs.select(F.col(id_col).cast("long").alias("doc"), F.col(text_col).cast("string").alias("text")).where("doc is not null")
    classes = spark.sparkContext.broadcast(rarity(docs, text_col))
    lines = settle(texts.mapInArrow(lean(_lines(classes, threshold, min_words)), "doc long, line int, same long, size int, counted long, odd long, first boolean, prefix array<long>"), "lines")

    # equal sets: only those met more than once are gathered
    often = settle(lines.groupBy("same", "size").agg(F.count("*").alias("n")).where("n > 1").drop("n"), "often")
    copies = lines.select("doc", "line", "same", "size").join(small(often, often.count()), ["same", "size"])
    heads = settle(copies.groupBy("same", "size").agg(F.min(F.struct("doc", "line")).alias("head")), "heads")
    exact = lines.select("doc", "line", "same", "size").join(small(heads, heads.count()), ["same", "size"]).where(F.struct("doc", "line") > F.col("head")).select("doc", "line")

    # each set is posted once, under its head, whatever order tasks read documents in; mostly the head's own row has its words
    first = lines.where("first").join(small(heads, heads.count()), ["same", "size"], "left")
    repeated = first.where("head is not null")
    own = repeated.where(F.struct("doc", "line") == F.col("head"))
    lacking = settle(heads.join(own.select("same", "size"), ["same", "size"], "left_anti"), "lacking")
    posted = first.where("head is null").unionByName(own)
    if n := lacking.count():
        posted = posted.unionByName(repeated.join(small(lacking.select("same", "size"), n), ["same", "size"], "left_semi").dropDuplicates(["same", "size"]).withColumns({"doc": F.col("head.doc"), "line": F.col("head.line")}))
    size = F.shiftleft(F.col("size").cast("long"), _SIZE_AT)
    postings = posted.select(F.posexplode("prefix").alias("place", "word"), "doc", "line", "size", "counted", "odd")
    postings = postings.select("word", "doc", "line", size.bitwiseOR(F.col("place").cast("long")).alias("packed"), "counted", "odd")
    role = lambda member, asks: F.lit((member + 2 * asks) << _ROLE_AT).cast("long")
    piece = lambda word, number: word.bitwiseOR(F.shiftleft(F.pmod(number, F.lit(_LINES >> 1)).cast("long"), _KEY_BITS))
    spot = F.xxhash64("doc", "line")

    def candidates(rows: DataFrame, most: int | None) -> DataFrame:
        rows = rows.select("word", "doc", "line", "packed", "counted", "odd")
        return rows.repartition("word").sortWithinPartitions("word").mapInArrow(lean(_candidates(threshold, most)), _PAIR)

    def dealt() -> DataFrame:
        """Every posting may be asked for and asks, in its piece of its word."""
        kind = F.shiftrightunsigned("word", _HASH_BITS)
        pieces = F.ceil(F.pow(F.lit(2.0), (kind + 1) / 8) / PIECE)
        return postings.withColumns({"word": F.when(kind < _SPLIT, F.col("word")).otherwise(piece(F.col("word"), F.pmod(spot, pieces))), "packed": F.col("packed").bitwiseOR(role(1, 1))})

    def dealt_again(rows: DataFrame) -> DataFrame:
        """The postings of a word in pieces; those that ``asks`` marks go to each piece, in blocks."""
        counts = rows.groupBy("word").agg(F.ceil(F.count("*") / SECOND_PIECE).alias("pieces"), F.ceil(F.count_if("asks") / ASKING).alias("blocks"))
        rows = rows.join(small(counts, left), "word").withColumns({"own": F.pmod(spot, F.col("pieces")), "block": F.pmod(F.xxhash64(spot), F.col("blocks"))})
        asked = rows.select("*", F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1)).alias("for")).select("word", "pieces", "doc", "line", "packed", "counted", "odd", F.col("own").alias("at"), "for", role(1, 0).alias("role"))
        asking = rows.where("asks").select("*", F.explode(F.sequence(F.lit(0).cast("long"), F.col("pieces") - 1)).alias("at")).select("word", "pieces", "doc", "line", "packed", "counted", "odd", "at", F.col("block").alias("for"), role(0, 1).alias("role"))
        return asked.unionByName(asking).withColumns({"word": piece(F.col("word"), F.col("for") * F.col("pieces") + F.col("at")), "packed": F.col("packed").bitwiseOR(F.col("role"))})

    def verified(pairs: DataFrame, unlikely: bool = False) -> DataFrame:
        """Lines of settled pairs whose whole sets are similar. Unlikely pairs are met by half of each hash first."""
        to = settle(pairs.select(F.col("to_doc").alias("doc"), F.col("to_line").alias("line")).distinct(), "to")
        ends = pairs.select("doc", "line").unionByName(to).distinct()
        wanted = settle(ends.groupBy("doc").agg(F.collect_list("line").alias("wanted")), "wanted")
        size = wanted.agg(F.sum(F.size("wanted"))).first()[0] or 0
        sets = settle(texts.join(small(wanted, size), "doc").select("doc", "text", "wanted").mapInArrow(lean(_sets), "doc long, line int, words array<long>"), "sets")

        def similar(some: DataFrame, words: Column, spare: int = 0) -> DataFrame:
            n, (p, q) = some.count(), threshold
            to = some.select(F.col("to_doc").alias("doc"), F.col("to_line").alias("line")).distinct()
            earlier = sets.join(small(to, n), ["doc", "line"]).select(F.col("doc").alias("to_doc"), F.col("line").alias("to_line"), words.alias("y"))
            both = sets.select("doc", "line", words.alias("x")).join(small(some, n), ["doc", "line"]).join(earlier, ["to_doc", "to_line"])
            common = F.size(F.array_intersect("x", "y")) + spare
            return both.where(common * q >= p * (F.size("x") + F.size("y") - common)).select("doc", "line", "to_doc", "to_line").distinct()

        if unlikely:  # equal words have equal halves; a spare word makes up for two words of one set with the same half
            half = F.transform("words", lambda x: x.bitwiseAND(F.lit((1 << 31) - 1)).cast("int"))
            pairs = settle(similar(pairs, half, 1), "likely")
        return similar(pairs, F.col("words")).select("doc", "line").distinct()

    # each line tries the one most alike first; the others, and those it hasn't looked at, only if that fails
    some = settle(candidates(dealt(), nearest), "candidates")
    pairs = some.where("to_doc is not null")
    best = settle(pairs.groupBy("doc", "line").agg(F.min(F.struct("far", "to_doc", "to_line")).alias("m")).select("doc", "line", "m.to_doc", "m.to_line"), "best")
    near = settle(verified(best), "near")
    found = small(near, near.count())
    rest = pairs.join(found, ["doc", "line"], "left_anti").select("doc", "line", "to_doc", "to_line")
    open_ = settle(some.where("to_doc is null").select("doc", "line", "word").join(found, ["doc", "line"], "left_anti").distinct(), "open")
    left = open_.count()
    if left:
        words = open_.select(F.col("word").alias("_word")).distinct()
        asked = postings.join(small(words, left), F.col("word") == F.col("_word"), "left_semi").join(small(open_.withColumn("asks", F.lit(True)), left), ["doc", "line", "word"], "left")
        asked = settle(asked.withColumn("asks", F.coalesce("asks", F.lit(False))), "asked")
        rest = rest.unionByName(candidates(dealt_again(asked), None).select("doc", "line", "to_doc", "to_line"))
    rest = settle(rest.distinct().join(best, ["doc", "line", "to_doc", "to_line"], "left_anti"), "rest")
    if not rest.isEmpty():
        near = near.unionByName(verified(rest, unlikely=True))
    return exact.unionByName(near).distinct()


def dedup_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", threshold: tuple[int, int] = THRESHOLD, min_words: int = ANY_WORDS) -> DataFrame:
    """``docs`` with repeated lines taken out of the text, and n_lines, n_removed.

    All rows stay; a text of which no line is left is empty. Null texts stay null
    (no lines); rows with a null id are neither compared nor changed. Rows that
    share an id count as one document: a line taken out of it is taken out of
    each. An empty table gives no rows. Other columns pass through; one named
    n_lines or n_removed is replaced.
    """
    gone = settle(repeated_lines(docs, id_col, text_col, threshold, min_words).groupBy("doc").agg(F.collect_list("line").alias("gone")), "gone")
    rows = gone.agg(F.sum(F.size("gone"))).first()[0] or 0
    key, taken = unused("key", docs), unused("taken", docs)
    out = docs.join(small(gone.select(F.col("doc").alias(key), F.col("gone").alias(taken)), rows), F.col(id_col).cast("long") == F.col(key), "left")
    lines = F.split(F.col(text_col), "\n", -1)
    kept = F.when(F.col(taken).isNull(), F.col(text_col)).otherwise(F.array_join(F.filter(lines, lambda x, i: ~F.array_contains(taken, i)), "\n"))
    out = out.withColumns({"n_lines": F.when(F.col(text_col).isNull(), 0).otherwise(F.size(lines)).cast("long"), "n_removed": F.coalesce(F.size(taken), F.lit(0)).cast("long"), text_col: kept})
    return out.drop(key, taken)
