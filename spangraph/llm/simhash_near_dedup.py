"""SimHash near-deduplication: BK-trees over fingerprints, by shard.

A fingerprint takes one vote per three-word shingle (words are runs of
anything but ASCII white space, A-Z lower-cased, repeats counted). Rows link
when their fingerprints differ in at most ``radius`` bits.

A single tree of every fingerprint would have to be sent to every task and grow
with the corpus. Instead the bits are cut into ``radius + 1`` blocks, and a
shard holds the fingerprints that agree in one block: two fingerprints within
the radius differ in at most ``radius`` blocks, so they meet in some shard. Each
shard has a BK-tree, and the search follows just the edges whose label is within
the radius of the distance to the node. A shard beyond ``SHARD_SIZE``
fingerprints is dealt into pieces; its trees are then sent to every piece that
must search them, so no task has to hold more than two pieces.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spangraph.llm.common import lean, settle, ship, whole_text
from spangraph.llm.components import components
from spangraph.llm.document_fingerprints import as_hex, block_keys, vote

#: Largest Hamming distance of a link.
RADIUS = 2
#: Most fingerprints of one BK-tree.
SHARD_SIZE = 1 << 15
#: Upper case ASCII letters and ASCII white space, and what they become.
FOLD_FROM = "ABCDEFGHIJKLMNOPQRSTUVWXYZ\t\n\x0b\x0c\r"
FOLD_TO = "abcdefghijklmnopqrstuvwxyz" + " " * 5


class BKTree:
    """Burkhard-Keller tree over 64-bit fingerprints under Hamming distance.

    A child hangs below its parent under the integer distance between the two;
    no parent has two children of one distance.
    """

    def __init__(self) -> None:
        self.value: list[int] = []
        self.children: list[dict[int, int]] = []

    def add(self, x: int) -> None:
        if not self.value:
            self.value.append(x)
            self.children.append({})
            return
        at = 0
        while True:
            d = (self.value[at] ^ x).bit_count()
            if d == 0:
                return
            after = self.children[at].get(d)
            if after is None:
                self.children[at][d] = len(self.value)
                self.value.append(x)
                self.children.append({})
                return
            at = after

    def within(self, x: int, radius: int) -> Iterator[int]:
        """Values at most ``radius`` from x; only edges within the radius are followed."""
        stack = [0] if self.value else []
        while stack:
            at = stack.pop()
            d = (self.value[at] ^ x).bit_count()
            if d <= radius:
                yield self.value[at]
            below = self.children[at]
            if len(below) <= 2 * radius:
                stack.extend(k for label, k in below.items() if d - radius <= label <= d + radius)
            else:
                stack.extend(below[label] for label in range(d - radius, d + radius + 1) if label in below)


def shingle_fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, fingerprint long) of each row; a text without words has fingerprint 0.

    Rows that repeat an id and a text give one row.
    """
    words = F.array_remove(F.split(F.translate(whole_text(text_col), FOLD_FROM, FOLD_TO), " "), "")
    rows = docs.select(F.col(id_col).alias("id"), F.xxhash64(whole_text(text_col)).alias("body"), words.alias("words"))
    n = F.greatest(F.size("words") - 2, F.lit(0))
    triples = F.arrays_zip(F.slice("words", F.lit(1), n).alias("a"), F.slice("words", F.lit(2), n).alias("b"), F.slice("words", F.lit(3), n).alias("c"))
    short = F.array(F.struct(F.array_join("words", " ").alias("a"), F.lit(None).cast("string").alias("b"), F.lit(None).cast("string").alias("c")))
    none = F.expr("cast(array() as array<struct<a:string,b:string,c:string>>)")
    terms = F.when(F.size("words") >= 3, triples).when(F.size("words") > 0, short).otherwise(none)
    rows = rows.select("id", "body", F.explode_outer(terms).alias("t"))
    said = F.concat_ws(" ", "t.a", "t.b", "t.c")
    rows = rows.select("id", "body", F.xxhash64(said).alias("h"), F.when(F.col("t").isNull(), 0).otherwise(1).cast("long").alias("w"))
    return vote(rows, ["id", "body"]).select(F.col("id").alias(id_col), "fingerprint")


def _trees(radius: int):
    """Arrow batches of sorted (table, block, piece, side, fp) -> spanning links of each shard.

    Rows of one piece come together: the members its tree is built of (side 0,
    or 1 for members of an earlier piece that only search it).
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, tree, root = None, BKTree(), {}
        out_a: list[int] = []
        out_b: list[int] = []

        def find(x: int) -> int:
            while root[x] != x:
                root[x] = root[root[x]]
                x = root[x]
            return x

        def flush():
            got = pa.RecordBatch.from_pydict({"a": pa.array(out_a, pa.int64()), "b": pa.array(out_b, pa.int64())})
            out_a.clear()
            out_b.clear()
            return got

        mask = (1 << 64) - 1
        for batch in batches:
            keys = np.stack([batch.column(i).to_numpy(zero_copy_only=False).astype(np.int64) for i in range(3)], axis=1)
            new = np.ones(len(keys), dtype=bool)
            new[1:] = (keys[1:] != keys[:-1]).any(axis=1)
            sides, fps = batch.column(3).to_pylist(), batch.column(4).to_pylist()
            for i, (side, fp) in enumerate(zip(sides, fps)):
                if new[i] and (i or at != tuple(keys[0])):
                    at, tree, root = tuple(keys[i]), BKTree(), {}
                x = fp & mask
                root.setdefault(x, x)
                for y in tree.within(x, radius):
                    p, q = find(x), find(y)
                    if p != q:
                        root[max(p, q)] = min(p, q)
                        out_a.append(x - (1 << 64) if x >> 63 else x)
                        out_b.append(y - (1 << 64) if y >> 63 else y)
                if side == 0:
                    tree.add(x)
            if len(out_a) > 50_000:
                yield flush()
        if out_a:
            yield flush()

    return run


def fingerprint_links(fingerprints: DataFrame, radius: int = RADIUS, shard_size: int = SHARD_SIZE) -> DataFrame:
    """(a, b): links that join what the radius joins, over distinct ``fingerprint``.

    Within a shard only links that join two of its classes are returned, a
    spanning forest, so a large group of copies gives as many links as members.
    """
    ship(fingerprints.sparkSession)
    prints = settle(fingerprints.select("fingerprint").where("fingerprint is not null").distinct(), "prints")
    keyed = prints.select("fingerprint", F.explode(block_keys("fingerprint", radius)).alias("k")).select("fingerprint", "k.table", "k.block")
    sizes = keyed.groupBy("table", "block").agg(F.count("*").alias("n")).where("n > 1")
    keyed = keyed.join(sizes, ["table", "block"])
    pieces = F.ceil(F.col("n") / shard_size).cast("int")
    keyed = keyed.withColumn("own", F.pmod(F.xxhash64("fingerprint"), pieces).cast("int"))
    # a member builds the tree of its own piece and searches those of the later ones
    dealt = keyed.withColumn("piece", F.explode(F.sequence("own", pieces - 1)))
    dealt = dealt.select("table", "block", "piece", F.when(F.col("piece") == F.col("own"), 0).otherwise(1).alias("side"), "fingerprint")
    order = ["table", "block", "piece", "side", "fingerprint"]
    return dealt.repartition("table", "block", "piece").sortWithinPartitions(*order).mapInArrow(lean(_trees(radius)), "a long, b long")


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", radius: int = RADIUS) -> DataFrame:
    """Each row's id, fingerprint (16 hex digits), component_id and kept.

    component_id is the least id reachable by links, the row itself included;
    kept marks the row that has it. Null texts are empty texts; texts without
    words have fingerprint zero and link like any other. Null ids are compared
    like others but never lead a component that has an id. Rows that repeat an
    id and a text give one row. An empty table gives no rows.
    """
    prints = settle(shingle_fingerprints(docs, id_col, text_col), "fingerprints")
    found = components(fingerprint_links(prints, radius), "a", "b", "fingerprint", "class")
    least = prints.groupBy("fingerprint").agg(F.min(id_col).alias("least"))
    led = least.join(found, "fingerprint", "left").withColumn("class", F.coalesce("class", "fingerprint"))
    lead = led.join(led.groupBy("class").agg(F.min("least").alias("component_id")), "class").select("fingerprint", "component_id")
    out = prints.join(lead, "fingerprint")
    return out.select(id_col, as_hex("fingerprint").alias("fingerprint"), "component_id", F.col(id_col).eqNullSafe(F.col("component_id")).alias("kept"))


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", radius: int = RADIUS) -> DataFrame:
    """``docs`` with one row of each near-duplicate group: the one with the least id.

    Rows with a null id can't be told apart and stay.
    """
    gone = near_duplicates(docs, id_col, text_col, radius).where("not kept").select(id_col).where(F.col(id_col).isNotNull())
    return docs.join(gone, id_col, "left_anti")
