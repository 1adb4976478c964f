"""Quality by nearest-neighbour voting in a latent semantic space.

A text has three families of terms, folded by hash: pairs of neighbouring bytes
of its UTF-8 form; triples of neighbouring byte classes (upper, lower, digit,
each sign by itself), which look alike in all languages; and words that repeat
the word before them. None needs a word list. Log counts, weighted by inverse
document frequency and brought to one length per family, are projected onto the
leading ``RANK`` singular vectors of the labelled texts. The labelled vectors are broadcast; every document's cosine
with each of them is computed exactly, block by block, and the ``NEIGHBOURS``
closest vote with their similarity.

At most ``MOST_LABELLED`` labelled rows are used, those with the least hash of
their id; that bounds the broadcast. Rows whose crc32(id as text) mod 3 is
``HELD_OUT`` are never learned from.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from itertools import islice
from operator import eq

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from spangraph.llm.common import lean, ship

#: Terms of each family, and the family's weight.
PAIRS, SHAPES, REPEATS = 1024, 1024, 1
WEIGHTS = (0.5, 1.0, 1.0)
TERMS = PAIRS + SHAPES + REPEATS
RANK = 48
NEIGHBOURS = 25
MOST_LABELLED = 6000
HELD_OUT = 1
#: Bytes of text, and texts, that are counted at once.
CHUNK, ROWS = 1 << 20, 256
#: Byte classes: signs stand for themselves, letters and digits for their kind.
_CLASS = np.arange(256, dtype=np.int32) % 64
_CLASS[48:58], _CLASS[65:91], _CLASS[97:123], _CLASS[128:] = 1, 2, 3, 4
#: Which term each pair of bytes, and each triple of classes, is.
_PAIR = np.random.default_rng(11).integers(0, PAIRS, 1 << 16, dtype=np.int32)
_SHAPE = np.random.default_rng(12).integers(PAIRS, PAIRS + SHAPES, 1 << 18, dtype=np.int32)


def held_out(id_col: str = "doc_id") -> Column:
    """True for rows that are kept from learning."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string")) % 3 == HELD_OUT, F.lit(False))


def _term_counts(texts: pa.Array) -> Iterator[np.ndarray]:
    """Log term counts of the texts, whole, in order; null texts are empty."""
    at, n = 0, len(texts)
    while at < n:
        raw: list[bytes] = []
        held = 0
        while at < n and len(raw) < ROWS and held < CHUNK:
            raw.append((texts[at].as_py() or "").encode())
            held += len(raw[-1])
            at += 1
        sizes = np.array([len(x) for x in raw])
        data = np.frombuffer(b"".join(raw), np.uint8).astype(np.int32)
        row = np.repeat(np.arange(len(raw), dtype=np.int32), sizes)
        counts = np.zeros((len(raw), TERMS), np.float32)
        if len(data) > 2:
            kind, base = _CLASS[data], row * np.int32(TERMS)
            pairs = (_PAIR[data[:-1] << 8 | data[1:]] + base[:-1])[row[1:] == row[:-1]]
            shapes = (_SHAPE[kind[:-2] << 12 | kind[1:-1] << 6 | kind[2:]] + base[:-2])[row[2:] == row[:-2]]
            counts += np.bincount(pairs, minlength=counts.size).reshape(counts.shape)
            counts += np.bincount(shapes, minlength=counts.size).reshape(counts.shape)
        for k, text in enumerate(raw):
            words = text.split()
            counts[k, -1] = sum(map(eq, words, islice(words, 1, None)))
        yield np.log1p(counts)


def weighted(counts: np.ndarray, idf: np.ndarray) -> np.ndarray:
    """Term vectors: families brought to their weights, repeats to their share of the pairs' length."""
    x = counts * idf
    pairs, shapes = x[:, :PAIRS], x[:, PAIRS : PAIRS + SHAPES]
    again = counts[:, PAIRS + SHAPES :] / np.maximum(np.log1p(np.expm1(counts[:, :PAIRS]).sum(axis=1, keepdims=True)), 1)
    return _unit(np.concatenate([_unit(pairs) * np.float32(WEIGHTS[0]), _unit(shapes) * np.float32(WEIGHTS[1]), again * np.float32(WEIGHTS[2])], axis=1))


def _unit(x: np.ndarray) -> np.ndarray:
    n = np.linalg.norm(x, axis=1, keepdims=True)
    return x / np.where(n > 0, n, 1)


@dataclass
class Neighbours:
    """The labelled vectors and the way into their space."""

    idf: np.ndarray
    axes: np.ndarray
    vectors: np.ndarray
    labels: np.ndarray
    prior: float
    k: int

    def scores(self, counts: np.ndarray) -> np.ndarray:
        """Share of label 1 among the nearest, weighted by similarity; the prior where none is similar."""
        x = _unit(weighted(counts, self.idf) @ self.axes)
        if not len(self.labels):
            return np.full(len(x), self.prior)
        near = x @ self.vectors.T
        k = min(self.k, len(self.labels))
        best = np.argpartition(near, len(self.labels) - k, axis=1)[:, -k:]
        w = np.maximum(np.take_along_axis(near, best, axis=1), 0).astype(np.float64)
        total = w.sum(axis=1)
        said = (w * self.labels[best]).sum(axis=1)
        return np.where(total > 0, np.clip(said / np.where(total > 0, total, 1), 0, 1), self.prior)


def learn(counts: np.ndarray, labels: np.ndarray, rank: int = RANK, k: int = NEIGHBOURS) -> Neighbours:
    """Neighbours from the log term counts of labelled texts (a randomised SVD with power steps)."""
    n = len(labels)
    if not n:
        return Neighbours(np.ones(TERMS, np.float32), np.zeros((TERMS, 1), np.float32), np.zeros((0, 1), np.float32), labels, 0.5, k)
    idf = np.log((1 + n) / (1 + (counts > 0).sum(axis=0))).astype(np.float32) + np.float32(1)
    x = weighted(counts, idf)
    wide = min(rank + 16, n, TERMS)
    q = np.linalg.qr(x @ np.random.default_rng(3).standard_normal((TERMS, wide)).astype(np.float32))[0]
    for _ in range(4):
        q = np.linalg.qr(x @ np.linalg.qr(x.T @ q)[0])[0]
    axes = np.linalg.svd(q.T @ x, full_matrices=False)[2][:rank].T.astype(np.float32)
    return Neighbours(idf, axes, _unit(x @ axes), labels.astype(np.float64), float(labels.mean()), k)


def labelled_sample(labels: DataFrame, most: int = MOST_LABELLED, id_col: str = "doc_id", label_col: str = "quality") -> DataFrame:
    """(id, label) of rows to learn from: not held out, label known and not contradicted."""
    rows = labels.select(F.col(id_col).alias("id"), F.col(label_col).cast("int").alias("label")).where(F.col("id").isNotNull() & F.col("label").isNotNull())
    rows = rows.groupBy("id").agg(F.min("label").alias("label"), F.max("label").alias("other")).where("label = other").drop("other")
    return rows.where(~held_out("id")).orderBy(F.xxhash64("id"), "id").limit(most)


def train(docs: DataFrame, labels: DataFrame, most: int = MOST_LABELLED, id_col: str = "doc_id", text_col: str = "text") -> Neighbours:
    """Learn from the labelled sample; the driver gets ``most`` rows of term counts at most."""
    ship(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at = 0
            for counts in _term_counts(batch.column(2)):
                part = batch.slice(at, len(counts))
                lists = pa.ListArray.from_arrays(pa.array(np.arange(len(counts) + 1) * TERMS, pa.int32()), pa.array(counts.ravel()))
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), lists], ["id", "label", "v"])
                at += len(counts)

    sample = labelled_sample(labels, most)
    texts = docs.select(F.col(id_col).alias("id"), F.col(text_col).cast("string").alias("text")).join(F.broadcast(sample), "id").groupBy("id").agg(F.first("label").alias("label"), F.max("text").alias("text"))
    got = texts.mapInArrow(lean(run), "id long, label int, v array<float>").toArrow()
    order = np.argsort(got.column("id").to_numpy(), kind="stable")
    values = got.column("v").combine_chunks()
    counts = (values.flatten().to_numpy(zero_copy_only=False) if len(got) else np.zeros(0, np.float32)).reshape(-1, TERMS)
    return learn(counts[order], got.column("label").to_numpy()[order])


def score(docs: DataFrame, model: Neighbours, text_col: str = "text", name: str = "score") -> DataFrame:
    """``docs`` with column ``name`` (0 to 1, higher: label 1 likelier) of every whole text.

    Null and empty texts get the share of label 1 among the labelled rows. All
    rows and columns stay; a column of that name is replaced.
    """
    ship(docs.sparkSession)
    sent = docs.sparkSession.sparkContext.broadcast(model)
    docs = docs.drop(name)
    schema = T.StructType([*docs.schema.fields, T.StructField(name, T.DoubleType())])
    place = docs.columns.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = sent.value
        for batch in batches:
            at = 0
            for counts in _term_counts(batch.column(place)):
                part = batch.slice(at, len(counts))
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(model.scores(counts), pa.float64())], [*part.schema.names, name])
                at += len(counts)

    return docs.mapInArrow(lean(run), schema)


def classified(docs: DataFrame, labels: DataFrame, most: int = MOST_LABELLED, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, held_out, score, predicted) of every row.

    Rows with a null id are scored like others. Rows that repeat an id are scored
    each; the text that sorts last is learned from. Of labelled vectors that are
    equally near, any may be among the neighbours that vote. Without labelled rows every score is
    0.5. An empty table gives no rows.
    """
    rows = docs.select(F.col(id_col).cast("long").alias(id_col), F.col(text_col).cast("string").alias(text_col))
    scored = score(rows, train(docs, labels, most, id_col, text_col), text_col)
    return scored.select(id_col, held_out(id_col).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
