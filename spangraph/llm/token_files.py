"""Token-id files of directly addressable codes.

A file holds the ids of whole documents, one after another. Each id is cut into
chunks of ``CHUNK_BITS`` bits. Level 0 has the lowest chunk of every id; a bitmap
beside it says which ids go on, and level 1 has the next chunk of just those, and
so forth. Every ``RANK_STEP`` bits of a bitmap a directory entry counts the ones
before, so the place of an id's next chunk takes one entry and one popcount of at
most ``RANK_STEP`` bits: any token is read without decoding its neighbours.

Layout, little-endian: ``MAGIC``; then per level the chunks (u8), the bitmap
(bit i is bit i % 8 of byte i // 8) and the directory (u32); then document ids
(i64), a byte per document that is 1 if its id is null, and token starts (i64,
one more than documents); then a JSON trailer with sections as [offset, bytes],
its length (u32) and ``MAGIC``.
"""

from __future__ import annotations

import json
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from spangraph.llm import files
from spangraph.llm.common import PARTS, fresh_path, lean, settle, ship
from spangraph.llm.tokens import as_ids, encoder

MAGIC = b"DACTOK01"
CHUNK_BITS = 8
RANK_STEP = 512
#: A file is closed once it has so many tokens.
FILE_TOKENS = 1 << 22
#: Most tasks that read files back.
READ_TASKS = 20_000


def pack_levels(ids: np.ndarray) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(chunks, bitmap bytes, rank directory) of each level."""
    levels, rest = [], ids.astype(np.uint32)
    while True:
        more = (rest >> CHUNK_BITS) != 0
        bits = np.packbits(more, bitorder="little")
        padded = np.zeros(-(-len(bits) // (RANK_STEP // 8)) * (RANK_STEP // 8), np.uint8)
        padded[: len(bits)] = bits
        ones = np.bitwise_count(padded).reshape(-1, RANK_STEP // 8).sum(axis=1, dtype=np.uint32)
        ranks = np.zeros(len(ones) + 1, "<u4")
        np.cumsum(ones, out=ranks[1:])
        levels.append((rest.astype(np.uint8), bits, ranks))
        rest = rest[more] >> CHUNK_BITS
        if not len(rest):
            return levels


def file_bytes(doc_ids: list[int | None], ids: list[bytes]) -> list[bytes]:
    """The parts of a file that holds these documents."""
    starts = np.zeros(len(ids) + 1, "<i8")
    np.cumsum([len(x) // 4 for x in ids], out=starts[1:])
    parts, sections, at = [MAGIC], {}, len(MAGIC)

    def add(name: str, data: bytes) -> None:
        nonlocal at
        sections[name] = [at, len(data)]
        parts.append(data)
        at += len(data)

    levels = pack_levels(as_ids(b"".join(ids)))
    for k, level in enumerate(levels):
        for name, data in zip(("chunks", "bitmap", "ranks"), level):
            add(f"{name}{k}", data.tobytes())
    add("doc_ids", np.array([x or 0 for x in doc_ids], "<i8").tobytes())
    add("null_ids", bytes(x is None for x in doc_ids))
    add("starts", starts.tobytes())
    trailer = json.dumps({"levels": len(levels), "documents": len(ids), "tokens": int(starts[-1]), "sections": sections}).encode()
    return [*parts, trailer, len(trailer).to_bytes(4, "little"), MAGIC]


class TokenFile:
    """A token file, read by ranges: nothing but the trailer is read at first."""

    def __init__(self, uri: str) -> None:
        store, path = files.opened(uri)
        self.file = store.open_input_file(path)
        size = self.file.size()
        tail = self.file.read_at(12, size - 12)
        if tail[4:] != MAGIC:
            raise ValueError(f"{uri} is not a token file")
        length = int.from_bytes(tail[:4], "little")
        said = json.loads(self.file.read_at(length, size - 12 - length))
        self.levels, self.documents, self.tokens, self.sections = said["levels"], said["documents"], said["tokens"], said["sections"]

    def _part(self, name: str, start: int, count: int) -> bytes:
        at, size = self.sections[name]
        return self.file.read_at(max(0, min(count, size - start)), at + start)

    def token(self, i: int) -> int:
        """The id at place i of the file, from a few bytes of each level."""
        if not 0 <= i < self.tokens:
            raise IndexError(i)
        value = shift = 0
        for k in range(self.levels):
            value |= self._part(f"chunks{k}", i, 1)[0] << shift
            block = i // RANK_STEP
            bits = self._part(f"bitmap{k}", block * RANK_STEP // 8, i // 8 - block * RANK_STEP // 8 + 1)
            if not bits[-1] >> (i % 8) & 1:
                break
            below = int.from_bytes(bits, "little") & ((1 << (i - block * RANK_STEP)) - 1)
            i = int.from_bytes(self._part(f"ranks{k}", 4 * block, 4), "little") + below.bit_count()
            shift += CHUNK_BITS
        return value

    def ids(self, start: int = 0, stop: int | None = None) -> np.ndarray:
        """The ids of places start to stop, by whole levels."""
        stop = self.tokens if stop is None else stop
        value, places, lo, hi, shift = np.zeros(stop - start, "<u4"), None, start, stop, 0
        for k in range(self.levels):
            if hi <= lo:
                break
            chunks = np.frombuffer(self._part(f"chunks{k}", lo, hi - lo), np.uint8).astype(np.uint32) << np.uint32(shift)
            if places is None:
                value |= chunks
            else:
                value[places] |= chunks
            block = lo // RANK_STEP
            raw = np.frombuffer(self._part(f"bitmap{k}", block * RANK_STEP // 8, -(-hi // 8) - block * RANK_STEP // 8), np.uint8)
            bits = np.unpackbits(raw, bitorder="little").astype(bool)
            skip = lo - block * RANK_STEP
            before = int.from_bytes(self._part(f"ranks{k}", 4 * block, 4), "little") + int(bits[:skip].sum())
            more = bits[skip : skip + hi - lo]
            places = np.flatnonzero(more) if places is None else places[more]
            lo, hi, shift = before, before + int(more.sum()), shift + CHUNK_BITS
        return value

    def index(self) -> tuple[list[int | None], np.ndarray]:
        """Document ids, and the places where each document starts (one more than documents)."""
        named = np.frombuffer(self._part("doc_ids", 0, 8 * self.documents), "<i8").tolist()
        null = self._part("null_ids", 0, self.documents)
        return [None if n else x for x, n in zip(named, null)], np.frombuffer(self._part("starts", 0, 8 * self.documents + 8), "<i8")


def write(docs: DataFrame, vocabulary: str, end_id: int, folder: str | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Encode every text and write token files in ascending id order.

    Returns a settled table of the files: uri, part, number, documents, tokens,
    base (tokens of all files before). Each text is followed by ``end_id``; a
    null text is an empty one. Null ids come first. Rows that share an id stay
    rows, in no set order. An empty table gives no files.
    """
    ship(docs.sparkSession)
    folder = folder or fresh_path(docs.sparkSession, "token-files")
    final = np.array([end_id], "<u4").tobytes()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part, number, encode = TaskContext.get().partitionId(), 0, encoder(vocabulary).encode
        doc_ids: list[int | None] = []
        ids: list[bytes] = []
        held = 0

        def close() -> pa.RecordBatch:
            uri = f"{folder}/part-{part:06d}-{number:06d}.dac"
            files.put(uri, file_bytes(doc_ids, ids))
            return pa.RecordBatch.from_pydict({"uri": [uri], "part": pa.array([part], pa.int64()), "number": pa.array([number], pa.int64()), "documents": pa.array([len(ids)], pa.int64()), "tokens": pa.array([held], pa.int64())})

        for batch in batches:
            for doc_id, got in zip(batch.column(0).to_pylist(), encode(batch.column(1).to_pylist())):
                doc_ids.append(doc_id)
                ids.append(got + final)
                held += len(ids[-1]) // 4
                if held >= FILE_TOKENS:
                    yield close()
                    doc_ids, ids, held, number = [], [], 0, number + 1
        if ids:
            yield close()

    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text"))
    dealt = rows.repartitionByRange("id").sortWithinPartitions("id")
    made = settle(dealt.mapInArrow(lean(run, vocabulary=True), "uri string, part long, number long, documents long, tokens long"), "token-manifest")
    # a task's files hold what the tasks before it end with, and these go by the PARTS
    run_of = F.floor(F.col("part") / PARTS)
    up_to = lambda order, *by: Window.partitionBy(*by).orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    runs = made.groupBy(run_of.alias("run")).agg(F.sum("tokens").alias("n"))
    runs = runs.select("run", F.coalesce(F.sum("n").over(up_to(["run"])), F.lit(0)).alias("ahead"))
    inside = made.withColumn("run", run_of).withColumn("base", F.coalesce(F.sum("tokens").over(up_to(["part", "number"], "run")), F.lit(0)))
    return settle(inside.join(runs, "run").select(*made.columns, (F.col("base") + F.col("ahead")).cast("long").alias("base")), "token-files")


def read(manifest: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """(id, start, n_tokens, ids_crc32) of each document, from the files themselves."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for uri, base in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                file = TokenFile(uri)
                named, starts = file.index()
                ids = file.ids()
                crcs = [zlib.crc32(ids[a:b].tobytes()) for a, b in zip(starts[:-1].tolist(), starts[1:].tolist())]
                yield pa.RecordBatch.from_pydict({"id": pa.array(named, pa.int64()), "start": pa.array(starts[:-1] + base, pa.int64()), "n_tokens": pa.array(np.diff(starts), pa.int64()), "ids_crc32": pa.array(crcs, pa.int64())})

    # the table of files is small, so Spark would leave it to one task, which then decodes them all
    spread = manifest.select("uri", "base").repartition(min(READ_TASKS, max(1, manifest.count())))
    return spread.mapInArrow(lean(run), "id long, start long, n_tokens long, ids_crc32 long").withColumnRenamed("id", id_col)


def token_at(spark: SparkSession, manifest: DataFrame, places: DataFrame) -> DataFrame:
    """(place, token) for global token places (long column ``place``), by random access.

    Places are joined to files by range; places outside the corpus are left out.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        file, name = None, None
        for batch in batches:
            got = []
            for uri, at in zip(batch.column("uri").to_pylist(), batch.column("at").to_pylist()):
                if uri != name:
                    file, name = TokenFile(uri), uri
                got.append(file.token(at))
            yield pa.RecordBatch.from_pydict({"place": batch.column("place"), "token": pa.array(got, pa.int64())})

    found = places.join(manifest, (F.col("place") >= F.col("base")) & (F.col("place") < F.col("base") + F.col("tokens")))
    sorted_ = found.select("uri", (F.col("place") - F.col("base")).alias("at"), "place").repartition("uri").sortWithinPartitions("uri", "at")
    return sorted_.mapInArrow(lean(run), "place long, token long")
