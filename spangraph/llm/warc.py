"""WARC archives as a Spark data source, written and read.

``spark.read.format("warc").load(folder)`` plans one partition per group of
files, ``df.write.format("warc").mode("append").save(folder)`` writes rolled
files of one gzip member per record. Members carry the skip-lengths extra field
of the WARC standard, so a reader that doesn't want a record's payload
decompresses its headers alone and goes to the next member; files of other
writers, without that field, are read through.

Filters on record_type and on header columns (record_id, target_uri, refers_to,
payload_digest) are applied to the parsed headers, before any payload is decoded.
"""

from __future__ import annotations

import base64
import json
import struct
import uuid
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceArrowWriter, DataSourceReader, EqualTo, Filter, In, InputPartition, IsNotNull, IsNull, WriterCommitMessage

from spangraph.llm import files
from spangraph.llm.common import fresh_path, settle, ship

SCHEMA = "record_type string, record_id string, target_uri string, warc_date string, refers_to string, payload_digest string, payload_bytes long, payload binary"
WRITE_SCHEMA = "record_type string, record_id string, target_uri string, refers_to string, payload_digest string, payload_bytes long, payload binary"
#: A file is closed once it holds so many compressed bytes.
FILE_BYTES = 64 << 20
#: Bytes of files that one partition reads.
PARTITION_BYTES = 128 << 20
#: Payloads from this size on are stored once.
REVISIT_BYTES = 1000
#: Fixed values of the WARC 1.1 format.
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
HTTP = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n\r\n"
DATE = "1970-01-01T00:00:00Z"
_MANIFEST = "_manifest.json"
_HEADERS = {"record_type": "warc-type", "record_id": "warc-record-id", "target_uri": "warc-target-uri", "warc_date": "warc-date", "refers_to": "warc-refers-to"}


def member(data: bytes, level: int = 6) -> bytes:
    """A gzip member with its own compressed and raw length in the extra field."""
    z = zlib.compressobj(level, zlib.DEFLATED, -15)
    body = z.compress(data) + z.flush()
    total = 10 + 2 + 12 + len(body) + 8
    extra = b"sl" + struct.pack("<HII", 8, total & 0xFFFFFFFF, len(data) & 0xFFFFFFFF)
    return b"\x1f\x8b\x08\x04\0\0\0\0\0\xff" + struct.pack("<H", len(extra)) + extra + body + struct.pack("<II", zlib.crc32(data), len(data) & 0xFFFFFFFF)


def _value(x: object) -> str:
    return str(x).replace("\r", "%0D").replace("\n", "%0A")


def record(record_type: str, record_id: str, uri: str | None, refers_to: str | None, digest: str, size: int, payload: bytes | None) -> bytes:
    """One WARC record, uncompressed. A revisit has no payload."""
    block = HTTP + (payload or b"" if record_type != "revisit" else b"")
    head = ["WARC/1.1", f"WARC-Type: {record_type}", f"WARC-Record-ID: <{_value(record_id)}>", f"WARC-Date: {DATE}"]
    if uri is not None:
        head.append(f"WARC-Target-URI: {_value(uri)}")
    if record_type == "revisit":
        head += [f"WARC-Profile: {PROFILE}", f"WARC-Refers-To: <{_value(refers_to)}>"]
    head += [f"WARC-Payload-Digest: sha1:{base64.b32encode(bytes.fromhex(digest)).decode()}", f"X-Payload-Length: {size}", "Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def parse_head(data: bytes) -> tuple[dict[str, str], int] | None:
    """(headers by lower-case name, where the block begins), or None if more bytes are needed."""
    end = data.find(b"\r\n\r\n")
    if end < 0:
        return None
    lines = data[:end].decode("utf-8", "replace").split("\r\n")
    headers: dict[str, str] = {}
    for line in lines[1:]:
        name, colon, value = line.partition(":")
        if colon:
            headers[name.strip().lower()] = value.strip()
    return headers, end + 4


class _Window:
    """Reads a file forward in pieces, from any place on."""

    def __init__(self, file, size: int, step: int = 1 << 20) -> None:
        self.file, self.size, self.step, self.at, self.data = file, size, step, 0, b""

    def get(self, start: int, count: int) -> bytes:
        stop = min(self.size, start + count)
        if start < self.at or stop > self.at + len(self.data):
            self.data = self.file.read_at(min(self.size - start, max(count, self.step)), start)
            self.at = start
        return self.data[start - self.at : stop - self.at]


def records(file, size: int, wanted, payloads: bool) -> Iterator[tuple[dict[str, str], bytes | None]]:
    """(headers, block) of the wanted records; block is None unless payloads are read.

    Headers are parsed from the first decompressed bytes and shown to ``wanted``;
    the rest of a record is decompressed only if it is both wanted and asked for.
    """
    see, at = _Window(file, size), 0
    while at < size:
        start = see.get(at, 64)
        if start[:2] != b"\x1f\x8b":
            raise ValueError(f"no gzip member at byte {at}")
        skip = None
        if start[3] & 4 and start[12:14] == b"sl":
            skip = struct.unpack("<I", start[16:20])[0]
        z, got, place, step = zlib.decompressobj(31), b"", at, 4096
        head = None
        while head is None and not z.eof and place < size:
            piece = see.get(place, step)
            got += z.decompress(piece, 0 if skip is None else 8192)
            place += len(piece)
            while z.unconsumed_tail and head is None:
                head = parse_head(got)
                if head is None:
                    got += z.decompress(z.unconsumed_tail, 8192)
            head = head or parse_head(got)
            if skip is not None and head is None and place >= at + skip:
                break
        if head is None:
            raise ValueError(f"no record header at byte {at}")
        take = wanted(head[0])
        if skip is None or (take and payloads):
            parts = [got]
            while not z.eof and (z.unconsumed_tail or place < size):
                piece = z.unconsumed_tail
                if not piece:
                    piece = see.get(place, 1 << 16)
                    place += len(piece)
                parts.append(z.decompress(piece))
            got = b"".join(parts)
            at = place - len(z.unused_data)
        else:
            at += skip
        if take:
            length = int(head[0].get("content-length", 0))
            yield head[0], got[head[1] : head[1] + length] if payloads else None


@dataclass
class _Files(InputPartition):
    uris: tuple[str, ...]


class _Reader(DataSourceReader):
    def __init__(self, schema, options: dict[str, str]) -> None:
        self.names = [f.name for f in schema.fields]
        self.folder = options["path"]
        self.tests: list[tuple[str, str, tuple]] = []

    def pushFilters(self, filters: list[Filter]):
        """Keep tests on headers; give Spark back the rest."""
        for f in filters:
            name = f.attribute[0] if getattr(f, "attribute", None) else None
            if name in _HEADERS or name == "payload_digest":
                if isinstance(f, EqualTo):
                    self.tests.append((name, "in", (f.value,)))
                    continue
                if isinstance(f, In):
                    self.tests.append((name, "in", tuple(f.value)))
                    continue
                if isinstance(f, (IsNull, IsNotNull)):
                    self.tests.append((name, "null", (isinstance(f, IsNull),)))
                    continue
            yield f

    def partitions(self) -> list[_Files]:
        found = listed(self.folder)
        groups, now, held = [], [], 0
        for uri, size in found:
            if now and held + size > PARTITION_BYTES:
                groups.append(_Files(tuple(now)))
                now, held = [], 0
            now.append(uri)
            held += size
        if now:
            groups.append(_Files(tuple(now)))
        return groups or [_Files(())]

    def read(self, partition: _Files) -> Iterator[pa.RecordBatch]:
        names, tests = self.names, self.tests

        def wanted(headers: dict[str, str]) -> bool:
            for name, kind, values in tests:
                x = field(headers, name)
                if kind == "in" and x not in values or kind == "null" and (x is None) != values[0]:
                    return False
            return True

        kinds = {"payload_bytes": pa.int64(), "payload": pa.binary()}
        rows: list[tuple] = []
        held = 0

        def batch() -> pa.RecordBatch:
            columns = list(zip(*rows)) or [()] * len(names)
            return pa.RecordBatch.from_arrays([pa.array(list(c), kinds.get(n, pa.string())) for n, c in zip(names, columns)], names)

        for uri in partition.uris:
            store, path = files.opened(uri)
            with store.open_input_file(path) as file:
                for headers, block in records(file, file.size(), wanted, "payload" in names):
                    payload = None
                    if block is not None and headers.get("warc-type") != "revisit":
                        payload = block.partition(b"\r\n\r\n")[2] if "application/http" in headers.get("content-type", "") else block
                    rows.append(tuple(payload if n == "payload" else field(headers, n) for n in names))
                    held += len(payload or b"")
                    if len(rows) >= 2000 or held > 16 << 20:
                        yield batch()
                        rows.clear()
                        held = 0
        if rows:
            yield batch()


def field(headers: dict[str, str], name: str):
    """A column's value out of a record's headers."""
    if name == "payload_bytes":
        said = headers.get("x-payload-length")
        return int(said) if said is not None else None
    if name == "payload_digest":
        said = headers.get("warc-payload-digest")
        if said is None:
            return None
        said = said.removeprefix("sha1:")
        return base64.b32decode(said).hex() if len(said) == 32 else said.lower()
    said = headers.get(_HEADERS.get(name, ""))
    return said.strip("<>") if said is not None and name in ("record_id", "refers_to") else said


def listed(folder: str) -> list[tuple[str, int]]:
    """(uri, bytes) of a folder's archives: those its manifests name, or all there are."""
    from pyarrow import fs

    store, path = files.opened(folder)
    scheme = folder[: len(folder) - len(path)] if folder.endswith(path) else ""
    if store.get_file_info(path).type == fs.FileType.File:
        return [(folder, store.get_file_info(path).size)]
    there = {x.path: x.size for x in store.get_file_info(fs.FileSelector(path, recursive=True)) if x.type == fs.FileType.File}
    manifests = [p for p in there if p.endswith(_MANIFEST)]
    named = {name for p in manifests for name in json.loads(store.open_input_stream(p).read())}
    return sorted((scheme + p, n) for p, n in there.items() if p.endswith((".warc.gz", ".warc")) and (not manifests or p.rsplit("/", 1)[1] in named))


@dataclass
class _Written(WriterCommitMessage):
    names: tuple[str, ...]


class _Writer(DataSourceArrowWriter):
    """Tasks write files of their own; the commit names those that count."""

    def __init__(self, options: dict[str, str]) -> None:
        self.folder = options["path"]
        self.level = int(options.get("compression_level", "6"))

    def write(self, iterator: Iterator[pa.RecordBatch]) -> _Written:
        names: list[str] = []
        parts: list[bytes] = []
        held = 0

        def close() -> None:
            nonlocal held
            names.append(f"{uuid.uuid4().hex}.warc.gz")
            files.put(f"{self.folder}/{names[-1]}", parts)
            parts.clear()
            held = 0

        for batch in iterator:
            for row in batch.to_pylist():
                parts.append(member(record(row["record_type"], row["record_id"], row["target_uri"], row["refers_to"], row["payload_digest"], row["payload_bytes"], row["payload"]), self.level))
                held += len(parts[-1])
                if held >= FILE_BYTES:
                    close()
        if parts:
            close()
        return _Written(tuple(names))

    def commit(self, messages) -> None:
        files.put(f"{self.folder}/{uuid.uuid4().hex}{_MANIFEST}", [json.dumps([n for m in messages if m for n in m.names]).encode()])

    def abort(self, messages) -> None:
        pass  # files without a manifest aren't read


class WarcDataSource(DataSource):
    """Format "warc"."""

    @classmethod
    def name(cls) -> str:
        return "warc"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> _Reader:
        return _Reader(schema, self.options)

    def writer(self, schema, overwrite: bool) -> _Writer:
        return _Writer(self.options)


def register(spark: SparkSession) -> None:
    """Make format "warc" known to a session."""
    ship(spark)
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(WarcDataSource)


def revisits(pages: DataFrame, least: int = REVISIT_BYTES) -> DataFrame:
    """(page_id, digest, size, refers_to) of each payload, of ``least`` bytes or more, that a larger page_id holds too.

    ``pages`` has page_id, digest and size; rows that share an id may hold several payloads.
    """
    large = pages.where((F.col("size") >= least) & F.col("page_id").isNotNull()).select("page_id", "digest", "size")
    held = large.groupBy("digest", "size").agg(F.max("page_id").alias("refers_to"), F.count("*").alias("n")).where("n > 1")
    return large.join(held.drop("n"), ["digest", "size"]).where("page_id <> refers_to").select("page_id", "digest", "size", "refers_to").distinct()


def write_pages(pages: DataFrame, folder: str, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> None:
    """Archive pages: a response per payload, revisits for its other copies.

    Null html is an empty payload. Rows with a null id, and rows that share an
    id, are records of their own; a null id is written as an empty one. An empty
    table writes no records. Other columns are ignored.
    """
    spark = pages.sparkSession
    register(spark)
    html = F.encode(F.coalesce(F.col(html_col).cast("string"), F.lit("")), "UTF-8")
    rows = pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).cast("string").alias("target_uri"), html.alias("payload"))
    rows = rows.withColumns({"digest": F.sha1("payload"), "size": F.octet_length("payload").cast("long")})
    seen = settle(revisits(rows), "revisits")
    out = rows.join(seen, ["page_id", "digest", "size"], "left")
    urn = lambda c: F.concat(F.lit("urn:page:"), F.coalesce(F.col(c).cast("string"), F.lit("")))
    again = F.col("refers_to").isNotNull()
    out.select(
        F.when(again, "revisit").otherwise("response").alias("record_type"), urn("page_id").alias("record_id"), "target_uri",
        F.when(again, urn("refers_to")).alias("refers_to"), F.col("digest").alias("payload_digest"), F.col("size").alias("payload_bytes"),
        F.when(~again, F.col("payload")).alias("payload"),
    ).write.format("warc").mode("append").save(folder)


def read_archive(spark: SparkSession, folder: str, payload: bool = True) -> DataFrame:
    """Records of a folder; without payload, only headers are decompressed."""
    register(spark)
    schema = SCHEMA if payload else SCHEMA.removesuffix(", payload binary")
    return spark.read.format("warc").schema(schema).load(folder)


def round_trip(pages: DataFrame, folder: str | None = None) -> DataFrame:
    """Write pages to an archive, read it back, and describe what was read.

    Sizes and digests of responses are worked out from the payloads read;
    those of revisits are what their headers say.
    """
    folder = folder or fresh_path(pages.sparkSession, "warc")
    write_pages(pages, folder)
    back = read_archive(pages.sparkSession, folder)
    ids = lambda c: F.expr(f"try_cast(nullif(substring({c}, length('urn:page:') + 1), '') as bigint)")
    own = F.col("record_type") == "response"
    return back.select(
        ids("record_id").alias("page_id"),
        F.when(own, F.octet_length("payload")).otherwise(F.col("payload_bytes")).cast("long").alias("payload_bytes"),
        F.when(own, F.sha1("payload")).otherwise(F.col("payload_digest")).alias("payload_digest"),
        "record_type", ids("refers_to").alias("refers_to"),
    )
