"""Triangles by sending whole tables of neighbours: written once, read by each group of vertices that has a receiver."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spangraph.schemas import cut

#: Entries of its own tables that a group holds, about.
GROUP_ENTRIES = 4_000_000
#: Entries of a packed piece of a table, about, and of what is compared at once.
PIECE, AT_ONCE = 16_384, 2_000_000
#: Triangles of a batch that goes back to Spark.
BATCH_TRIANGLES = 200_000
#: Bytes of packed pieces that a receiver reads at once, about.
BLOCK = 8 << 20

Batches = Iterator[pa.RecordBatch]


def exchanged_triangles(entries: DataFrame, ranked: bool) -> DataFrame:
    """Coherent triangles a < b < c and their spans lo, hi, each once.

    ``entries`` are the tables (id, nbr, lo, hi), the rows of a vertex together and
    in order of nbr, lo, hi. Every vertex sends its whole table to its neighbours,
    with ``ranked`` to those of higher rank (degree, id) alone; a receiver looks up
    in its own table what it was sent. Tables are packed and written once to the
    folder that executors share; a group of vertices reads those that one of its
    vertices receives, so disk grows with the tables, not with the groups. A triangle
    comes up at each of its corners and is listed at one: the least, with ``ranked``
    that of the middle rank.
    """
    tables = cut(entries.select("id", "nbr", "lo", "hi").mapInArrow(_packer(), "id long, no long, entries long, nbrs long, piece binary"), **{"parquet.block.size": BLOCK})
    groups = max(entries.sparkSession.sparkContext.defaultParallelism, -(-(tables.agg(F.sum("entries")).first()[0] or 0) // GROUP_ENTRIES))
    degrees = cut(tables.groupBy("id").agg(F.sum("nbrs").alias("d"))).inputFiles() if ranked else None
    own = tables.select(F.pmod("id", F.lit(groups)).cast("int").alias("g"), "id", "no", "piece")
    return own.repartitionById(groups, "g").sortWithinPartitions("id", "no").mapInArrow(_receiver(tables.inputFiles(), degrees), "a long, b long, c long, lo long, hi long")


# What runs in workers is nested: it is pickled whole, so executors needn't have this package.


def _packer() -> Callable[[Batches], Batches]:
    names = ["id", "no", "entries", "nbrs", "piece"]

    def run(batches: Batches) -> Batches:
        import zlib

        def thin(a: np.ndarray) -> bytes:
            """Numbers in as few bytes as hold them all, after a base and their width; in none, if all are equal."""
            low = a.min()
            d = (a - low).view(np.uint64)
            most = d.max()
            d = d.astype(np.min_scalar_type(most))
            return np.array([low, d.itemsize if most else 0], np.int64).tobytes() + (d.tobytes() if most else b"")

        def pack(nbr: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> bytes:
            steps = np.diff(nbr, prepend=nbr[:1])
            return zlib.compress(np.array([len(nbr), nbr[0]], np.int64).tobytes() + thin(steps) + thin(lo) + thin(hi - lo), 1)

        out: dict[str, list] = {n: [] for n in names}

        def take() -> pa.RecordBatch:
            got = pa.RecordBatch.from_arrays([pa.array(out[n], pa.binary() if n == "piece" else pa.int64()) for n in names], names)
            for n in names:
                out[n].clear()
            return got

        def rows() -> Iterator[tuple[int, tuple[np.ndarray, ...]]]:
            """Runs of one vertex's entries, no neighbour cut in two; a long table has several."""
            rest = None
            for batch in batches:
                new = [batch.column(k).to_numpy(zero_copy_only=False).astype(np.int64) for k in range(4)]
                cols = new if rest is None else [np.concatenate(p) for p in zip(rest, new)]
                fresh = np.zeros(len(cols[0]), bool)
                for c in cols:
                    fresh[1:] |= c[1:] != c[:-1]
                fresh[:1] = True
                cols = [c[fresh] for c in cols]
                cuts = np.flatnonzero(cols[0][1:] != cols[0][:-1]) + 1
                last = int(cuts[-1]) if len(cuts) else 0
                if len(cols[0]) - last > PIECE_ENTRIES:
                    ends = np.flatnonzero(cols[1][last + 1 :] != cols[1][last:-1]) + 1 + last
                    if len(ends):
                        cuts = np.append(cuts, ends[-1])
                for a, b in zip([0, *cuts[:-1].tolist()], cuts.tolist()):
                    yield int(cols[0][a]), tuple(c[a:b] for c in cols[1:])
                rest = [c[cuts[-1] :] for c in cols] if len(cuts) else cols
            if rest is not None and len(rest[0]):
                yield int(rest[0][0]), tuple(rest[1:])

        at, no = None, 0
        for id, cols in rows():
            at, no = id, no + 1 if id == at else 0
            nbr = cols[0]
            for n, v in zip(names, (id, no, len(nbr), 1 + np.count_nonzero(nbr[1:] != nbr[:-1]), pack(*cols))):
                out[n].append(v)
            if len(out["id"]) >= 200:
                yield take()
        yield take()

    PIECE_ENTRIES = PIECE
    return run


def _receiver(files: list[str], degrees: list[str] | None) -> Callable[[Batches], Batches]:
    ranked, names = degrees is not None, ["a", "b", "c", "lo", "hi"]

    def run(batches: Batches) -> Batches:
        import zlib

        import pyarrow.parquet as pq
        from pyarrow import fs

        def blocks(uris: list[str]) -> Iterator[tuple[pq.ParquetFile, int, np.ndarray]]:
            """The blocks of some files, with their column of ids."""
            for uri in uris:
                store, path = fs.FileSystem.from_uri(uri)
                with store.open_input_file(path) as raw:
                    file = pq.ParquetFile(raw)
                    for k in range(file.num_row_groups):
                        yield file, k, file.read_row_group(k, ["id"], use_threads=False).column(0).to_numpy()

        def thick(data: bytes, at: int, n: int) -> tuple[np.ndarray, int]:
            low, width = np.frombuffer(data, np.int64, 2, at)
            if not width:
                return np.full(n, low), at + 16
            return np.frombuffer(data, f"u{width}", n, at + 16).astype(np.uint64).view(np.int64) + low, at + 16 + int(width) * n

        def unpack(piece: bytes) -> list[np.ndarray]:
            """nbr, lo and hi of a piece."""
            data = zlib.decompress(piece)
            n, first = (int(x) for x in np.frombuffer(data, np.int64, 2))
            cols, at = [], 16
            for _ in range(3):
                col, at = thick(data, at, n)
                cols.append(col)
            cols[0] = np.cumsum(cols[0]) + first
            cols[2] += cols[1]
            return cols

        def layers(keys: np.ndarray) -> Iterator[np.ndarray]:
            """Places of sorted keys, so that none comes twice in a layer: all of them, if no vertex has two spans."""
            start = np.flatnonzero(np.r_[True, keys[1:] != keys[:-1]])
            if len(start) == len(keys):
                yield np.arange(len(keys))
                return
            nth = np.arange(len(keys)) - np.repeat(start, np.diff([*start, len(keys)]))
            for k in range(int(nth.max()) + 1):
                yield np.flatnonzero(nth == k)

        def degree(ids: np.ndarray) -> np.ndarray:
            """How many neighbours each of these sorted vertices has."""
            d = np.zeros(len(ids), np.int64)
            for file, k, there in blocks(degrees):
                place = np.minimum(np.searchsorted(ids, there), len(ids) - 1)
                ours = ids[place] == there
                d[place[ours]] = file.read_row_group(k, ["d"], use_threads=False).column(0).to_numpy()[ours]
            return d

        class Group:
            """The tables of a group's vertices: whom they hear of (by z), and who sends to them (by x)."""

            def __init__(self, own: list[tuple[int, list[np.ndarray]]]) -> None:
                self.ys, y = np.unique(np.repeat([i for i, _ in own], [len(c[0]) for _, c in own]), return_inverse=True)
                nbr, lo, hi = (np.concatenate([c[k] for _, c in own]) for k in range(3))
                own.clear()
                self.zs, z = np.unique(nbr, return_inverse=True)
                y, z = y.astype(np.int64), z.astype(np.int64)
                far = nbr > self.ys[y]
                if ranked:
                    dy, dz = degree(self.ys)[y], degree(self.zs)[z]
                    far = (dz > dy) | (far & (dz == dy))
                    del dy, dz
                del nbr
                near = np.flatnonzero(~far if ranked else far)
                near = near[np.argsort(z[near], kind="stable")]
                self.x_of, self.x_y, self.x_lo, self.x_hi = z[near], y[near], lo[near], hi[near]
                self.z_key, self.z, self.lo, self.hi = (y * len(self.zs) + z)[far], z[far].astype(np.int32), lo[far], hi[far]
                self.at = np.full(len(self.zs), -1, np.int32)
                self.spans = bool((self.z_key[1:] == self.z_key[:-1]).any())
                self.senders = self.zs[np.unique(self.x_of)] if ranked else self.zs

            def sent(self) -> Iterator[tuple[int, list[np.ndarray]]]:
                """The tables that one of these vertices receives, piece by piece."""
                for file, k, ids in blocks(files):
                    here = np.flatnonzero(np.isin(ids, self.senders))
                    if len(here):
                        pieces = file.read_row_group(k, ["piece"], use_threads=False).column(0)
                        for i in here.tolist():
                            yield int(ids[i]), unpack(pieces[i].as_py())

            def meet(self, x: int, nbr: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> Iterator[list[np.ndarray]]:
                """Triangles of x, a receiver y and z, which both tables name."""
                xz = int(np.searchsorted(self.zs, x))
                if xz == len(self.zs) or self.zs[xz] != x:
                    return
                a, b = np.searchsorted(self.x_of, [xz, xz + 1])
                keep = np.arange(len(nbr)) if ranked else np.flatnonzero(nbr > x)
                if a == b or not len(keep):
                    return
                place = np.searchsorted(self.zs, nbr[keep])
                known = place < len(self.zs)
                known[known] = self.zs[place[known]] == nbr[keep[known]]
                keep, place = keep[known], place[known]
                if not len(keep):
                    return
                y = self.x_y[a:b]
                width = len(self.zs)
                begin = np.searchsorted(self.z_key, y * width + (0 if ranked else xz + 1))
                size = np.searchsorted(self.z_key, (y + 1) * width) - begin
                parts = list(layers(place))
                turns = np.flatnonzero(np.r_[True, y[1:] != y[:-1]])  # receivers are taken whole
                sums = np.cumsum(size)
                spans = self.spans or len(parts) > 1 or len(turns) < len(y)
                i = 0
                while i < len(y):
                    limit = (sums[i - 1] if i else 0) + AT_ONCE_ENTRIES
                    j = int(np.searchsorted(sums, limit, "right"))
                    whole = turns[(turns > i) & (turns <= j)]
                    j = len(y) if j >= len(y) else int(whole[-1]) if len(whole) else int(np.append(turns[turns > i], len(y))[0])
                    n = size[i:j]
                    r = np.repeat(np.arange(i, j), n)
                    e = np.arange(len(r)) + np.repeat(begin[i:j] - np.cumsum(n) + n, n)
                    out = []
                    for part in parts:
                        self.at[place[part]] = keep[part]
                        t = self.at[self.z[e]]
                        hit = np.flatnonzero(t >= 0)
                        self.at[place[part]] = -1
                        rr, ee, tt = r[hit], e[hit], t[hit]
                        low = np.maximum(np.maximum(self.x_lo[a + rr], lo[tt]), self.lo[ee])
                        high = np.minimum(np.minimum(self.x_hi[a + rr], hi[tt]), self.hi[ee])
                        ok = np.flatnonzero(low <= high)
                        out.append([self.ys[y[rr[ok]]], np.full(len(ok), x), self.zs[self.z[ee[ok]]], low[ok], high[ok]])
                    found = out[0] if len(out) == 1 else [np.concatenate(c) for c in zip(*out)]
                    if len(found[0]):
                        yield self.once(found, spans)
                    i = j

            def once(self, found: list[np.ndarray], spans: bool) -> list[np.ndarray]:
                """Corners in order; with several spans of a pair, equal rows made one."""
                if ranked:
                    found[:3] = np.sort(np.stack(found[:3]), axis=0)
                if not spans:
                    return found
                order = np.lexsort(found[::-1])
                found = [c[order] for c in found]
                fresh = np.zeros(len(order), bool)
                fresh[0] = True
                for c in found:
                    fresh[1:] |= c[1:] != c[:-1]
                return [c[fresh] for c in found]

        held: list[list[np.ndarray]] = []

        def take() -> pa.RecordBatch:
            got = pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in zip(*held)], names)
            held.clear()
            return got

        own, count = [], 0
        for got in batches:
            for id, piece in zip(got.column(1).to_pylist(), got.column(3).to_pylist()):
                own.append((id, unpack(piece)))
        if not own:
            return
        group = Group(own)
        for id, table in group.sent():
            for found in group.meet(id, *table):
                held.append(found)
                count += len(found[0])
                if count >= BATCH:
                    yield take()
                    count = 0
        if held:
            yield take()

    BATCH, AT_ONCE_ENTRIES = BATCH_TRIANGLES, AT_ONCE
    return run
