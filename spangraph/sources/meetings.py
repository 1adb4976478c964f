"""Who met whom, group of users by group: pairs are made where they end, so none is shuffled."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

TABLES = "id long, s long, f long, nbrs array<struct<nbr:bigint,s:bigint,f:bigint>>"
#: Schemas by what is asked for: pairs, spans of users from first to last meeting, or these with the sorted table of all whom a user met.
SCHEMAS = {"edges": "src long, dst long, s long, f long", "vertices": "id long, s long, f long", "tables": TABLES}
#: Groups of users, at least.
GROUPS = 12
#: Pairs of a batch that goes back to Spark.
BATCH_PAIRS = 250_000

Batches = Iterator[pa.RecordBatch]


def meetings(seen: DataFrame, keys: list[str], what: str) -> DataFrame:
    """Users u who meet in a cell of ``keys``, and the first and last tick d at which two did.

    ``seen`` holds (u, d) and the keys; of two users' ticks the one of the lesser
    user counts. A cell's list of users is sent once to every group of users that
    has one of them, packed; a group then makes the pairs of each of its users in
    turn, so what is shuffled grows with the events, not with their pairs. A
    worker holds the lists that its group was sent, at worst all events.
    """
    groups = max(GROUPS, seen.sparkSession.sparkContext.defaultParallelism)
    full = seen.where(" and ".join(f"{k} is not null" for k in ["u", *keys]))
    cells = full.groupBy(*keys).agg(F.collect_list(F.struct(F.col("u").cast("long").alias("u"), F.col("d").cast("long").alias("d"))).alias("in")).where(F.size("in") > 1)
    lists = cells.select(F.col("in.u").alias("u"), F.col("in.d").alias("d")).mapInArrow(_packer(groups), "g int, cell binary")
    return lists.repartitionById(groups, "g").sortWithinPartitions("g").mapInArrow(_maker(groups, what, pa.schema(_arrow(what))), SCHEMAS[what])


def _arrow(what: str) -> list[tuple[str, pa.DataType]]:
    row = pa.struct([("nbr", pa.int64()), ("s", pa.int64()), ("f", pa.int64())])
    return [(n, pa.list_(row) if n == "nbrs" else pa.int64()) for n in (c.split()[0] for c in {"tables": "id, s, f, nbrs"}.get(what, SCHEMAS[what]).split(", "))]


# What runs in workers is nested: it is pickled whole, so executors needn't have this package.


def _packer(groups: int) -> Callable[[Batches], Batches]:
    def run(batches: Batches) -> Batches:
        import zlib

        def thin(a: np.ndarray) -> bytes:
            """Base, width and differences from one to the next in as few bytes as hold them all."""
            d = np.diff(a).view(np.uint64)
            d = d.astype(np.min_scalar_type(d.max(initial=np.uint64(0))))
            return np.array([a[0], d.itemsize], np.int64).tobytes() + d.tobytes()

        for batch in batches:
            out: tuple[list, list] = ([], [])
            for k in range(batch.num_rows):
                u, d = (batch.column(c)[k].values.to_numpy(zero_copy_only=False) for c in (0, 1))
                order = np.lexsort((d, u))
                u, d = u[order], d[order]
                fresh = np.r_[True, (u[1:] != u[:-1]) | (d[1:] != d[:-1])]
                u, d = u[fresh], d[fresh]
                if u[0] == u[-1]:
                    continue
                cell = zlib.compress(np.int64(len(u)).tobytes() + thin(u) + thin(d), 1)
                for g in np.unique(np.mod(u, groups)).tolist():
                    out[0].append(g)
                    out[1].append(cell)
            yield pa.RecordBatch.from_arrays([pa.array(out[0], pa.int32()), pa.array(out[1], pa.binary())], ["g", "cell"])

    return run


def _maker(groups: int, what: str, schema: pa.Schema) -> Callable[[Batches], Batches]:
    def run(batches: Batches) -> Batches:
        import zlib

        def thick(data: bytes, at: int, n: int) -> tuple[np.ndarray, int]:
            base, width = np.frombuffer(data, np.int64, 2, at)
            d = np.frombuffer(data, f"u{width}", n - 1, at + 16).astype(np.uint64).view(np.int64)
            return np.cumsum(np.concatenate(([base], d))), at + 16 + int(width) * (n - 1)

        def pairs(g: int, cells: list[bytes]) -> Iterator[tuple[int, np.ndarray, np.ndarray, np.ndarray]]:
            """Each user of the group with whom it met, and when first and last."""
            us, ds, sizes = [], [], []
            while cells:
                data = zlib.decompress(cells.pop())
                n = int(np.frombuffer(data, np.int64, 1)[0])
                u, at = thick(data, 8, n)
                us.append(u)
                ds.append(thick(data, at, n)[0])
                sizes.append(n)
            order = sorted(range(len(ds)), key=lambda c: ds[c][0])  # by time, so the last of equal places is the latest
            us, ds, sizes = ([x[c] for c in order] for x in (us, ds, sizes))
            even = np.array([d[0] == d[-1] and (d == d[0]).all() for d in ds])
            u, d, size = np.concatenate(us), np.concatenate(ds), np.array(sizes)
            us.clear()
            ds.clear()
            end = np.cumsum(size)
            ids, u = np.unique(u, return_inverse=True)
            u = u.astype(np.int32)
            own = np.flatnonzero(np.mod(ids, groups)[u] == g)
            own = own[np.argsort(u[own], kind="stable")]
            cell = np.searchsorted(end, own, "right")
            starts = np.flatnonzero(np.r_[True, u[own][1:] != u[own][:-1]])
            never = np.iinfo(np.int64).max
            first, last = np.full(len(ids), never), np.zeros(len(ids), np.int64)
            for a, b in zip(starts.tolist(), [*starts[1:].tolist(), len(own)]):
                me = int(u[own[a]])
                c, lo = cell[a:b], (own[a:b] + 1 if what == "edges" else end[cell[a:b]] - size[cell[a:b]])
                near = np.concatenate([u[i:j] for i, j in zip(lo.tolist(), end[c].tolist())])
                mine = np.repeat(d[own[a:b]], end[c] - lo)
                if even[c].all():
                    last[near] = mine
                    first[near[::-1]] = mine[::-1]
                else:
                    when = np.where(near > me, mine, np.concatenate([d[i:j] for i, j in zip(lo.tolist(), end[c].tolist())]))
                    last[near] = np.iinfo(np.int64).min
                    np.maximum.at(last, near, when)
                    np.minimum.at(first, near, when)
                first[me] = never
                met = np.flatnonzero(first != never)
                if len(met):
                    yield int(ids[me]), ids[met], first[met], last[met]
                    first[met] = never

        def batch(rows: list[tuple[int, np.ndarray, np.ndarray, np.ndarray]]) -> pa.RecordBatch:
            who = np.array([r[0] for r in rows], np.int64)
            sizes = [len(r[1]) for r in rows]
            if what == "vertices":
                return pa.RecordBatch.from_arrays([pa.array(x) for x in (who, np.array([r[2].min() for r in rows]), np.array([r[3].max() for r in rows]))], schema=schema)
            nbr, s, f = (np.concatenate([r[k] for r in rows]) for k in (1, 2, 3))
            if what == "edges":
                return pa.RecordBatch.from_arrays([pa.array(x) for x in (np.repeat(who, sizes), nbr, s, f)], schema=schema)
            at = np.cumsum([0, *sizes]).astype(np.int32)
            flat = pa.StructArray.from_arrays([pa.array(x) for x in (nbr, s, f)], ["nbr", "s", "f"])
            lists = pa.ListArray.from_arrays(pa.array(at), flat)
            return pa.RecordBatch.from_arrays([*(pa.array(x) for x in (who, np.minimum.reduceat(s, at[:-1]), np.maximum.reduceat(f, at[:-1]))), lists], schema=schema)

        def group(g: int, cells: list[bytes]) -> Batches:
            rows, held = [], 0
            for row in pairs(g, cells):
                rows.append(row)
                held += 1 if what == "vertices" else len(row[1])
                if held >= BATCH:
                    yield batch(rows)
                    rows, held = [], 0
            if rows:
                yield batch(rows)

        at, cells = None, []
        for got in batches:
            for g, data in zip(got.column(0).to_pylist(), got.column(1).to_pylist()):
                if g != at and cells:
                    yield from group(at, cells)
                    cells = []
                at = g
                cells.append(data)
        if cells:
            yield from group(at, cells)

    BATCH = BATCH_PAIRS
    return run
