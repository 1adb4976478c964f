"""Embedding near-deduplication by sorted projection passes.

Each pass gives a vector a code: the signs of random projections, one after
another. Vectors of a label are sorted by code, so close vectors, whose signs
mostly agree, tend to stand close together, and each is compared with its
neighbours in a bounded window: blocks of ``WINDOW`` rows, each compared with
itself and the block before, across the borders of tasks too. Passes use other
projections; the links found in any pass are united.

A task emits just the links that join two of its classes, a spanning forest, so
a dense group gives as many links as members. How many vectors each one links
with is counted afterwards, exactly, inside the components: members are dealt
into blocks, pairs of blocks are multiplied, and only counts leave a task.

Chance agreement grows with a label's size, so passes do too: ``PASSES`` of them,
and two more for each doubling beyond ``PLENTY`` distinct vectors. Every other pass
takes the mean direction off first: signs that all vectors share say nothing, but
without them vectors far from the mean may part.

Equal vectors of a label are one vector with a multiplicity throughout, so
copies give neither pairs nor work.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type

from spangraph.llm.common import lean, settle, ship
from spangraph.llm.components import components

#: Least cosine of a link.
THRESHOLD = 0.93
PASSES = 16
#: Distinct vectors of a label from which on passes are added.
PLENTY = 1 << 16
CODE_BITS = 32
WINDOW = 256
#: Members of a component in a block when links are counted.
BLOCK = 1 << 10
#: Fixes the projections.
SEED = 20240229


def usable(vector: str) -> Column:
    """True where a vector can link: not null or empty, all components finite, not all zero."""
    finite = F.forall(vector, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf"))))
    return F.coalesce(F.col(vector).isNotNull() & (F.size(vector) > 0) & finite & F.exists(vector, lambda x: x != 0), F.lit(False))


def _matrix(column: pa.Array, dim: int) -> np.ndarray:
    values = column.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(-1, dim)
    values /= np.abs(values).max(axis=1, keepdims=True)  # else squares of extreme components overflow or vanish
    return values / np.linalg.norm(values, axis=1, keepdims=True)


def _codes(passes: int, bits: int, seed: int, centres: dict[int, np.ndarray]):
    """Adds (pass, code) to each vector, once per pass; ``centres`` by length are taken off in odd ones."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        planes: dict[int, np.ndarray] = {}
        weights = np.int64(1) << np.arange(bits - 1, -1, -1, dtype=np.int64)
        for batch in batches:
            dims = np.array([len(x) for x in batch.column("v")])
            for dim in np.unique(dims):
                rows = batch.filter(pa.array(dims == dim))
                if dim not in planes:
                    planes[dim] = np.random.default_rng([seed, int(dim)]).standard_normal((int(dim), passes * bits))
                shift = centres.get(int(dim), np.zeros(int(dim))) @ planes[dim]
                shift = shift.reshape(passes, bits)
                shift[::2] = 0  # every other pass takes the mean off
                codes = ((_matrix(rows.column("v"), int(dim)) @ planes[dim]).reshape(-1, passes, bits) > shift) @ weights
                for k in range(passes):
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(rows), k, np.int32)), pa.array(np.full(len(rows), dim, np.int32)), pa.array(codes[:, k]), rows.column("label"), rows.column("rep"), rows.column("v")], ["pass", "dim", "code", "label", "rep", "v"])

    return run


def _linked(x: np.ndarray, y: np.ndarray, threshold: float) -> tuple[np.ndarray, np.ndarray]:
    """Places of the linked rows of two blocks: one rule for every pair, wherever it is met, as the sum runs in one order."""
    near = np.argwhere(x @ y.T >= threshold - 1e-9)
    sums = np.einsum("ij,ij->i", x[near[:, 0]], y[near[:, 1]])
    near = near[sums >= threshold]
    return near[:, 0], near[:, 1]


class _Forest:
    """Union-find over ids that keeps the links which joined two classes."""

    def __init__(self) -> None:
        self.root: dict[int, int] = {}
        self.links: list[tuple[int, int]] = []

    def _find(self, x: int) -> int:
        root = self.root
        root.setdefault(x, x)
        while root[x] != x:
            root[x] = root[root[x]]
            x = root[x]
        return x

    def add(self, a: np.ndarray, b: np.ndarray) -> None:
        for x, y in zip(a.tolist(), b.tolist()):
            p, q = self._find(x), self._find(y)
            if p != q:
                self.root[max(p, q)] = min(p, q)
                self.links.append((min(x, y), max(x, y)))


_EDGE = "a long, b long, border int, last boolean, pass int, dim int, label {label}, rep long, v array<double>"


def _windows(threshold: float, window: int, label_type: pa.DataType):
    """Sorted (pass, dim, label, code, rep, v) -> links of a spanning forest, and the rows at both borders of a task.

    A border row has the number of its task; ``last`` says at which end it stands.
    """
    names = ["a", "b", "border", "last", "pass", "dim", "label", "rep", "v"]
    types = [pa.int64(), pa.int64(), pa.int32(), pa.bool_(), pa.int32(), pa.int32(), label_type, pa.int64(), pa.list_(pa.float64())]

    def rows_of(columns: dict[str, list], n: int) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(columns.get(c) or [None] * n, t) for c, t in zip(names, types)], names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        task = TaskContext.get().partitionId()
        group, ids, rows = None, [], []
        before: tuple[np.ndarray, np.ndarray] | None = None
        forest = _Forest()
        first: list[tuple] = []
        last: list[tuple] = []

        def compared() -> None:
            nonlocal before
            own, x = np.array(ids), np.array(rows)
            i, j = _linked(x, x, threshold)
            keep = i < j
            forest.add(own[i[keep]], own[j[keep]])
            if before is not None:
                i, j = _linked(x, before[1], threshold)
                forest.add(own[i], before[0][j])
            before = own, x
            ids.clear()
            rows.clear()

        def out() -> pa.RecordBatch:
            got = rows_of({"a": [x for x, _ in forest.links], "b": [y for _, y in forest.links]}, len(forest.links))
            forest.links.clear()
            return got

        for batch in batches:
            keys = list(zip(batch.column("pass").to_pylist(), batch.column("dim").to_pylist(), batch.column("label").to_pylist()))
            reps, vectors = batch.column("rep").to_pylist(), batch.column("v")
            for k in range(min(len(keys), window - len(first))):
                first.append((*keys[k], reps[k], vectors[k].as_py()))
            tail = range(max(0, len(keys) - window), len(keys))
            last = [*last, *((*keys[k], reps[k], vectors[k].as_py()) for k in tail)][-window:]
            at = 0
            while at < len(keys):
                end = at
                while end < len(keys) and keys[end] == keys[at]:
                    end += 1
                if keys[at] != group:
                    if ids:
                        compared()
                    group, before = keys[at], None
                    forest.root.clear()
                matrix = _matrix(vectors.slice(at, end - at), keys[at][1])
                for k in range(end - at):
                    ids.append(reps[at + k])
                    rows.append(matrix[k])
                    if len(ids) == window:
                        compared()
                at = end
            if len(forest.links) > 50_000:
                yield out()
        if ids:
            compared()
        if forest.links:
            yield out()
        for end, some in ((False, first), (True, last)):
            if some:
                columns = list(map(list, zip(*some)))
                yield rows_of({"border": [task] * len(some), "last": [end] * len(some), **dict(zip(names[4:], columns))}, len(some))

    return run


def _across(threshold: float):
    """Sorted rows (border, last, pass, dim, label, rep, v) of both sides of each border -> links across it."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, sides = None, ([], [])

        def met() -> pa.RecordBatch | None:
            forest, groups = _Forest(), {r[0] for r in sides[0]} & {r[0] for r in sides[1]}
            for g in groups:
                (own, x), (names, y) = ((np.array([r[1] for r in side if r[0] == g]), np.concatenate([r[2] for r in side if r[0] == g])) for side in sides)
                i, j = _linked(x, y, threshold)
                forest.add(own[i], names[j])
            return pa.RecordBatch.from_pydict({"a": pa.array([x for x, _ in forest.links], pa.int64()), "b": pa.array([y for _, y in forest.links], pa.int64())})

        for batch in batches:
            for r in batch.to_pylist():
                if r["border"] != at:
                    if at is not None:
                        yield met()
                    at, sides = r["border"], ([], [])
                sides[r["last"]].append(((r["pass"], r["dim"], r["label"]), r["rep"], _matrix(pa.array([r["v"]]), r["dim"])))
        if at is not None:
            yield met()

    return run


def _counted(threshold: float):
    """Sorted members (root, left, right, side, rep, m, v) of pairs of blocks -> (rep, others): linked vectors, copies counted."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, held = None, []

        def counts() -> pa.RecordBatch:
            dim = len(held[0][3])
            x = _matrix(pa.array([r[3] for r in held]), dim)
            side, rep, m = (np.array([r[k] for r in held]) for k in range(3))
            others = np.zeros(len(held), np.int64)
            here, there = np.flatnonzero(side == 0), np.flatnonzero(side == (0 if at[1] == at[2] else 1))
            for lo in range(0, len(here), 512):
                part = here[lo : lo + 512]
                i, j = _linked(x[part], x[there], threshold)
                i, j = part[i], there[j]
                keep = i != j
                np.add.at(others, i[keep], m[j[keep]])
                if at[1] != at[2]:
                    np.add.at(others, j, m[i])
            return pa.RecordBatch.from_pydict({"rep": pa.array(rep, pa.int64()), "others": pa.array(others)})

        for batch in batches:
            columns = [batch.column(k).to_pylist() for k in range(7)]
            for key, *row in zip(zip(*columns[:3]), *columns[3:]):
                if key != at:
                    if held:
                        yield counts()
                    at, held = key, []
                held.append(row)
        if held:
            yield counts()

    return run


def passes_for(largest: int, passes: int = PASSES) -> int:
    """Passes for labels of so many distinct vectors."""
    return passes + 2 * max(0, (max(largest, 1) - 1).bit_length() - (PLENTY - 1).bit_length())


def links(classes: DataFrame, threshold: float, passes: int, window: int) -> DataFrame:
    """(a, b): links that the passes find over distinct vectors (label, rep, v), those of a spanning forest in each task."""
    label = classes.schema["label"].dataType
    centres = {r["dim"]: np.array(r["c"]) for r in _centres(classes)}
    coded = classes.select("label", "rep", "v").mapInArrow(lean(_codes(passes, CODE_BITS, SEED, centres)), f"pass int, dim int, code long, label {label.simpleString()}, rep long, v array<double>")
    order = ["pass", "dim", "label", "code", "rep"]
    schema = _EDGE.format(label=label.simpleString())
    met = settle(coded.repartitionByRange(*order).sortWithinPartitions(*order).mapInArrow(lean(_windows(threshold, window, to_arrow_type(label))), schema), "windows")
    # a border lies between a task with rows and the next one: there are as many as tasks
    ends = met.where("border is not null")
    tasks = ends.select("border").distinct().select("border", F.lead("border").over(Window.orderBy("border")).alias("next"))
    after = ends.where("not last").join(F.broadcast(tasks.select(F.col("border").alias("left"), F.col("next").alias("border"))), "border").drop("border").withColumnRenamed("left", "border")
    both = ends.where("last").unionByName(after.select(*ends.columns)).select("border", "last", "pass", "dim", "label", "rep", "v")
    across = both.repartition("border").sortWithinPartitions("border", "last").mapInArrow(lean(_across(threshold)), "a long, b long")
    return met.where("a is not null").select("a", "b").unionByName(across)


def _centres(classes: DataFrame) -> list:
    """(dim, c): the mean of the vectors' directions by length; the driver gets one row a length, of at most 64 lengths."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, list] = {}
        for batch in batches:
            dims = np.array([len(x) for x in batch.column(0)])
            for dim in np.unique(dims).tolist():
                x = _matrix(batch.column(0).filter(pa.array(dims == dim)), dim)
                held = sums.setdefault(dim, [0, np.zeros(dim)])
                held[0] += len(x)
                held[1] += x.sum(axis=0)
        yield pa.RecordBatch.from_pydict({"dim": pa.array(list(sums), pa.int32()), "n": pa.array([n for n, _ in sums.values()], pa.int64()), "v": pa.array([v.tolist() for _, v in sums.values()], pa.list_(pa.float64()))})

    parts = classes.select("v").mapInArrow(lean(run), "dim int, n long, v array<double>").select("dim", "n", F.posexplode("v").alias("k", "x"))
    means = parts.groupBy("dim", "k").agg(F.round(F.sum("x") / F.sum("n"), 6).alias("x"))
    return means.groupBy("dim").agg(F.transform(F.array_sort(F.collect_list(F.struct("k", "x"))), lambda s: s["x"]).alias("c")).limit(64).collect()


def link_counts(classes: DataFrame, found: DataFrame, threshold: float, block: int = BLOCK) -> DataFrame:
    """(rep, others): how many vectors, copies counted, each member of a component links with."""
    members = classes.join(found, "rep")
    sizes = members.groupBy("root").agg(F.ceil(F.count("*") / block).alias("blocks"))
    dealt = members.join(sizes, "root").withColumn("own", F.pmod(F.xxhash64("rep"), F.col("blocks")))
    turn = lambda k: F.struct(F.least("own", k).alias("left"), F.greatest("own", k).alias("right"), (F.col("own") > k).cast("int").alias("side"))
    dealt = dealt.select("root", "rep", "m", "v", F.explode(F.transform(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1), turn)).alias("at"))
    dealt = dealt.select("root", "at.left", "at.right", "at.side", "rep", "m", "v")
    rows = dealt.repartition("root", "left", "right").sortWithinPartitions("root", "left", "right").mapInArrow(lean(_counted(threshold)), "rep long, others long")
    return rows.groupBy("rep").agg(F.sum("others").alias("others"))


def near_duplicates(vectors: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding", label_col: str = "label", threshold: float = THRESHOLD, passes: int = PASSES, window: int = WINDOW) -> DataFrame:
    """(id, n_links, component_id, kept) of each vector.

    Vectors link only inside a label that is not null, and to vectors of their
    own length. A vector that is null, empty, zero, or holds a null or non-finite
    component links with nothing, and so does one with a null id; each is its own
    component. Rows that repeat an id and a vector count as copies. An empty
    table gives no rows; other columns are ignored.
    """
    ship(vectors.sparkSession)
    rows = vectors.select(F.col(id_col).cast("long").alias("id"), F.col(label_col).alias("label"), F.col(vector_col).cast("array<double>").alias("v"))
    can = usable("v") & F.col("label").isNotNull() & F.col("id").isNotNull()
    good = rows.where(can)
    classes = settle(good.groupBy("label", "v").agg(F.min("id").alias("rep"), F.count("*").alias("m")), "vectors")
    largest = classes.groupBy("label").agg(F.count("*").alias("n")).agg(F.max("n")).first()[0] or 0
    found = components(links(classes, threshold, passes_for(largest, passes), window), "a", "b", "rep", "root")
    linked = link_counts(classes, found, threshold)
    known = classes.select("label", "v", "rep", "m").join(linked, "rep", "left").join(found, "rep", "left")
    of_class = known.select("label", "v", (F.coalesce("others", F.lit(0)) + F.col("m") - 1).alias("n_links"), F.coalesce("root", "rep").alias("component_id"))
    out = good.join(of_class, ["label", "v"]).select("id", "n_links", "component_id")
    alone = rows.where(~can).select("id", F.lit(0).cast("long").alias("n_links"), F.col("id").alias("component_id"))
    return out.unionByName(alone).select(F.col("id").alias(id_col), "n_links", "component_id", F.col("id").eqNullSafe(F.col("component_id")).alias("kept"))
