"""The history store and the graph as a window sees it."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spangraph.operators.spans import coalesce_spans, observed
from spangraph.schemas import SpanGraph, View, Window, cut


def canonical_edges(edges: DataFrame) -> DataFrame:
    """Undirected pairs src < dst without loops; spans of a pair made disjoint."""
    pairs = edges.where("src <> dst").select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"), "s", "f")
    return coalesce_spans(pairs, ["src", "dst"])


def ends(edges: DataFrame) -> DataFrame:
    """Both ends of every edge: id, nbr and the rest. One pass: no second scan."""
    rest = [c for c in edges.columns if c not in ("src", "dst")]
    both = F.explode(F.array(F.struct(F.col("src").alias("id"), F.col("dst").alias("nbr")), F.struct(F.col("dst").alias("id"), F.col("src").alias("nbr"))))
    return edges.select(both.alias("e"), *rest).select("e.id", "e.nbr", *rest)


def hull_vertices(edges: DataFrame) -> DataFrame:
    """Each vertex valid from the first to the last tick of its edges."""
    return ends(edges).groupBy("id").agg(F.min("s").alias("s"), F.max("f").alias("f"))


def validate_history(g: SpanGraph, policy: str = "report") -> DataFrame | SpanGraph:
    """Edges must lie inside both their vertices' spans.

    report: the offending edges; reject: an error if there are any; clip: a graph
    whose edges are cut to their vertices' spans.
    """
    v = g.vertices.groupBy("id").agg(F.min("s").alias("vs"), F.max("f").alias("vf"))
    e = g.edges.select("src", "dst", "s", "f")
    e = e.join(v.select(F.col("id").alias("src"), F.col("vs").alias("s1"), F.col("vf").alias("f1")), "src", "left")
    e = e.join(v.select(F.col("id").alias("dst"), F.col("vs").alias("s2"), F.col("vf").alias("f2")), "dst", "left")
    low, high = F.greatest("s1", "s2"), F.least("f1", "f2")
    wrong = F.coalesce((F.col("s") < low) | (F.col("f") > high), F.lit(True)) | F.col("s1").isNull() | F.col("s2").isNull()
    if policy == "report":
        return e.where(wrong).select("src", "dst", "s", "f")
    if policy == "reject":
        if not e.where(wrong).isEmpty():
            raise ValueError("edges outlive their vertices")
        return g
    kept = e.where("s1 is not null and s2 is not null").select("src", "dst", F.greatest("s", low).alias("s"), F.least("f", high).alias("f")).where("s <= f")
    return SpanGraph(g.vertices, kept)


def window_view(g: SpanGraph, win: Window, scope: str = "intersect") -> View:
    """Observed vertices and edges. With scope "span", only vertices valid throughout the window."""
    vertices, edges = observed(g.vertices.select("id", "s", "f"), win), observed(g.edges.select("src", "dst", "s", "f"), win)
    if scope == "span":
        vertices = vertices.where(F.col("ticks") == win.ticks)
        live = vertices.select("id")
        edges = edges.join(live.withColumnRenamed("id", "src"), "src", "left_semi").join(live.withColumnRenamed("id", "dst"), "dst", "left_semi").select("src", "dst", "lo", "hi", "ticks")
    elif scope != "intersect":
        raise ValueError(scope)
    return View(vertices, edges, win, None if scope == "span" else g.tables)


def snapshot(g: SpanGraph, at: int) -> View:
    """The graph at one instant."""
    return window_view(g, Window(at, at))


def time_blind(view: View) -> View:
    """The same vertices and edges, each present throughout the window."""
    w = view.window
    full = lambda df, keys: df.select(*keys).distinct().select(*keys, F.lit(w.lo).cast("long").alias("lo"), F.lit(w.hi).cast("long").alias("hi"), F.lit(w.ticks).cast("long").alias("ticks"))
    return View(full(view.vertices, ["id"]), full(view.edges, ["src", "dst"]), w)


def window_degree(view: View) -> DataFrame:
    """(id, degree): distinct neighbours in the window, none included."""
    near = ends(view.edges.select("src", "dst").distinct()).groupBy("id").agg(F.count("nbr").alias("degree"))
    return view.vertices.select("id").distinct().join(near, "id", "left").select("id", F.coalesce("degree", F.lit(0)).alias("degree"))


def pack_routing(g: SpanGraph) -> DataFrame:
    """A row per vertex with its whole history and its neighbours' spans, sorted.

    Where the source has made the tables vertex by vertex no edge is shuffled.
    """
    if g.tables is not None:
        return g.tables.select("id", "s", "f", "nbrs")
    tables = ends(g.edges.select("src", "dst", "s", "f")).groupBy("id").agg(F.array_sort(F.collect_list(F.struct("nbr", "s", "f"))).alias("nbrs"))
    return g.vertices.select("id", "s", "f").join(tables, "id", "left").withColumn("nbrs", F.coalesce("nbrs", F.expr("cast(array() as array<struct<nbr:bigint,s:bigint,f:bigint>>)")))


def unpack_routing(packed: DataFrame) -> SpanGraph:
    """The graph of a vertex-centric table."""
    rows = packed.select("id", F.explode("nbrs").alias("n")).where("id < n.nbr")
    return SpanGraph(packed.select("id", "s", "f"), rows.select(F.col("id").alias("src"), F.col("n.nbr").alias("dst"), F.col("n.s").alias("s"), F.col("n.f").alias("f")))


def routing_in_window(packed: DataFrame, win: Window) -> DataFrame:
    """The part of each routing table that the window meets."""
    return packed.where((F.col("s") <= win.hi) & (F.col("f") >= win.lo)).withColumn("nbrs", F.filter("nbrs", lambda n: (n["s"] <= win.hi) & (n["f"] >= win.lo)))


def append_history(g: SpanGraph, vertices: DataFrame, edges: DataFrame) -> SpanGraph:
    """Merge new spans into a history; touching spans of one object join."""
    merged = canonical_edges(g.edges.select("src", "dst", "s", "f").unionByName(edges.select("src", "dst", "s", "f")))
    alive = g.vertices.select("id", "s", "f").unionByName(vertices.select("id", "s", "f")).unionByName(hull_vertices(merged.select("src", "dst", "s", "f")))
    return SpanGraph(alive.groupBy("id").agg(F.min("s").alias("s"), F.max("f").alias("f")), merged.select("src", "dst", "s", "f"))


def window_views(edges: DataFrame, windows: DataFrame, bin_ticks: int = 8) -> DataFrame:
    """(qid, src, dst, lo, hi, ticks) for many windows (qid, lo, hi) at once.

    An equi-join on bins of ticks; a pair meets in its first common bin only.
    """
    by_bin = lambda df, a, b: df.withColumn("bin", F.explode(F.sequence(F.floor(F.col(a) / bin_ticks), F.floor(F.col(b) / bin_ticks))))
    e = by_bin(edges.select("src", "dst", "s", "f"), "s", "f")
    w = by_bin(windows.select("qid", F.col("lo").alias("wlo"), F.col("hi").alias("whi")), "wlo", "whi")
    lo, hi = F.greatest("s", "wlo"), F.least("f", "whi")
    met = e.join(w, "bin").where((lo <= hi) & (F.col("bin") == F.floor(lo / bin_ticks)))
    return met.select("qid", "src", "dst", lo.alias("lo"), hi.alias("hi"), (hi - lo + 1).alias("ticks"))


def connected(ids: DataFrame, near: DataFrame) -> DataFrame:
    """(id, com): the least id reachable over ``near`` (id, nbr, both ways). Labels jump, so rounds are few."""
    labels = cut(ids.select("id").distinct().withColumn("com", F.col("id")))
    while True:
        low = near.join(labels.select(F.col("id").alias("nbr"), F.col("com").alias("c")), "nbr").groupBy("id").agg(F.min("c").alias("c"))
        step = labels.join(low, "id", "left").select("id", F.least("com", F.coalesce("c", "com")).alias("com"), F.col("com").alias("old"))
        jump = cut(step.join(step.select(F.col("id").alias("com"), F.col("com").alias("further")), "com", "left").select("id", F.coalesce("further", "com").alias("com"), "old"))
        labels = jump.select("id", "com")
        if jump.where("com <> old").isEmpty():
            return labels


def neighbours(view: View) -> DataFrame:
    """(id, nbrs): the sorted set of each vertex's neighbours in the window, empty if none.

    A hub's set is one row; ``ends`` gives the same as rows.
    """
    near = ends(view.edges.select("src", "dst").distinct()).groupBy("id").agg(F.array_sort(F.collect_set("nbr")).alias("nbrs"))
    return view.vertices.select("id").distinct().join(near, "id", "left").select("id", F.coalesce("nbrs", F.expr("cast(array() as array<bigint>)")).alias("nbrs"))


def instances(g: SpanGraph) -> SpanGraph:
    """Each span of a vertex as a vertex of its own; an edge's span goes to the instances that it meets.

    New ids are ``id * 2**20 + number`` of the span, from 0 in order of time; spans
    of edges are cut to both instances'.
    """
    spans = coalesce_spans(g.vertices.select("id", "s", "f"), ["id"], adjacent=False)
    v = spans.select("id", (F.shiftleft("id", 20) + F.col("span_no")).alias("own"), F.col("s").alias("vs"), F.col("f").alias("vf"))
    e = g.edges.select("src", "dst", "s", "f")
    for end in ("src", "dst"):
        at = v.select(F.col("id").alias(end), F.col("own").alias(f"{end}_own"), "vs", "vf")
        e = e.join(at, end).withColumns({"s": F.greatest("s", "vs"), "f": F.least("f", "vf")}).where("s <= f").drop("vs", "vf")
    return SpanGraph(v.select(F.col("own").alias("id"), F.col("vs").alias("s"), F.col("vf").alias("f")), e.select(F.col("src_own").alias("src"), F.col("dst_own").alias("dst"), "s", "f"))
