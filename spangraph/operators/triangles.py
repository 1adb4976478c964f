"""Temporally coherent triangles and what is counted over them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spangraph.operators.exchange import exchanged_triangles
from spangraph.operators.spans import cover_ticks
from spangraph.operators.view import ends, window_degree
from spangraph.schemas import View, cut


def orient(view: View) -> DataFrame:
    """Edges from the end of lower (degree, id) to the other: x, y, their ranks, lo, hi."""
    deg = ends(view.edges.select("src", "dst").distinct()).groupBy("id").agg(F.count("nbr").alias("d"))
    e = view.edges.select("src", "dst", "lo", "hi")
    e = e.join(deg.select(F.col("id").alias("src"), F.struct("d", "id").alias("rs")), "src").join(deg.select(F.col("id").alias("dst"), F.struct("d", "id").alias("rd")), "dst")
    up = F.col("rs") < F.col("rd")
    pick = lambda a, b: F.when(up, F.col(a)).otherwise(F.col(b))
    return e.select(pick("src", "dst").alias("x"), pick("dst", "src").alias("y"), pick("rd", "rs").alias("ry"), "lo", "hi")


def structural_triangles(view: View, coherent: bool = False) -> DataFrame:
    """Corners x, y, z with the spans of their three edges, each triangle (and span choice) once.

    Two edges out of the lowest corner meet, and the edge between their far ends
    closes them. With ``coherent``, the spans must overlap; the test is made on
    the two edges already, before the second shuffle.
    """
    o = orient(view)
    p = o.select("x", "y", "ry", F.col("lo").alias("xy_lo"), F.col("hi").alias("xy_hi"))
    q = o.select("x", F.col("y").alias("z"), F.col("ry").alias("rz"), F.col("lo").alias("xz_lo"), F.col("hi").alias("xz_hi"))
    wedge = p.join(q, "x").where(F.col("ry") < F.col("rz"))
    if coherent:
        wedge = wedge.where((F.col("xy_lo") <= F.col("xz_hi")) & (F.col("xz_lo") <= F.col("xy_hi")))
    close = o.select(F.col("x").alias("y"), F.col("y").alias("z"), F.col("lo").alias("yz_lo"), F.col("hi").alias("yz_hi"))
    out = wedge.drop("ry", "rz").join(close, ["y", "z"])
    if coherent:
        out = out.where(F.greatest("xy_lo", "xz_lo", "yz_lo") <= F.least("xy_hi", "xz_hi", "yz_hi"))
    return out


def _sorted(df: DataFrame, lo, hi) -> DataFrame:
    ids = F.array_sort(F.array("x", "y", "z"))
    return df.select(ids[0].alias("a"), ids[1].alias("b"), ids[2].alias("c"), lo.alias("lo"), hi.alias("hi"), (hi - lo + 1).alias("ticks"))


def triangles(view: View, plan: str = "oriented_wedges") -> DataFrame:
    """Coherent triangles a < b < c with the span in which all three edges are there.

    Plans differ in what is sent: ``full_exchange`` sends every vertex's table to
    all its neighbours, ``low_to_high`` to those of higher degree alone (either is
    written once and read by groups of receivers), and ``oriented_wedges`` just the
    part of it that points upward. Where the source has made the tables vertex by
    vertex, the first two shuffle no edge.
    """
    if plan == "oriented_wedges":
        t = structural_triangles(view, coherent=True)
        return _sorted(t, F.greatest("xy_lo", "xz_lo", "yz_lo"), F.least("xy_hi", "xz_hi", "yz_hi"))
    if plan not in ("full_exchange", "low_to_high"):
        raise ValueError(plan)
    if view.tables is not None:
        w = view.window
        entries = view.tables.select("id", F.inline("nbrs")).select("id", "nbr", F.greatest("s", F.lit(w.lo)).cast("long").alias("lo"), F.least("f", F.lit(w.hi)).cast("long").alias("hi")).where("id <> nbr and lo <= hi")
    else:
        e = cut(view.edges.where("src <> dst and lo <= hi").select(*(F.col(c).cast("long").alias(c) for c in ("src", "dst", "lo", "hi"))))
        entries = ends(e).repartition("id").sortWithinPartitions("id", "nbr", "lo", "hi")
    return exchanged_triangles(entries, plan == "low_to_high").withColumn("ticks", F.expr("hi - lo + 1"))


def corner_view(tri: DataFrame) -> DataFrame:
    """Each triangle as its corners see it: x, u < v, lo, hi, ticks."""
    c = lambda x, u, v: F.struct(F.col(x).alias("x"), F.col(u).alias("u"), F.col(v).alias("v"))
    return tri.select(F.explode(F.array(c("a", "b", "c"), c("b", "a", "c"), c("c", "a", "b"))).alias("k"), "lo", "hi", "ticks").select("k.x", "k.u", "k.v", "lo", "hi", "ticks")


def labelled_corners(tri: DataFrame, labels: DataFrame) -> DataFrame:
    """Corners with the communities of all three vertices: cx, cu, cv."""
    t = tri
    for k in "abc":
        t = t.join(labels.select(F.col("id").alias(k), F.col("com").alias(f"c{k}")), k)
    c = lambda x, u, v: F.struct(*(F.col(n).alias(m) for n, m in ((x, "x"), (u, "u"), (v, "v"), (f"c{x}", "cx"), (f"c{u}", "cu"), (f"c{v}", "cv"))))
    return t.select(F.explode(F.array(c("a", "b", "c"), c("b", "a", "c"), c("c", "a", "b"))).alias("k"), "lo", "hi", "ticks").select("k.*", "lo", "hi", "ticks")


def triangle_mass(tri: DataFrame, labels: DataFrame | None = None) -> DataFrame:
    """(id, t): ticks of each vertex's triangles; with labels, of those inside its community."""
    rows = corner_view(tri) if labels is None else labelled_corners(tri, labels).where("cx = cu and cx = cv")
    return rows.groupBy(F.col("x").alias("id")).agg(F.sum("ticks").alias("t"))


def edge_cover(tri: DataFrame) -> DataFrame:
    """(src, dst, ticks): in how many ticks some triangle over the edge is there.

    Over all vertices the measure is the same from both ends, so it is worked out
    once per edge.
    """
    pair = lambda u, v: F.struct(F.col(u).alias("src"), F.col(v).alias("dst"))
    rows = tri.select(F.explode(F.array(pair("a", "b"), pair("a", "c"), pair("b", "c"))).alias("e"), "lo", "hi").select("e.src", "e.dst", "lo", "hi")
    return cover_ticks(rows, ["src", "dst"])


def cover_mass(cover: DataFrame) -> DataFrame:
    """(id, vt): the covers of a vertex's edges, summed."""
    return ends(cover).groupBy("id").agg(F.sum("ticks").alias("vt"))


def pair_cover(tri: DataFrame, labels: DataFrame, side: str, outside: str = "strict") -> DataFrame:
    """(x, u, ticks): cover of u for x over triangles inside, or outside, x's community.

    ``strict`` outside wants both other corners out; ``anchored`` wants u out and
    takes any third corner.
    """
    c = labelled_corners(tri, labels)
    far = "other_com <> cx" if outside == "strict" else "true"
    turned = F.explode(F.array(F.struct(F.col("u").alias("u"), F.col("cu").alias("cu"), F.col("cv").alias("other_com")), F.struct(F.col("v").alias("u"), F.col("cv").alias("cu"), F.col("cu").alias("other_com"))))
    rows = c.select("x", "cx", turned.alias("p"), "lo", "hi").select("x", "cx", "p.u", "p.cu", "p.other_com", "lo", "hi")
    rows = rows.where("cu = cx and other_com = cx") if side == "in" else rows.where(f"cu <> cx and {far}")
    return cover_ticks(rows.select("x", "u", "lo", "hi"), ["x", "u"])


def outside_cover(tri: DataFrame, cover: DataFrame, labels: DataFrame, outside: str = "strict") -> DataFrame:
    """(id, vo): covers of the vertices outside each vertex's community, summed."""
    if outside == "strict":
        return pair_cover(tri, labels, "out").groupBy(F.col("x").alias("id")).agg(F.sum("ticks").alias("vo"))
    if outside != "anchored":
        raise ValueError(outside)
    e = cover.join(labels.select(F.col("id").alias("src"), F.col("com").alias("c1")), "src").join(labels.select(F.col("id").alias("dst"), F.col("com").alias("c2")), "dst")
    return ends(e.where("c1 <> c2").select("src", "dst", "ticks")).groupBy("id").agg(F.sum("ticks").alias("vo"))


def exchange_cost(view: View) -> DataFrame:
    """Tables sent and entries shipped, both ways and from low to high degree, and wedges built."""
    deg = window_degree(view)
    e = view.edges.select("src", "dst").distinct()
    e = e.join(deg.select(F.col("id").alias("src"), F.col("degree").alias("d1")), "src").join(deg.select(F.col("id").alias("dst"), F.col("degree").alias("d2")), "dst")
    sent = e.agg(
        (2 * F.count("*")).alias("tables_two_way"), F.count("*").alias("tables_one_way"),
        F.coalesce(F.sum(F.col("d1") + F.col("d2")), F.lit(0)).alias("volume_two_way"), F.coalesce(F.sum(F.least("d1", "d2")), F.lit(0)).alias("volume_one_way"),
    )
    wedges = deg.agg(F.coalesce(F.sum(F.expr("degree * (degree - 1) div 2")), F.lit(0)).alias("wedges"))
    up = orient(view).select("x", "y").distinct().groupBy("x").agg(F.count("*").alias("k")).agg(F.coalesce(F.sum(F.expr("k * (k - 1) div 2")), F.lit(0)).alias("oriented_wedges"))
    return sent.crossJoin(wedges).crossJoin(up)


def exchange_skew(view: View) -> DataFrame:
    """One row: most entries that one vertex receives, and all, both ways and from low to high degree."""
    deg = window_degree(view)
    up = orient(view).select("x", "y").distinct().join(deg.select(F.col("id").alias("x"), F.col("degree").alias("dx")), "x").join(deg.select(F.col("id").alias("y"), F.col("degree").alias("dy")), "y")
    zero = F.lit(0).cast("long")
    turned = F.explode(F.array(F.struct(F.col("y").alias("id"), F.col("dx").alias("two"), F.col("dx").alias("one")), F.struct(F.col("x").alias("id"), F.col("dy").alias("two"), zero.alias("one"))))
    got = up.select(turned.alias("r")).groupBy("r.id").agg(F.sum("r.two").alias("two"), F.sum("r.one").alias("one"))
    return got.agg(F.max("two").alias("most_two_way"), F.max("one").alias("most_one_way"), F.sum("two").alias("all_two_way"), F.sum("one").alias("all_one_way"))
