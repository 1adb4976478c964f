"""Cohesion, partition scores and the temporal clustering coefficient, in whole numbers.

Ratios are held in parts per billion, rounded down per vertex, so sums do not
depend on the order of rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from spangraph.operators.triangles import cover_mass, edge_cover, outside_cover, structural_triangles, triangle_mass, triangles
from spangraph.operators.view import ends, window_degree
from spangraph.schemas import Prepared, View, cut

PPB = 1_000_000_000


def ppb(numerator: Column, denominator: Column) -> Column:
    """Parts per billion, rounded down; 0 where the denominator is 0."""
    wide = lambda c: c.cast("decimal(38,0)")
    return F.when(denominator > 0, F.call_function("div", wide(numerator * wide(F.lit(PPB))), wide(denominator))).otherwise(F.lit(0)).cast("long")


def div(a: Column, b: Column) -> Column:
    """Whole quotient of wide integers."""
    return F.floor(a / b).cast("long")


def prepare(view: View, plan: str = "oriented_wedges", settle: bool = True) -> Prepared:
    """Everything no partition changes, worked out once."""
    keep = cut if settle else (lambda df: df)
    view = View(keep(view.vertices.groupBy("id").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"), F.sum("ticks").alias("ticks"))), keep(view.edges), view.window)
    tri = keep(triangles(view, plan))
    cover = keep(edge_cover(tri))
    v = view.vertices.select("id", "ticks").join(window_degree(view), "id", "left").join(triangle_mass(tri), "id", "left").join(cover_mass(cover), "id", "left")
    zero = F.lit(0).cast("long")
    v = v.select("id", "ticks", F.coalesce("degree", zero).alias("degree"), F.coalesce("t", zero).alias("t_all"), F.coalesce("vt", zero).alias("vt_all"))
    return Prepared(view, keep(v), tri, cover)


def presence_mass(prep: Prepared, labels: DataFrame) -> DataFrame:
    """(id, com, mass): presence of each vertex's community without the vertex itself."""
    v = prep.vertices.select("id", "ticks").join(labels, "id")
    total = v.groupBy("com").agg(F.sum("ticks").alias("all"))
    return v.join(total, "com").select("id", "com", (F.col("all") - F.col("ticks")).alias("mass"))


def cohesion_terms(prep: Prepared, labels: DataFrame, outside: str = "strict") -> DataFrame:
    """Per vertex: id, com, ticks, t_all, vt_all, t_in, mass, vo, and ppb of its cohesion to its community."""
    v = prep.vertices.join(presence_mass(prep, labels), "id")
    v = v.join(triangle_mass(prep.triangles, labels).withColumnRenamed("t", "t_in"), "id", "left").join(outside_cover(prep.triangles, prep.cover, labels, outside), "id", "left")
    v = v.withColumns({"t_in": F.coalesce("t_in", F.lit(0).cast("long")), "vo": F.coalesce("vo", F.lit(0).cast("long"))})
    value = score_ppb(F.col("t_in"), F.col("vt_all"), F.col("t_all"), F.col("mass") + F.col("vo"))
    return v.select("id", "com", "ticks", "t_all", "vt_all", "t_in", "mass", "vo", value.alias("ppb"))


def score_ppb(t_in: Column, vt_all: Column, t_all: Column, rest: Column) -> Column:
    """Cohesion in ppb: share of triangles inside, times participation."""
    wide = lambda c: c.cast("decimal(19,0)")
    return F.when(t_in > 0, ppb(wide(t_in) * wide(vt_all), wide(t_all) * wide(rest))).otherwise(F.lit(0).cast("long"))


def cohesion(prep: Prepared, labels: DataFrame, outside: str = "strict") -> DataFrame:
    """(id, com, ppb)."""
    return cohesion_terms(prep, labels, outside).select("id", "com", "ppb")


def cohesion_to_set(prep: Prepared, members: DataFrame, outside: str = "strict") -> DataFrame:
    """(id, ppb) of every vertex of an explicit set, everything else being outside."""
    labels = prep.vertices.select("id").join(members.select("id", F.lit(1).alias("m")), "id", "left").select("id", F.when(F.col("m") == 1, F.lit(0)).otherwise(F.col("id") + 1).cast("long").alias("com"))
    return cohesion(prep, labels, outside).where("com = 0").select("id", "ppb")


def community_scores(prep: Prepared, labels: DataFrame, outside: str = "strict") -> DataFrame:
    """(com, members, ticks, ppb_sum): a community's score is q * ppb_sum / ticks."""
    return cohesion_terms(prep, labels, outside).groupBy("com").agg(F.count("*").alias("members"), F.sum("ticks").alias("ticks"), F.sum("ppb").alias("ppb_sum"))


def partition_score(prep: Prepared, labels: DataFrame, outside: str = "strict", norm: str = "presence") -> DataFrame:
    """One row: score_ppb of the partition under a norm (presence, count or weighted)."""
    t = cohesion_terms(prep, labels, outside)
    q, zero = prep.view.window.ticks, F.lit(0).cast("long")
    if norm == "presence":
        top, bottom = F.sum("ppb") * F.lit(q), F.sum("ticks")
    elif norm == "count":
        top, bottom = F.sum("ppb"), F.count("*")
    elif norm == "weighted":
        top, bottom = F.sum(F.col("ppb").cast("decimal(28,0)") * F.col("ticks")), F.sum("ticks")
    else:
        raise ValueError(norm)
    whole = F.call_function("div", top.cast("decimal(38,0)"), bottom.cast("decimal(38,0)"))
    return t.agg(F.when(bottom > 0, whole).otherwise(zero).cast("long").alias("score_ppb"))


def capacity(view: View, plan: str = "sweep") -> DataFrame:
    """(id, cap): ticks of a vertex's triangles if every missing edge between its neighbours were there throughout.

    ``wedges`` completes each pair of neighbours; ``sweep`` counts pairs of edges
    present together along the window and takes off what existing edges lack.
    """
    both = ends(view.edges.select("src", "dst", "lo", "hi"))
    if plan == "wedges":
        p = both.select("id", F.col("nbr").alias("u"), F.col("lo").alias("lo1"), F.col("hi").alias("hi1"))
        r = both.select("id", F.col("nbr").alias("v"), F.col("lo").alias("lo2"), F.col("hi").alias("hi2"))
        lo, hi = F.greatest("lo1", "lo2"), F.least("hi1", "hi2")
        wedge = p.join(r, "id").where((F.col("u") < F.col("v")) & (lo <= hi)).select("id", "u", "v", lo.alias("lo"), hi.alias("hi"))
        edge = view.edges.select(F.col("src").alias("u"), F.col("dst").alias("v"), F.col("lo").alias("elo"), F.col("hi").alias("ehi"))
        inside = F.greatest(F.lit(0), F.least("hi", "ehi") - F.greatest("lo", "elo") + 1)
        got = wedge.join(edge, ["u", "v"], "left").groupBy("id", "u", "v", "lo", "hi").agg(F.sum(inside).alias("there"), F.count("elo").alias("n"))
        return got.groupBy("id").agg(F.sum(F.when(F.col("n") > 0, F.col("there")).otherwise(F.col("hi") - F.col("lo") + 1)).cast("long").alias("cap"))
    if plan != "sweep":
        raise ValueError(plan)
    steps = both.select("id", F.explode(F.array(F.struct(F.col("lo").alias("at"), F.lit(1).alias("d")), F.struct((F.col("hi") + 1).alias("at"), F.lit(-1).alias("d")))).alias("k"))
    steps = steps.groupBy("id", F.col("k.at").alias("at")).agg(F.sum("k.d").alias("d"))
    along = W.partitionBy("id").orderBy("at")
    steps = steps.select("id", F.sum("d").over(along).alias("n"), (F.lead("at").over(along) - F.col("at")).alias("len")).where("len is not null")
    pairs = steps.groupBy("id").agg(F.sum(F.expr("len * (n * (n - 1) div 2)")).cast("long").alias("cap"))
    t = structural_triangles(view)
    corner = lambda x, p, q, r: F.struct(
        F.col(x).alias("id"), F.array(F.array(f"{p}_lo", f"{p}_hi"), F.array(f"{q}_lo", f"{q}_hi")).alias("pair"), F.array(*{"xy": ("x", "y"), "xz": ("x", "z"), "yz": ("y", "z")}[r]).alias("far"),
        F.greatest(F.lit(0), F.least(f"{p}_hi", f"{q}_hi") - F.greatest(f"{p}_lo", f"{q}_lo") + 1).alias("two"),
        F.greatest(F.lit(0), F.least("xy_hi", "xz_hi", "yz_hi") - F.greatest("xy_lo", "xz_lo", "yz_lo") + 1).alias("three"),
    )
    rows = t.select(F.explode(F.array(corner("x", "xy", "xz", "yz"), corner("y", "xy", "yz", "xz"), corner("z", "xz", "yz", "xy"))).alias("k")).select("k.*").where("two > 0")
    lack = rows.groupBy("id", "pair", "far").agg(F.first("two").alias("two"), F.sum("three").alias("three")).groupBy("id").agg(F.sum(F.col("two") - F.col("three")).alias("lack"))
    return pairs.join(lack, "id", "left").select("id", (F.col("cap") - F.coalesce("lack", F.lit(0))).cast("long").alias("cap"))


def span_clustering(prep: Prepared, plan: str = "sweep") -> DataFrame:
    """(id, degree, t_all, cap, ppb): triangles there are, over those there could be."""
    v = prep.vertices.join(capacity(prep.view, plan), "id", "left").withColumn("cap", F.coalesce("cap", F.lit(0).cast("long")))
    return v.select("id", "degree", "t_all", "cap", ppb(F.col("t_all").cast("decimal(28,0)"), F.col("cap")).alias("ppb"))
