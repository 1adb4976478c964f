"""How good a partition is: sizes, agreement with a truth, modularity, conductance."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spangraph.operators.triangles import labelled_corners
from spangraph.operators.view import ends
from spangraph.schemas import View


def intra_share(tri: DataFrame, labels: DataFrame) -> DataFrame:
    """(inside, corners): messages that stay in a community, of all."""
    c = labelled_corners(tri, labels)
    return c.agg(F.count(F.when((F.col("cu") == F.col("cx")) & (F.col("cv") == F.col("cx")), 1)).alias("inside"), F.count("*").alias("corners"))


def community_sizes(labels: DataFrame) -> DataFrame:
    """(size, communities)."""
    return labels.groupBy("com").agg(F.count("*").alias("size")).groupBy("size").agg(F.count("*").alias("communities"))


def agreement(labels: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: nmi, ari, purity and pair_f1 over the vertices both know."""
    j = labels.select("id", F.col("com").alias("a")).join(truth.select("id", F.col("com").alias("b")), "id").groupBy("a", "b").agg(F.count("*").alias("n"))
    x, y = j.groupBy("a").agg(F.sum("n").alias("nx"), F.max("n").alias("m")), j.groupBy("b").agg(F.sum("n").alias("ny"))
    pairs = lambda c: F.sum(F.col(c) * (F.col(c) - 1) / 2)
    t = j.agg(F.sum("n").alias("t"), pairs("n").alias("p"))
    n, nt = F.col("n"), F.col("t")
    mi = j.join(x, "a").join(y, "b").crossJoin(F.broadcast(t.select("t"))).agg(F.sum(n / nt * F.log(n * nt / (F.col("nx") * F.col("ny")))).alias("mi"))
    hx = x.crossJoin(F.broadcast(t.select("t"))).agg((-F.sum(F.col("nx") / nt * F.log(F.col("nx") / nt))).alias("hx"), pairs("nx").alias("px"), F.sum("m").alias("top"))
    hy = y.crossJoin(F.broadcast(t.select("t"))).agg((-F.sum(F.col("ny") / nt * F.log(F.col("ny") / nt))).alias("hy"), pairs("ny").alias("py"))
    r = t.crossJoin(mi).crossJoin(hx).crossJoin(hy).withColumn("chance", F.col("px") * F.col("py") / (nt * (nt - 1) / 2))
    p, px, py = F.col("p"), F.col("px"), F.col("py")
    return r.select(
        F.round(2 * F.col("mi") / (F.col("hx") + F.col("hy")), 9).alias("nmi"), F.round((p - F.col("chance")) / ((px + py) / 2 - F.col("chance")), 9).alias("ari"),
        F.round(F.col("top") / nt, 9).alias("purity"), F.round(2 * p / (px + py), 9).alias("pair_f1"),
    )


def modularity(view: View, labels: DataFrame) -> DataFrame:
    """One row: modularity with the edges' ticks as weights."""
    a, b = labels.select(F.col("id").alias("src"), F.col("com").alias("ca")), labels.select(F.col("id").alias("dst"), F.col("com").alias("cb"))
    inside = view.edges.join(a, "src").join(b, "dst").where("ca = cb").groupBy(F.col("ca").alias("com")).agg(F.sum("ticks").alias("w"))
    k = ends(view.edges.select("src", "dst", "ticks")).join(labels, "id").groupBy("com").agg(F.sum("ticks").alias("k"))
    m = view.edges.agg(F.sum("ticks").alias("m"))
    share = F.col("k") / (2 * F.col("m"))
    return k.join(inside, "com", "left").crossJoin(F.broadcast(m)).agg(F.round(F.sum(F.coalesce("w", F.lit(0)) / F.col("m") - share * share), 9).alias("modularity"))


def conductance(view: View, labels: DataFrame) -> DataFrame:
    """(com, cut, volume, conductance) with ticks as weights."""
    a, b = labels.select(F.col("id").alias("src"), F.col("com").alias("ca")), labels.select(F.col("id").alias("dst"), F.col("com").alias("cb"))
    e = view.edges.join(a, "src").join(b, "dst").select(F.explode(F.array("ca", "cb")).alias("com"), "ticks", (F.col("ca") != F.col("cb")).alias("out"))
    total = e.agg(F.sum("ticks").alias("v"))
    c = e.groupBy("com").agg(F.sum(F.when(F.col("out"), F.col("ticks"))).alias("cut"), F.sum("ticks").alias("volume"))
    return c.crossJoin(F.broadcast(total)).select("com", "cut", "volume", F.round(F.col("cut") / F.least("volume", F.col("v") - F.col("volume")), 9).alias("conductance"))
