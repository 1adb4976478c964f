"""What the method is held against: propagation, components, windows one after another."""

from __future__ import annotations

from functools import reduce
from itertools import count

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spangraph.operators.detect import communities
from spangraph.operators.view import connected, ends
from spangraph.schemas import SpanGraph, View, Window, cut


#: Most rounds of label propagation.
ROUNDS = 20


def label_propagation(view: View, rounds: int = ROUNDS, weighted: bool = True) -> DataFrame:
    """(id, com): each round every vertex takes the label that weighs most among its neighbours (ties: the least).

    Weights are ticks of the edges, or one each. Vertices take turns by the
    parity of their id, which keeps two halves from swapping labels; still, some
    graphs go round in a circle. Ends when two rounds together change nothing, or
    after ``rounds``.
    """
    w = F.sum("ticks") if weighted else F.count("*")
    near = cut(ends(view.edges.groupBy("src", "dst").agg(F.sum("ticks").alias("ticks"))))
    labels = cut(view.vertices.select("id").distinct().withColumn("com", F.col("id")))
    still = 0
    for k in count():
        if k == rounds or still == 2:
            return labels
        said = near.join(labels.select(F.col("id").alias("nbr"), "com"), "nbr").groupBy("id", "com").agg(w.alias("w"))
        best = said.groupBy("id").agg(F.max(F.struct("w", (-F.col("com")).alias("neg"))).alias("m")).select("id", (-F.col("m.neg")).alias("new"))
        turn = F.pmod("id", F.lit(2)) == k % 2
        step = cut(labels.join(best, "id", "left").select("id", F.when(turn, F.coalesce("new", "com")).otherwise(F.col("com")).alias("com"), F.col("com").alias("old")))
        still = still + 1 if step.where("com <> old").isEmpty() else 0
        labels = step.select("id", "com")


def components(view: View) -> DataFrame:
    """(id, com): least id reachable inside the window. Labels jump, so rounds are few."""
    return connected(view.vertices, cut(ends(view.edges.select("src", "dst").distinct())))


def evolution(g: SpanGraph, windows: list[Window], least: float = 0.3, gain: str = "exact", theta: float = 0.01) -> DataFrame:
    """(step, com, next, both, either): communities of successive windows that share members (Jaccard of ``least`` or more)."""
    found = [communities(g, w, gain=gain, theta=theta).labels for w in windows]
    out = []
    for k, (a, b) in enumerate(zip(found, found[1:])):
        na, nb = a.groupBy("com").agg(F.count("*").alias("n1")), b.groupBy(F.col("com").alias("next")).agg(F.count("*").alias("n2"))
        met = a.join(b.select("id", F.col("com").alias("next")), "id").groupBy("com", "next").agg(F.count("*").alias("both"))
        met = met.join(na, "com").join(nb, "next").withColumn("either", F.col("n1") + F.col("n2") - F.col("both"))
        out.append(met.where(F.col("both") >= least * F.col("either")).select(F.lit(k).cast("long").alias("step"), "com", "next", "both", "either"))
    return reduce(DataFrame.unionByName, out)
