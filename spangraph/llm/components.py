"""Connected components of a link table, by label minima and pointer jumping."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spangraph.llm.common import discard, settle


def components(links: DataFrame, a: str, b: str, member: str = "member", root: str = "root") -> DataFrame:
    """(member, root): each linked value and the least value reachable from it.

    Star contraction: every node hooks its larger neighbours, and itself, onto
    the least node it sees; rounds go on until no row changes. Long chains halve
    each round, so rounds are logarithmic in the longest path. Each round is
    settled in the shared folder; the driver sees one count a round.

    Values without a link (or with null on a side) are not returned.
    """
    edges = links.select(F.col(a).alias("u"), F.col(b).alias("v")).where("u is not null and v is not null and u <> v")
    edges = settle(edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct(), "links")
    while True:
        # large star: larger neighbours go to the least of the neighbourhood
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        # small star: smaller neighbours and the node itself go to the least smaller one
        large = large.where("u <> v").distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(least.select("u", F.col("m").alias("v")))
        after = settle(small.where("u <> v").distinct(), "links")
        same = after.count() == edges.count() and after.exceptAll(edges).isEmpty()
        discard(edges)
        edges = after
        if same:
            break
    stars = edges.select(F.col("u").alias(member), F.col("v").alias(root))
    return stars.unionByName(stars.select(F.col(root).alias(member), F.col(root)).distinct())
