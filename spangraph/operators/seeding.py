"""First communities: stars around the vertices of highest clustering."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spangraph.operators.measures import span_clustering
from spangraph.operators.view import connected, ends
from spangraph.schemas import Prepared, cut

#: Rounds after which what is left is looked at, and edges (both ways) of a component that one task ends.
TRY_LOCAL, LOCAL_EDGES = 8, 1 << 20


def priorities(prep: Prepared, mode: str = "ranked", seed: int = 0, plan: str = "sweep") -> DataFrame:
    """(id, rank): who becomes a hub first; ranks are structs that compare, all different."""
    if mode == "ranked":
        c = span_clustering(prep, plan)
        return c.select("id", F.struct(F.col("ppb"), F.col("degree"), (-F.col("id")).alias("neg")).alias("rank"))
    if mode == "mis":
        return prep.vertices.select("id", F.struct(F.xxhash64(F.lit(seed), "id").alias("ppb"), F.lit(0).cast("long").alias("degree"), (-F.col("id")).alias("neg")).alias("rank"))
    raise ValueError(mode)


def seed_stars(prep: Prepared, mode: str = "ranked", seed: int = 0, plan: str = "sweep", try_local: int = TRY_LOCAL) -> DataFrame:
    """(id, com, hub): stars whose hub outranks its periphery.

    In each round every undecided vertex that outranks its undecided neighbours
    becomes a hub and its neighbours are decided. At the end each of these joins
    its neighbouring hub of highest rank (``mis``: of least id). Vertices without
    edges are stars of one. Communities carry their least member's id.

    A chain of falling ranks decides two vertices a round, so after each
    ``try_local`` rounds what is left is taken apart into components, and those of
    at most ``LOCAL_EDGES`` edges are ended by the same rule in a task each.
    """
    rank = cut(priorities(prep, mode, seed, plan))
    edges = ends(prep.view.edges.select("src", "dst").distinct())
    ranked = cut(edges.join(rank.select(F.col("id").alias("nbr"), F.col("rank").alias("nbr_rank")), "nbr").select("id", "nbr", "nbr_rank"))
    undecided, hubs, rounds = rank, None, 0
    while True:
        rounds += 1
        live = ranked.join(undecided.select("id"), "id", "left_semi").join(undecided.select(F.col("id").alias("nbr")), "nbr", "left_semi")
        top = live.groupBy("id").agg(F.max("nbr_rank").alias("top"))
        won = cut(undecided.join(top, "id", "left").where("top is null or rank > top").select("id", "rank"))
        hubs = won if hubs is None else hubs.unionByName(won)
        decided = ranked.join(won.select("id"), "id", "left_semi").select(F.col("nbr").alias("id")).unionByName(won.select("id")).distinct()
        undecided = cut(undecided.join(decided, "id", "left_anti"))
        if undecided.isEmpty():
            break
        if rounds % try_local == 0:
            more, ended = _end_small(ranked, undecided)
            hubs, undecided = hubs.unionByName(more), cut(undecided.join(ended, "id", "left_anti"))
            if undecided.isEmpty():
                break
    hubs = cut(hubs)
    by = F.max_by("nbr", "nbr_rank") if mode == "ranked" else F.min("nbr")
    rim = ranked.join(hubs.select(F.col("id").alias("nbr")), "nbr", "left_semi").join(hubs.select("id"), "id", "left_anti").groupBy("id").agg(by.alias("hub"))
    stars = rim.unionByName(hubs.select("id", F.col("id").alias("hub")))
    names = stars.groupBy("hub").agg(F.min("id").alias("com"))
    return cut(stars.join(names, "hub").select("id", "com", "hub"))


def _end_small(ranked: DataFrame, undecided: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(hubs with their rank, decided ids) of the undecided vertices in small components."""
    ids = undecided.select("id")
    live = cut(ranked.select("id", "nbr").join(ids, "id", "left_semi").join(ids.withColumnRenamed("id", "nbr"), "nbr", "left_semi"))
    parts = cut(connected(undecided.select("id"), live))
    sizes = live.join(parts, "id").groupBy("com").agg(F.count("*").alias("n")).where(F.col("n") <= LOCAL_EDGES)
    near = live.groupBy("id").agg(F.collect_list("nbr").alias("nbrs"))
    rows = undecided.select("id", F.col("rank.ppb").alias("r0"), F.col("rank.degree").alias("r1"), F.col("rank.neg").alias("r2")).join(parts, "id").join(sizes.select("com"), "com", "left_semi").join(near, "id", "left")

    def end(group: pd.DataFrame) -> pd.DataFrame:
        beaten: set[int] = set()
        won = []
        for at, nbrs in group.sort_values(["r0", "r1", "r2"], ascending=False)[["id", "nbrs"]].itertuples(index=False):
            won.append(at not in beaten)
            if won[-1] and nbrs is not None:
                beaten.update(nbrs)
        return group.sort_values(["r0", "r1", "r2"], ascending=False)[["id"]].assign(won=won)

    done = cut(rows.groupBy("com").applyInPandas(end, "id long, won boolean"))
    return undecided.join(done.where("won").select("id"), "id", "left_semi").select("id", "rank"), done.select("id")


def check_stars(prep: Prepared, stars: DataFrame, mode: str = "ranked", seed: int = 0) -> DataFrame:
    """One row with the number of breaches: of hubs that touch, of rims off their hub, of rims with a better hub."""
    rank = priorities(prep, mode, seed)
    edges = ends(prep.view.edges.select("src", "dst").distinct())
    hubs = stars.where("id = hub").select("id").join(rank, "id")
    touching = edges.join(hubs.select("id"), "id", "left_semi").join(hubs.select(F.col("id").alias("nbr")), "nbr", "left_semi").agg(F.count("*").alias("hubs_touching"))
    rims = stars.where("id <> hub")
    off = rims.join(edges.select("id", F.col("nbr").alias("hub")), ["id", "hub"], "left_anti").agg(F.count("*").alias("rims_off_hub"))
    best = edges.join(hubs.select(F.col("id").alias("nbr"), "rank"), "nbr").groupBy("id").agg(F.max_by("nbr", "rank").alias("best"))
    worse = rims.join(best, "id").where("hub <> best").agg(F.count("*").alias("rims_with_better_hub"))
    return touching.crossJoin(off).crossJoin(worse)
