"""Refinement: every vertex stays, leaves, or transfers, all at once, round by round."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spangraph.operators.measures import cohesion_terms, score_ppb
from spangraph.operators.spans import cover_ticks
from spangraph.operators.triangles import corner_view
from spangraph.operators.view import ends
from spangraph.schemas import Prepared, cut


@dataclass
class Refined:
    """The best partition, its score sum, a row per round, and how many communities each round leaves."""

    labels: DataFrame
    ppb_sum: int
    trace: list[dict] = field(default_factory=list)
    converged: bool = False
    counts: list[int] = field(default_factory=list)


#: Rounds after which refinement is taken not to end.
LONGEST = 500


def scenarios(prep: Prepared, state: DataFrame) -> DataFrame:
    """(v, a, b, nv): each move of a vertex from community a to b.

    Targets are the communities of triangle partners: without a common triangle a
    transfer adds nothing and costs presence. Leaving goes to the community
    -1 - v, which has no members yet; who is alone can't leave.
    """
    at = state.select("id", "com")
    near = corner_view(prep.triangles).select("x", F.explode(F.array("u", "v")).alias("y")).distinct()
    to = near.join(at.select(F.col("id").alias("y"), F.col("com").alias("b")), "y").select("x", "b").distinct()
    v = state.select(F.col("id").alias("v"), F.col("com").alias("a"), F.col("ticks").alias("nv"), "mass")
    transfer = v.join(to, v["v"] == to["x"]).where("a <> b").select("v", "a", "b", "nv")
    leave = v.where("mass > 0").select("v", "a", (-F.col("v") - 1).alias("b"), "nv")
    return transfer.unionByName(leave)


def move_gains(prep: Prepared, state: DataFrame, gain: str = "exact", outside: str = "strict") -> DataFrame:
    """(v, a, b, gain): change of the score sum (ppb) if v alone moved.

    ``state`` is what ``cohesion_terms`` gives. ``self`` counts the mover,
    ``local`` also members of both communities that share a triangle with it,
    ``exact`` everyone: for members further off just the presence of their
    community changes, which depends on the mover by its ticks alone.
    """
    moves = cut(scenarios(prep, state))
    com = state.select("id", "com")
    corners = corner_view(prep.triangles)
    near = corners.select("x", F.explode(F.array("u", "v")).alias("y")).distinct()
    who = moves.select("v", "a", "b", "nv", F.col("v").alias("y"))
    if gain in ("local", "exact"):
        met = moves.join(near.withColumnRenamed("x", "v"), "v").join(com.select(F.col("id").alias("y"), F.col("com").alias("cy")), "y")
        who = who.unionByName(met.where("cy = a or cy = b").select("v", "a", "b", "nv", "y"))
    elif gain != "self":
        raise ValueError(gain)
    own = state.select(F.col("id").alias("y"), F.col("com").alias("cy"), F.col("ticks").alias("ny"), "t_all", "vt_all", F.col("ppb").alias("old"), F.col("mass").alias("mass_y"), F.col("t_in").alias("t_old"), F.col("vo").alias("vo_old"))
    masses = state.groupBy("com").agg(F.sum("ticks").alias("mass_b")).withColumnRenamed("com", "b")
    who = who.join(own, "y").join(masses, "b", "left").withColumn("mass_b", F.coalesce("mass_b", F.lit(0).cast("long")))
    mover = F.col("y") == F.col("v")
    who = cut(who.withColumns({
        "now": F.when(mover, F.col("b")).otherwise(F.col("cy")),
        "mass_new": F.when(mover, F.col("mass_b")).when(F.col("cy") == F.col("a"), F.col("mass_y") - F.col("nv")).otherwise(F.col("mass_y") + F.col("nv")),
    }))
    key = ["v", "b", "y"]
    seen = who.select(*key, "now").join(corners.select(F.col("x").alias("y"), F.col("u").alias("p"), F.col("v").alias("q"), "lo", "hi", "ticks"), "y")
    for k in "pq":
        seen = seen.join(com.select(F.col("id").alias(k), F.col("com").alias(f"c{k}")), k).withColumn(f"c{k}", F.when(F.col(k) == F.col("v"), F.col("b")).otherwise(F.col(f"c{k}")))
    t_new = seen.where("cp = now and cq = now").groupBy(*key).agg(F.sum("ticks").alias("t_new"))
    if outside == "strict":
        out = seen.where("cp <> now and cq <> now").select(*key, F.explode(F.array("p", "q")).alias("u"), "lo", "hi")
        vo_new = cover_ticks(out, [*key, "u"]).groupBy(*key).agg(F.sum("ticks").alias("vo_new"))
    else:
        links = ends(prep.cover).select(F.col("id").alias("y"), F.col("nbr").alias("u"), "ticks").join(com.select(F.col("id").alias("u"), F.col("com").alias("cu")), "u")
        out = who.select(*key, "now").join(links, "y").withColumn("cu", F.when(F.col("u") == F.col("v"), F.col("b")).otherwise(F.col("cu")))
        vo_new = out.where("cu <> now").groupBy(*key).agg(F.sum("ticks").alias("vo_new"))
    zero = F.lit(0).cast("long")
    who = who.join(t_new, key, "left").join(vo_new, key, "left").withColumns({"t_new": F.coalesce("t_new", zero), "vo_new": F.coalesce("vo_new", zero)})
    who = who.withColumn("new", score_ppb(F.col("t_new"), F.col("vt_all"), F.col("t_all"), F.col("mass_new") + F.col("vo_new")))
    change = F.col("new") - F.col("old")
    if gain != "exact":
        got = who.groupBy("v", "a", "b").agg(F.sum(change).cast("long").alias("gain"))
        return got
    # what a far member would have: its own counts, a changed presence
    shifted = score_ppb(F.col("t_old"), F.col("vt_all"), F.col("t_all"), F.col("mass_new") + F.col("vo_old"))
    as_far = F.when(F.col("y") == F.col("v"), zero).otherwise(shifted - F.col("old"))
    close = who.groupBy("v", "a", "b", "nv").agg(F.sum(change).alias("close"), F.sum(as_far).alias("counted_as_far"), F.max(F.when(F.col("y") == F.col("v"), F.col("old"))).alias("old_v"), F.max(F.when(F.col("y") == F.col("v"), F.struct("t_old", "vt_all", "t_all", "mass_y", "vo_old"))).alias("mine"))
    wanted = moves.select(F.col("a").alias("com"), (-F.col("nv")).alias("shift")).unionByName(moves.where("b >= 0").select(F.col("b").alias("com"), F.col("nv").alias("shift"))).distinct()
    others = state.where("t_in > 0").join(wanted, "com").where("mass + shift + vo > 0")
    far = others.groupBy("com", "shift").agg(F.sum(score_ppb(F.col("t_in"), F.col("vt_all"), F.col("t_all"), F.col("mass") + F.col("shift") + F.col("vo")) - F.col("ppb")).alias("far"))
    return _with_far(close, far)


def _with_far(close: DataFrame, far: DataFrame) -> DataFrame:
    """Adds the far members of both communities; the mover is no far member of its own."""
    zero = F.lit(0).cast("long")
    fa = far.select(F.col("com").alias("ka"), F.col("shift").alias("sa"), F.col("far").alias("far_a"))
    fb = far.select(F.col("com").alias("kb"), F.col("shift").alias("sb"), F.col("far").alias("far_b"))
    got = close.join(fa, (F.col("a") == F.col("ka")) & (F.col("sa") == -F.col("nv")), "left").join(fb, (F.col("b") == F.col("kb")) & (F.col("sb") == F.col("nv")), "left")
    m = F.col("mine")
    rest = m["mass_y"] - F.col("nv") + m["vo_old"]
    itself = F.when((m["t_old"] > 0) & (rest > 0), score_ppb(m["t_old"], m["vt_all"], m["t_all"], rest) - F.col("old_v")).otherwise(zero)
    total = F.col("close") + F.coalesce("far_a", zero) + F.coalesce("far_b", zero) - itself - F.col("counted_as_far")
    return got.select("v", "a", "b", total.cast("long").alias("gain"))


def best_moves(gains: DataFrame) -> DataFrame:
    """(v, a, b, gain) of each vertex's best move that gains; transfers before leaving, then the least target."""
    best = F.max(F.struct("gain", F.when(F.col("b") >= 0, 1).otherwise(0).alias("transfer"), (-F.col("b")).alias("neg"), "a")).alias("m")
    return gains.where("gain > 0").groupBy("v").agg(best).select("v", "m.a", (-F.col("m.neg")).alias("b"), "m.gain")


def apply_moves(labels: DataFrame, moves: DataFrame) -> DataFrame:
    """Make all moves at once; every community then takes its least member's id."""
    moved = labels.select("id", "com").join(moves.select(F.col("v").alias("id"), "b"), "id", "left").select("id", F.coalesce("b", "com").alias("at"))
    return moved.join(moved.groupBy("at").agg(F.min("id").alias("com")), "at").select("id", "com")


def converged(old: int, new: int, theta: float) -> bool:
    """Whether the relative gain falls short of theta; from 0, any gain goes on."""
    return new <= old if old == 0 else (new - old) < theta * old


def refine(prep: Prepared, labels: DataFrame, theta: float = 0.01, gain: str = "exact", outside: str = "strict", max_rounds: int | None = None) -> Refined:
    """Rounds of simultaneous moves until the relative gain falls below theta; the best partition is kept.

    ``converged`` says whether the theta rule (or a round without moves) ended
    them, rather than ``max_rounds``. With theta 0 rounds go on while the score
    doesn't fall; should it stand still for ``LONGEST`` rounds, that is an error.
    """
    state = cut(cohesion_terms(prep, labels.select("id", "com"), outside))
    total = int(state.agg(F.coalesce(F.sum("ppb"), F.lit(0))).first()[0])
    count = lambda df: df.select("com").distinct().count()
    best = Refined(state.select("id", "com"), total, [{"round": 0, "ppb_sum": total, "moves": 0}], counts=[count(state)])
    k = 0
    while max_rounds is None or k < max_rounds:
        k += 1
        if k > LONGEST:
            raise RuntimeError(f"no end after {LONGEST} rounds")
        moves = cut(best_moves(move_gains(prep, state, gain, outside)))
        n = moves.count()
        if n == 0:
            best.converged = True
            break
        state = cut(cohesion_terms(prep, cut(apply_moves(state, moves)), outside))
        new = int(state.agg(F.coalesce(F.sum("ppb"), F.lit(0))).first()[0])
        best.trace.append({"round": k, "ppb_sum": new, "moves": n})
        best.counts.append(count(state))
        done = converged(total, new, theta)
        if new > best.ppb_sum:
            best.labels, best.ppb_sum = state.select("id", "com"), new
        total = new
        if done:
            best.converged = True
            break
    return best
