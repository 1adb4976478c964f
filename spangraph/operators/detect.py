"""The whole query: communities of a graph in a window."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame

from spangraph.operators.measures import prepare
from spangraph.operators.refine import refine
from spangraph.operators.seeding import seed_stars
from spangraph.operators.view import time_blind, window_view
from spangraph.schemas import Prepared, SpanGraph, Window


@dataclass
class Communities:
    """labels (id, com), the score sum in ppb, the rounds, whether they came to their end, and communities by round."""

    labels: DataFrame
    ppb_sum: int
    trace: list[dict]
    prepared: Prepared
    converged: bool
    counts: list[int]


def communities(g: SpanGraph, win: Window, *, theta: float = 0.01, gain: str = "exact", outside: str = "strict", seeding: str = "ranked", plan: str = "oriented_wedges", scope: str = "intersect", blind: bool = False, max_rounds: int | None = None) -> Communities:
    """Restrict to the window, count once, seed stars, refine.

    ``theta`` of infinity keeps the seeds; ``blind`` ignores the spans inside the
    window, which is the metric of a graph without time.
    """
    view = window_view(g, win, scope)
    prep = prepare(time_blind(view) if blind else view, plan)
    seeds = seed_stars(prep, seeding)
    done = refine(prep, seeds, theta, gain, outside, 0 if theta == float("inf") else max_rounds)
    return Communities(done.labels, done.ppb_sum, done.trace, prep, done.converged or theta == float("inf"), done.counts)
