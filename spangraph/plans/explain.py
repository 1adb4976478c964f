"""Looking at plans."""

from __future__ import annotations

import contextlib
import io

from pyspark.sql import DataFrame


def plan_text(df: DataFrame, mode: str = "formatted") -> str:
    """The physical plan as text."""
    out = io.StringIO()
    with contextlib.redirect_stdout(out):
        df.explain(mode)
    return out.getvalue()


def breaches(df: DataFrame) -> list[str]:
    """What shouldn't be in a plan at scale: products and nested loops."""
    text = plan_text(df, "simple")
    return [x for x in ("CartesianProduct", "BroadcastNestedLoopJoin") if x in text]
