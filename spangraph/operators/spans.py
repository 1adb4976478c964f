"""Interval algebra on closed integer ticks: a span [s, f] has f - s + 1 of them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from spangraph.schemas import Window

#: What each border rule adds to the two ends to make them closed.
_BORDERS = {"closed": (0, 0), "left_open": (1, 0), "right_open": (0, -1), "open": (1, -1)}


def span_ticks(s: Column, f: Column) -> Column:
    """Ticks of [s, f]; none if it ends before it starts."""
    return F.greatest(f - s + 1, F.lit(0))


def span_length(s: Column, f: Column) -> Column:
    """Length on a continuous clock."""
    return F.greatest((f - s).cast("double"), F.lit(0.0))


def meet(*spans: tuple[Column, Column]) -> tuple[Column, Column]:
    """Ends of the intersection; empty if the first passes the second."""
    if len(spans) == 1:
        return spans[0]
    return F.greatest(*(s for s, _ in spans)), F.least(*(f for _, f in spans))


def observed(df: DataFrame, win: Window, s: str = "s", f: str = "f") -> DataFrame:
    """Rows that the window meets, with lo, hi and ticks of the observed span in place of s and f."""
    lo, hi = F.greatest(F.col(s), F.lit(win.lo)), F.least(F.col(f), F.lit(win.hi))
    rest = [c for c in df.columns if c not in (s, f)]
    live = df.where((F.col(s) <= win.hi) & (F.col(f) >= win.lo) & (F.col(s) <= F.col(f)))
    return live.select(*rest, lo.alias("lo"), hi.alias("hi"), (hi - lo + 1).alias("ticks"))


def presence(df: DataFrame, win: Window) -> DataFrame:
    """Observed rows with the share of the window in which each is present."""
    return observed(df, win).withColumn("ratio", F.col("ticks") / F.lit(win.ticks))


def to_closed(s: Column, f: Column, bounds: str) -> tuple[Column, Column]:
    """Closed ends of a span under a border rule; equal ends stand for that instant."""
    a, b = _BORDERS[bounds]
    return F.when(s == f, s).otherwise(s + a), F.when(s == f, f).otherwise(f + b)


def to_ticks(ts: Column, unit: str, origin: str = "1970-01-01") -> Column:
    """A time as a tick: whole units since the origin (months count from its month)."""
    if unit == "month":
        at = F.to_timestamp(F.lit(origin))
        return ((F.year(ts) - F.year(at)) * 12 + F.month(ts) - F.month(at)).cast("long")
    if unit == "day":
        return F.datediff(ts, F.to_date(F.lit(origin))).cast("long")
    seconds = F.unix_timestamp(ts.cast("timestamp")) - F.unix_timestamp(F.to_timestamp(F.lit(origin)))
    return F.floor(seconds / {"second": 1, "minute": 60, "hour": 3600}[unit]).cast("long")


def cover_ticks(df: DataFrame, keys: list[str], name: str = "ticks", lo: str = "lo", hi: str = "hi") -> DataFrame:
    """Ticks of the union of each key's spans, by one sweep over sorted spans."""
    before = W.partitionBy(*keys).orderBy(lo, hi).rowsBetween(W.unboundedPreceding, -1)
    fresh = F.greatest(F.lit(0), F.col(hi) - F.greatest(F.col(lo) - 1, F.coalesce(F.max(hi).over(before), F.col(lo) - 1)))
    return df.select(*keys, fresh.alias("_fresh")).groupBy(*keys).agg(F.sum("_fresh").cast("long").alias(name))


def coalesce_spans(df: DataFrame, keys: list[str], adjacent: bool = True, s: str = "s", f: str = "f") -> DataFrame:
    """Disjoint spans of each key: overlapping (and adjacent) ones become one; numbered from 0."""
    reach = F.max(f).over(W.partitionBy(*keys).orderBy(s, f).rowsBetween(W.unboundedPreceding, -1))
    marked = df.where(F.col(s) <= F.col(f)).withColumn("_new", F.when(F.col(s) > reach + (1 if adjacent else 0), 1).otherwise(F.when(reach.isNull(), 1).otherwise(0)))
    island = F.sum("_new").over(W.partitionBy(*keys).orderBy(s, f, F.desc("_new")).rowsBetween(W.unboundedPreceding, 0)) - 1
    return marked.withColumn("span_no", island.cast("long")).groupBy(*keys, "span_no").agg(F.min(s).alias(s), F.max(f).alias(f))


def relation(s1: Column, f1: Column, s2: Column, f2: Column) -> dict[str, Column]:
    """Tests of how one span stands to another."""
    return {
        "overlaps": (s1 <= f2) & (s2 <= f1),
        "contains": (s1 <= s2) & (f2 <= f1),
        "during": (s2 <= s1) & (f1 <= f2),
        "meets": f1 + 1 == s2,
        "precedes": f1 < s2,
    }
