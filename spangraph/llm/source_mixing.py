"""Mixing sources to target weights by proportionate fair scheduling.

A source's documents, in id order, are cut into blocks of ``BLOCK``. With weight
w, the j-th block (from 0) of a source is released at slot floor(j / w) and due by
slot ceil((j + 1) / w). Of the released blocks, the one due first takes the slot
(ties: the larger weight, then the name). On one line of slots and with weights
that sum to one, every block meets its window, so after any number of slots a
source has less than one block more or less than its share.

Weights are whole numbers out of a period of ``SLOTS`` slots, or more where the
least weight needs more, so the schedule repeats. One period is worked out on the
driver from the weights alone; its length has nothing to do with the data. Placing the documents is DataFrame
work: their rank within a source gives the block, the block gives the slot, and
the rank among the slots that are filled gives the position. When a source runs
out, its slots close up, and the others go on in their proportions.

Every document appears once. ``repeats`` says how often a source would have to
be read to hold its weight to the end.
"""

from __future__ import annotations

from fractions import Fraction
from math import ceil, floor

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from spangraph.llm.common import ranked, settle, small, unused

#: Documents of a block.
BLOCK = 16
#: Fewest and most slots of a period, and most sources.
SLOTS, MOST_SLOTS = 4096, 1 << 20
MOST_SOURCES = 1 << 16
#: The name that stands for a null source.
NO_SOURCE = ""


def whole_weights(weights: dict[str, float], slots: int = SLOTS) -> dict[str, int]:
    """Weights as whole numbers, at least one each, that sum to ``slots``.

    Largest remainders get the slots left over; ties go by name.
    """
    if not weights:
        return {}
    if len(weights) > slots:
        raise ValueError(f"{len(weights)} sources need more than {slots} slots a period")
    if any(w <= 0 for w in weights.values()):
        raise ValueError("weights must be positive")
    total = sum(map(Fraction, weights.values()))
    spare = slots - len(weights)
    shares = {s: Fraction(w) / total * slots for s, w in weights.items()}
    out = {s: max(1, floor(x)) for s, x in shares.items()}
    order = sorted(shares, key=lambda s: (-(shares[s] - floor(shares[s])), s))
    k = 0
    while sum(out.values()) < slots:
        out[order[k % len(order)]] += 1
        k += 1
    while sum(out.values()) > slots:
        most = max(out, key=lambda s: (out[s] - shares[s] if out[s] > 1 else Fraction(-slots), s))
        out[most] -= 1
    assert spare >= 0
    return out


def period_slots(weights: dict[str, float]) -> int:
    """Slots of a period in which the least weight still has 16 or more: a power of two.

    Rounding then changes no weight by over a thirty-second of it. Weights too
    uneven for ``MOST_SLOTS`` are an error, not a silent change of the targets.
    """
    if not weights or min(weights.values()) <= 0:
        return SLOTS
    need = ceil(16 * sum(map(Fraction, weights.values())) / Fraction(min(weights.values())))
    if need > MOST_SLOTS:
        raise ValueError(f"the least weight needs a period of {need} slots; at most {MOST_SLOTS} are worked out")
    return max(SLOTS, 1 << (need - 1).bit_length())


def schedule(weights: dict[str, int]) -> list[tuple[str, int]]:
    """(source, block of the period) for each slot of one period, earliest deadline first."""
    slots = sum(weights.values())
    window = lambda s, j: (j * slots // weights[s], -(-(j + 1) * slots // weights[s]))
    waiting: dict[int, list[str]] = {}
    for s in weights:
        waiting.setdefault(0, []).append(s)
    import heapq

    ready: list[tuple[int, int, str]] = []
    done = dict.fromkeys(weights, 0)
    out = []
    for slot in range(slots):
        for s in waiting.pop(slot, ()):
            heapq.heappush(ready, (window(s, done[s])[1], -weights[s], s))
        due, _, s = heapq.heappop(ready)
        assert slot < due, "a block misses its deadline"
        out.append((s, done[s]))
        done[s] += 1
        if done[s] < weights[s]:
            release = window(s, done[s])[0]
            if release <= slot + 1:
                waiting.setdefault(slot + 1, []).append(s)
            else:
                waiting.setdefault(release, []).append(s)
    return out


def tempered(sizes: dict[str, int], power: float = 0.5) -> dict[str, float]:
    """Weights in proportion to a power of each source's size."""
    return {s: float(n) ** power for s, n in sizes.items()}


def source_sizes(docs: DataFrame, source_col: str = "source") -> dict[str, int]:
    """Documents of each source. There are at most ``MOST_SOURCES`` sources, or it is an error."""
    rows = docs.groupBy(F.coalesce(F.col(source_col).cast("string"), F.lit(NO_SOURCE)).alias("s")).count().limit(MOST_SOURCES + 1).collect()
    if len(rows) > MOST_SOURCES:
        raise ValueError(f"more than {MOST_SOURCES} sources")
    return {r["s"]: r["count"] for r in rows}


def repeats(sizes: dict[str, int], weights: dict[str, int]) -> dict[str, Fraction]:
    """Times each source is read if all weights hold until the last new document."""
    slots = sum(weights.values())
    if not sizes:
        return {}
    length = max(Fraction(n * slots, weights[s]) for s, n in sizes.items())
    return {s: length * weights[s] / slots / n for s, n in sizes.items()}


def _table(spark: SparkSession, **columns: pa.Array) -> DataFrame:
    """A table by way of Arrow: Python rows would start a second set of Python workers in each executor."""
    return spark.createDataFrame(pa.table(columns))


def mixed(docs: DataFrame, weights: dict[str, float] | None = None, block: int = BLOCK, slots: int | None = None, id_col: str = "doc_id", source_col: str = "source") -> DataFrame:
    """(id, source, block, slot, position) of every document.

    Without ``weights``, each source weighs the square root of its size. Sources
    that ``weights`` leaves out are an error. A null source is one of its own
    (weight under the empty name). Null ids come first in their source; rows that
    repeat an id keep a position each. An empty table gives no rows. Other
    columns are ignored.
    """
    spark = docs.sparkSession
    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.coalesce(F.col(source_col).cast("string"), F.lit(NO_SOURCE)).alias("source"))
    sizes = source_sizes(rows, "source")
    given = tempered(sizes) if weights is None else weights
    if missing := set(sizes) - set(given):
        raise ValueError(f"no weight for sources {sorted(missing)[:5]}")
    given = {s: given[s] for s in sizes}
    slots = slots or period_slots(given)
    shares = whole_weights(given, slots)
    plan = schedule(shares)
    of, turns = [s for s, _ in plan], [k for _, k in plan]
    period = _table(spark, plan_source=pa.array(of, pa.string()), turn=pa.array(turns, pa.int64()), at=pa.array(range(len(plan)), pa.int64()), share=pa.array([shares[s] for s in of], pa.int64()))
    blocks = ranked(rows, ["source"], ["id"], "rank").withColumn("block", F.floor(F.col("rank") / block).cast("long"))
    each = _table(spark, share_source=pa.array(list(shares), pa.string()), own=pa.array(list(shares.values()), pa.int64()))
    blocks = blocks.join(F.broadcast(each), F.col("source") == F.col("share_source")).drop("share_source")
    blocks = blocks.withColumns({"turn": F.pmod("block", "own"), "cycle": F.floor(F.col("block") / F.col("own")).cast("long")})
    placed = blocks.join(F.broadcast(period), (F.col("source") == F.col("plan_source")) & (blocks["turn"] == period["turn"]))
    placed = placed.select("id", "source", "rank", "block", (F.col("cycle") * slots + F.col("at")).alias("slot"))
    out = ranked(placed, [], ["slot", "rank"], "position")
    return out.select(F.col("id").alias(id_col), "source", "block", "slot", "position")


def in_mixed_order(docs: DataFrame, weights: dict[str, float] | None = None, block: int = BLOCK, id_col: str = "doc_id", source_col: str = "source") -> DataFrame:
    """``docs`` sorted by their position in the mix, so files read in order give it.

    Rows that share an id take the least position of that id; null ids come first.
    """
    key, place = unused("key", docs), unused("place", docs)
    at = settle(mixed(docs, weights, block, None, id_col, source_col).groupBy(F.col(id_col).alias(key)).agg(F.min("position").alias(place)), "order")
    return docs.join(small(at, at.count()), F.col(id_col).cast("long") == F.col(key), "left").orderBy(F.col(place).asc_nulls_first()).drop(key, place)
