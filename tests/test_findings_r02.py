"""What the second review found: tests that failed before."""

import random
import re
from itertools import combinations, product

import duckdb
import pytest
from pyspark.sql import functions as F

from spangraph import workloads
from spangraph.operators import exchange, triangles, view
from spangraph.operators.detect import Communities
from spangraph.schemas import SpanGraph, Window
from spangraph.sources import graphs
from spangraph.sources.meetings import meetings


def rows(df, *cols):
    return sorted(tuple(r) for r in df.select(*cols).collect())


@pytest.fixture(scope="module")
def many_customers(spark, tmp_path_factory):
    d = str(tmp_path_factory.mktemp("customers"))
    ids = spark.range(30_000)
    ids.select(F.col("id").alias("c_custkey"), (F.col("id") * 7 % 25).cast("int").alias("c_nationkey")).write.parquet(f"{d}/customer.parquet")
    at = F.expr("cast(timestamp '1996-03-01' + make_dt_interval(cast(id * 37 % 900 + k * 200 as int)) as timestamp_ntz)")
    ids.crossJoin(spark.range(2).withColumnRenamed("id", "k")).select(F.col("id").alias("o_custkey"), at.alias("o_orderdate")).write.parquet(f"{d}/orders.parquet")
    return d


def test_planted_sends_few_rows_and_broadcasts_none(spark, many_customers):
    e = graphs.planted(spark, many_customers).edges
    assert rows(e, *e.columns) == rows(graphs.planted(spark, many_customers, False).edges, *e.columns) != []
    assert "Broadcast" not in e._jdf.queryExecution().sparkPlan().toString()


@pytest.mark.parametrize("limit", [1, 7, 333, 2000, 40_000, 99_999, 100_000])
def test_blocks_hold_every_wanted_residue(spark, limit):
    asked = {}
    for a, block in graphs._asked(spark.range(0, 300_000, 4_999).withColumnRenamed("id", "a_id"), limit).collect():
        asked.setdefault(a, []).append(block)
    for a, blocks in asked.items():
        start = -7919 * a % 100_000
        want = {(start + k) % 100_000 // limit for k in ({0, limit - 1} | {k for k in range(0, limit, max(1, limit // 97))} | {k for k in (99_999 - start, 100_000 - start) if 0 <= k < limit})}
        assert want == set(blocks) and len(blocks) == len(want) <= 3


def test_a_falling_score_has_its_gain_rounded_to_zero(spark):
    trace = [{"round": 0, "ppb_sum": 7, "moves": 0}, {"round": 1, "ppb_sum": 9, "moves": 2}, {"round": 2, "ppb_sum": 8, "moves": 1}]
    found = Communities(None, 9, trace, None, True, [3, 2, 2])
    gains = [r["rel_gain"] for r in workloads._trace(spark, found).orderBy("round").collect()]
    assert gains == [r[0] for r in duckdb.sql("SELECT ((t - p) * 1000000000 // p)::BIGINT FROM (VALUES (0, 7, NULL), (1, 9, 7), (2, 8, 9)) x(k, t, p) ORDER BY k").fetchall()]


@pytest.fixture(scope="module")
def busy_bins(spark, tmp_path_factory):
    d = str(tmp_path_factory.mktemp("events"))
    at = F.expr("cast(timestamp '2024-01-03' + make_dt_interval(cast(id % 4 * 9 + id % 3 as int), 0, cast(id * 7 % 40 as int)) as timestamp_ntz)")
    rare = lambda n, c: F.when(F.col("id") % n != 0, c)
    spark.range(400).select(F.col("id").alias("event_id"), rare(41, at).alias("ts"), rare(37, F.pmod(F.col("id") * 13, F.lit(29)) - 3).alias("user_id"), rare(43, F.element_at(F.array(F.lit("a"), F.lit("b")), (F.col("id") % 2 + 1).cast("int"))).alias("event_type")).write.parquet(f"{d}/events.parquet")
    return d


def test_routing_of_coactivity_makes_no_pairs_to_shuffle(spark, busy_bins):
    g = graphs.coactivity(spark, busy_bins)
    e = graphs._co_days(spark, busy_bins).groupBy("src", "dst").agg(F.min("d").alias("s"), F.max("d").alias("f"))
    assert rows(g.edges, "src", "dst", "s", "f") == rows(e, "src", "dst", "s", "f") != []
    assert rows(g.vertices, "id", "s", "f") == rows(view.hull_vertices(e), "id", "s", "f")
    packed = view.pack_routing(g)
    assert rows(packed, "id", "s", "f", "nbrs") == rows(view.pack_routing(SpanGraph(view.hull_vertices(e), e)), "id", "s", "f", "nbrs")
    assert "Join" not in packed._jdf.queryExecution().sparkPlan().toString()


def test_meetings_take_the_time_of_the_lesser_user(spark):
    seen = [(u * 7 % 11 - 2, c, u * 5 % 13 + c) for u in range(24) for c in range(3) if (u + c) % 4] + [(2**62, 9, 1), (-(2**62), 9, 4), (5, 9, 3), (None, 9, 9), (6, None, 9)]
    want = {}
    for u, c, d in seen:
        for v, e, _ in seen:
            if None not in (u, v, c) and c == e and u < v:
                want.setdefault((u, v), []).append(d)
    want = sorted((*p, min(ds), max(ds)) for p, ds in want.items())
    got = {k: meetings(spark.createDataFrame(seen, "u long, c long, d long"), ["c"], k) for k in ("edges", "tables")}
    assert rows(got["edges"], "src", "dst", "s", "f") == want
    assert sorted((r.id, *n) for r in got["tables"].collect() for n in r.nbrs) == sorted(want + [(v, u, s, f) for u, v, s, f in want])
    assert rows(meetings(spark.createDataFrame([], "u long, c long, d long"), ["c"], "edges"), "src") == []


def _spans(seed, overlapping=False):
    """Edges of a random graph, some of two spans, ids far apart."""
    rng = random.Random(seed)
    ids = [-(2**62), -7, *range(0, 90, 3), 2**62]
    for a, b in combinations(ids, 2):
        if rng.random() < 0.45:
            s, f = sorted(rng.sample(range(1, 13), 2))
            yield a, b, s, f
            if rng.random() < 0.2:
                yield (a, b, f, f + 3) if overlapping else (a, b, f + 2, f + 3)


@pytest.mark.parametrize("plan", ["full_exchange", "low_to_high"])
@pytest.mark.parametrize("overlapping", [False, True])
@pytest.mark.parametrize("piece, at_once, entries", [(16_384, 2_000_000, 4_000_000), (3, 5, 40)])
def test_exchange_sends_tables_to_groups_and_lists_triangles_once(spark, monkeypatch, plan, overlapping, piece, at_once, entries):
    monkeypatch.setattr(exchange, "PIECE", piece)
    monkeypatch.setattr(exchange, "AT_ONCE", at_once)
    monkeypatch.setattr(exchange, "GROUP_ENTRIES", entries)
    e = list(_spans(5, overlapping))
    win = Window(2, 11)
    near = {}
    for a, b, s, f in e:
        if s <= win.hi and f >= win.lo:
            near.setdefault((a, b), []).append((max(s, win.lo), min(f, win.hi)))
    want = set()
    for a, b, c in combinations(sorted({v for p in near for v in p}), 3):
        for ab, ac, bc in product(near.get((a, b), []), near.get((a, c), []), near.get((b, c), [])):
            lo, hi = max(ab[0], ac[0], bc[0]), min(ab[1], ac[1], bc[1])
            if lo <= hi:
                want.add((a, b, c, lo, hi, hi - lo + 1))
    history = SpanGraph(None, spark.createDataFrame(e, "src long, dst long, s long, f long"))
    seen = view.window_view(SpanGraph(view.hull_vertices(history.edges), history.edges), win)
    got = triangles.triangles(seen, plan)
    assert rows(got, "a", "b", "c", "lo", "hi", "ticks") == sorted(want)
    wedges = re.findall(r"(?:Join|Aggregate)[^\n]*", got._jdf.queryExecution().optimizedPlan().toString())
    assert not [x for x in wedges if "lo2" in x or "z#" in x]
    if plan == "full_exchange":
        assert not wedges


def test_exchange_of_no_edges_and_of_loops(spark):
    for e in ([], [(1, 1, 1, 5), (None, 2, 1, 5), (1, 2, 1, 5)]):
        edges = spark.createDataFrame(e, "src long, dst long, s long, f long")
        seen = view.window_view(SpanGraph(view.hull_vertices(edges), edges), Window(1, 9))
        for plan in ("full_exchange", "low_to_high"):
            assert rows(triangles.triangles(seen, plan), "a") == []
