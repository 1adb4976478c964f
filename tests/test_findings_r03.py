"""What the third review found: tests that failed before."""

from itertools import combinations

import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from spangraph.operators import exchange, triangles, view
from spangraph.schemas import SpanGraph, Window
from spangraph.sources import graphs

PLANS = ["full_exchange", "low_to_high"]


def rows(df, *cols):
    return sorted(tuple(r) for r in df.select(*cols).collect())


def _tally(*_):
    """In place of a receiver: how many rows it was sent."""

    def run(batches):
        n = sum(b.num_rows for b in batches)
        yield pa.RecordBatch.from_arrays([pa.array([n if k == "a" else 0], pa.int64()) for k in ("a", "b", "c", "lo", "hi")], ["a", "b", "c", "lo", "hi"])

    return run


@pytest.fixture(scope="module")
def busy_bins(spark, tmp_path_factory):
    d = str(tmp_path_factory.mktemp("events"))
    at = F.expr("cast(timestamp '2024-01-03' + make_dt_interval(cast(id % 7 * 4 + id % 3 as int), 0, cast(id * 7 % 40 as int)) as timestamp_ntz)")
    spark.range(600).select(F.col("id").alias("event_id"), F.when(F.col("id") % 41 != 0, at).alias("ts"), F.when(F.col("id") % 37 != 0, F.pmod(F.col("id") * 13, F.lit(31)) - 3).alias("user_id"), F.when(F.col("id") % 43 != 0, F.lit("a")).alias("event_type")).write.parquet(f"{d}/events.parquet")
    return d


@pytest.mark.parametrize("plan", PLANS)
def test_a_table_is_kept_once_for_all_groups(spark, monkeypatch, plan):
    """Disk grows with the tables: a receiver's group is shuffled its own alone, however many groups there are."""
    edges = spark.createDataFrame([(a, b, 1, 5) for a, b in combinations(range(40), 2) if (a + b) % 3], "src long, dst long, s long, f long")
    seen = view.window_view(SpanGraph(view.hull_vertices(edges), edges), Window(1, 9))
    monkeypatch.setattr(exchange, "_receiver", _tally)
    for entries in (4_000_000, 100):
        monkeypatch.setattr(exchange, "GROUP_ENTRIES", entries)
        assert triangles.triangles(seen, plan).agg(F.sum("a")).first()[0] == 40


@pytest.mark.parametrize("plan", PLANS)
@pytest.mark.parametrize("entries, piece, block", [(4_000_000, 16_384, 8 << 20), (30, 4, 1)])
def test_exchange_of_coactivity_shuffles_no_edge(spark, busy_bins, monkeypatch, plan, entries, piece, block):
    for name, value in (("GROUP_ENTRIES", entries), ("PIECE", piece), ("BLOCK", block)):
        monkeypatch.setattr(exchange, name, value)
    made, kept = [], exchange.cut
    monkeypatch.setattr(exchange, "cut", lambda df, **o: (made.append(df), kept(df, **o))[1])
    seen = view.window_view(graphs.coactivity(spark, busy_bins), Window(6, 20))
    cols = ("a", "b", "c", "lo", "hi", "ticks")
    want = rows(triangles.triangles(view.View(seen.vertices, seen.edges, seen.window)), *cols)
    assert rows(triangles.triangles(seen, plan), *cols) == want != []
    # lists of cells are shuffled, to be grouped and to be sent; from the pairs on, nothing
    assert made[0]._jdf.queryExecution().sparkPlan().toString().split("MapInArrow")[1].count("Exchange") == 0
    assert "dst" not in made[0]._jdf.queryExecution().optimizedPlan().toString()


def test_a_view_has_its_sources_tables(spark, busy_bins):
    g = graphs.coactivity(spark, busy_bins)
    for win in (Window(6, 20), Window(1, 4), Window(90, 91)):
        seen = view.window_view(g, win)
        got = seen.tables.select("id", F.inline("nbrs")).select("id", "nbr", F.greatest("s", F.lit(win.lo)).alias("lo"), F.least("f", F.lit(win.hi)).alias("hi")).where("lo <= hi")
        assert rows(got, "id", "nbr", "lo", "hi") == rows(view.ends(seen.edges), "id", "nbr", "lo", "hi")
    assert view.window_view(g, Window(6, 20), "span").tables is None and view.time_blind(seen).tables is None


def test_thin_ends_of_the_number_range(spark):
    """Packed tables hold spans and ids as far apart as longs can be."""
    far = 2**62
    edges = spark.createDataFrame([(a, b, -far, far) for a, b in combinations((-far, -1, 0, far), 2)], "src long, dst long, s long, f long")
    seen = view.window_view(SpanGraph(view.hull_vertices(edges), edges), Window(-far, far))
    for plan in PLANS:
        assert rows(triangles.triangles(seen, plan), "a", "b", "c", "lo", "hi") == [(*t, -far, far) for t in combinations((-far, -1, 0, far), 3)]
