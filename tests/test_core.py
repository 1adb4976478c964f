"""Golden values, agreement of plans, and SQL twins on the smallest tables."""

import random
from itertools import combinations

import duckdb
import pytest
from pyspark.sql import functions as F

from spangraph import workloads
from spangraph.operators import measures, refine, seeding, spans, triangles, view
from spangraph.schemas import Window
from spangraph.sources.tables import from_rows

TOY_V = [(1, 1, 9), (2, 2, 6), (3, 2, 5), (4, 1, 6), (5, 3, 8), (6, 4, 9), (7, 7, 9)]
TOY_E = [(1, 2, 2, 6), (1, 3, 2, 5), (2, 3, 3, 5), (3, 4, 2, 4), (2, 4, 4, 6), (4, 5, 3, 6), (4, 6, 4, 6), (5, 6, 5, 8), (6, 7, 7, 9)]


@pytest.fixture(scope="module")
def toy(spark):
    return measures.prepare(view.window_view(from_rows(spark, TOY_V, TOY_E), Window(2, 6)))


def rows(df, *cols):
    return sorted(tuple(r) for r in df.select(*cols).collect())


def test_toy_counts_and_clustering(toy):
    assert rows(toy.vertices, "id", "ticks", "degree", "t_all", "vt_all") == [(1, 5, 2, 3, 6), (2, 5, 3, 4, 7), (3, 4, 3, 4, 7), (4, 5, 4, 3, 6), (5, 4, 2, 2, 4), (6, 3, 2, 2, 4)]
    want = [(1, 3), (2, 7), (3, 7), (4, 12), (5, 2), (6, 2)]
    for plan in ("sweep", "wedges"):
        assert rows(measures.span_clustering(toy, plan), "id", "cap") == want


def test_toy_stars_scores_and_moves(toy):
    stars = seeding.seed_stars(toy)
    assert rows(stars, "id", "com", "hub") == [(1, 1, 1), (2, 1, 1), (3, 1, 1), (4, 4, 5), (5, 4, 5), (6, 4, 5)]
    labels = stars.select("id", "com")
    assert measures.partition_score(toy, labels).first()[0] == 608440170
    assert measures.partition_score(toy, labels, "anchored").first()[0] == 588043900
    assert measures.partition_score(toy, labels, norm="count").first()[0] == 527314814
    for outside in ("strict", "anchored"):
        assert refine.refine(toy, stars, outside=outside).trace == [{"round": 0, "ppb_sum": {"strict": 3163888887, "anchored": 3057828281}[outside], "moves": 0}]


def test_exact_gain_is_the_score_difference(spark):
    rng = random.Random(5)
    v = [(i, rng.randint(0, 4), rng.randint(5, 9)) for i in range(9)]
    e = [(a, b, s, s + rng.randint(0, 6)) for a, b in combinations(range(9), 2) if rng.random() < 0.6 for s in [rng.randint(0, 6)]]
    prep = measures.prepare(view.window_view(from_rows(spark, v, e), Window(1, 8)))
    com = {i: i % 3 for i in range(9)}
    frame = lambda c: spark.createDataFrame(list(c.items()), "id long, com long")
    for outside in ("strict", "anchored"):
        state = measures.cohesion_terms(prep, frame(com), outside)
        before = state.agg(F.sum("ppb")).first()[0]
        got = refine.move_gains(prep, state, "exact", outside).collect()
        for m in rng.sample(got, 4):
            after = measures.cohesion(prep, frame(com | {m["v"]: m["b"] if m["b"] >= 0 else 99}), outside).agg(F.sum("ppb")).first()[0]
            assert m["gain"] == after - before, (outside, m)


def test_plans_send_differently_but_find_the_same(spark):
    rng = random.Random(3)
    e = [(a, b, s, s + rng.randint(0, 5)) for a, b in combinations(range(14), 2) if rng.random() < 0.4 for s in [rng.randint(0, 9)]]
    v = view.window_view(from_rows(spark, [(i, 0, 20) for i in range(14)], e), Window(2, 11))
    found = [rows(triangles.triangles(v, p), "a", "b", "c", "lo", "hi") for p in ("oriented_wedges", "low_to_high", "full_exchange")]
    assert found[0] == found[1] == found[2] and found[0]
    assert rows(measures.capacity(v, "sweep"), "id", "cap") == rows(measures.capacity(v, "wedges"), "id", "cap")


def test_strict_outside_can_pass_one(spark):
    clique = [(a, b, 0, 0) for a, b in combinations(range(5), 2)]
    out = [(x, 5 + k, 0, 0) for k in range(6) for x in (0, 1)]
    prep = measures.prepare(view.window_view(from_rows(spark, [(i, 0, 0) for i in range(11)], clique + out), Window(0, 0)))
    inside = spark.createDataFrame([(i,) for i in range(5)], "id long")
    assert dict(rows(measures.cohesion_to_set(prep, inside, "strict"), "id", "ppb"))[0] == 1_250_000_000
    assert dict(rows(measures.cohesion_to_set(prep, inside, "anchored"), "id", "ppb"))[0] == 500_000_000


def test_unions_and_empty_graphs(spark):
    df = spark.createDataFrame([("k", 1, 3), ("k", 2, 5), ("k", 7, 7)], "k string, lo long, hi long")
    assert spans.cover_ticks(df, ["k"]).first()["ticks"] == 6
    joined = spans.coalesce_spans(df, ["k"], s="lo", f="hi")
    assert rows(joined, "span_no", "lo", "hi") == [(0, 1, 5), (1, 7, 7)]
    prep = measures.prepare(view.window_view(from_rows(spark, [(1, 0, 3)], [(1, 2, 9, 9)]), Window(0, 3)))
    assert rows(seeding.seed_stars(prep), "id", "com") == [(1, 1)]


def test_triangle_of_one_tick_in_ten(spark):
    v = view.window_view(from_rows(spark, [(i, 4, 4) for i in range(3)], [(0, 1, 4, 4), (0, 2, 4, 4), (1, 2, 4, 4)]), Window(0, 9))
    prep = measures.prepare(v)
    labels = spark.createDataFrame([(i, 0) for i in range(3)], "id long, com long")
    assert measures.partition_score(prep, labels).first()[0] == 10_000_000_000
    assert measures.partition_score(prep, labels, norm="count").first()[0] == 1_000_000_000


@pytest.mark.parametrize("name", ["a10_coalesce_spans_users", "b16_window_batch_planted", "c13_prepared_sharedlines", "d03_terms_strict", "d06_clustering_sharedlines", "e01_seeds_trade", "h11_agreement_seeds_planted", "g09_components_sharedlines"])
def test_sql_twins(spark, sf, name):
    db = duckdb.connect()
    for t in ("customer", "supplier", "orders", "lineitem", "events", "documents"):
        db.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    got = workloads.QUERIES[name](spark, sf)
    out = db.execute(workloads.ORACLES[name])
    cols = [c[0] for c in out.description]
    assert sorted(cols) == sorted(got.columns)
    assert sorted(map(str, out.fetchall())) == sorted(str(tuple(r)) for r in got.select(*cols).collect())
