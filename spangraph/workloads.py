"""Named queries over the given tables: each method on a graph, with its SQL twin where there is one."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from spangraph import oracles as O
from spangraph.operators import baselines, measures, quality, refine, seeding, spans, triangles, view
from spangraph.operators.detect import Communities, communities
from spangraph.plans import surface
from spangraph.schemas import Prepared, SpanGraph, View, Window
from spangraph.sources.graphs import BUILDERS, WINDOWS, truth
from spangraph.streaming import events as streams

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = dict(surface.QUERIES)
ORACLES: dict[str, str] = dict(surface.ORACLES)


def add(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def put(f: Query) -> Query:
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return put


def _view(spark: SparkSession, d: str, graph: str) -> View:
    return view.window_view(BUILDERS[graph](spark, d), WINDOWS[graph])


def _prep(spark: SparkSession, d: str, graph: str) -> Prepared:
    return measures.prepare(_view(spark, d, graph))


def _nations(spark: SparkSession, d: str, prep: Prepared) -> DataFrame:
    return truth(spark, d).join(prep.vertices.select("id"), "id", "left_semi")


# --- graphs, views, degrees -------------------------------------------------
for _g in BUILDERS:
    add(f"w_{_g}_edges", O.query(O.GRAPHS[_g], "SELECT src, dst, s, f FROM e0"))(lambda s, d, g=_g: BUILDERS[g](s, d).edges.select("src", "dst", F.col("s").cast("long").alias("s"), F.col("f").cast("long").alias("f")))
for _g in ("coactivity", "planted", "coorder", "sharedlines", "trade"):
    add(f"b04_vertices_{_g}", O.query(O.GRAPHS[_g], "SELECT id, s, f FROM v0"))(lambda s, d, g=_g: BUILDERS[g](s, d).vertices.select("id", "s", "f"))
    add(f"b09_degree_{_g}", O.query(O.view(_g), "SELECT id, degree FROM deg"))(lambda s, d, g=_g: view.window_degree(_view(s, d, g)))
    add(f"b10_view_vertices_{_g}", O.query(O.view(_g), "SELECT id, lo, hi, ticks FROM vv"))(lambda s, d, g=_g: _view(s, d, g).vertices)
    add(f"b10_view_edges_{_g}", O.query(O.view(_g), "SELECT src, dst, lo, hi, ticks FROM ve"))(lambda s, d, g=_g: _view(s, d, g).edges)
    add(f"c03_triangles_{_g}", O.query(O.counted(_g), "SELECT a, b, c, lo, hi, hi - lo + 1 AS ticks FROM tri"))(lambda s, d, g=_g: triangles.triangles(_view(s, d, g)))

add("a04_vertex_presence_planted", O.query(O.view("planted"), f"SELECT id, lo, hi, ticks, ticks / {WINDOWS['planted'].ticks}.0::DOUBLE AS ratio FROM vv"))(lambda s, d: spans.presence(BUILDERS["planted"](s, d).vertices.select("id", "s", "f"), WINDOWS["planted"]))
add("a05_edge_presence_coorder", O.query(O.view("coorder"), f"SELECT src, dst, lo, hi, ticks, ticks / {WINDOWS['coorder'].ticks}.0::DOUBLE AS ratio FROM ve"))(lambda s, d: spans.presence(BUILDERS["coorder"](s, d).edges.select("src", "dst", "s", "f"), WINDOWS["coorder"]))
add("a09_cover_ticks_runs", O.query(O.GRAPHS["coactivity_runs"], "SELECT src, count(*) AS ticks FROM (SELECT DISTINCT src, unnest(range(s, f + 1)) AS k FROM e0) GROUP BY src"))(lambda s, d: spans.cover_ticks(BUILDERS["coactivity_runs"](s, d).edges, ["src"], lo="s", hi="f"))
add("a10_coalesce_spans_users", O.query(O.GRAPHS["coactivity_runs"], """, tk AS (SELECT DISTINCT src, unnest(range(s, f + 1)) AS k FROM e0), g AS (SELECT *, k - row_number() OVER (PARTITION BY src ORDER BY k) AS i FROM tk)
SELECT src, row_number() OVER (PARTITION BY src ORDER BY min(k)) - 1 AS span_no, min(k) AS s, max(k) AS f FROM g GROUP BY src, i"""))(lambda s, d: spans.coalesce_spans(BUILDERS["coactivity_runs"](s, d).edges.select("src", F.col("s").cast("long").alias("s"), F.col("f").cast("long").alias("f")), ["src"]))
add("b02_validate_planted", O.query(O.GRAPHS["planted"], "SELECT src, dst, e0.s, e0.f FROM e0 JOIN v0 a ON a.id = src JOIN v0 b ON b.id = dst WHERE e0.s < greatest(a.s, b.s) OR e0.f > least(a.f, b.f)"))(lambda s, d: view.validate_history(BUILDERS["planted"](s, d)))
_late = lambda s, d: SpanGraph((g := BUILDERS["planted"](s, d)).vertices, g.edges.select("src", "dst", "s", (F.col("f") + 5).alias("f")))
_LATE = O.GRAPHS["planted"] + ", late AS (SELECT src, dst, e0.s, e0.f + 5 AS f, greatest(a.s, b.s) AS low, least(a.f, b.f) AS high FROM e0 JOIN v0 a ON a.id = src JOIN v0 b ON b.id = dst)"
add("b02_validate_outliving", O.query(_LATE, "SELECT src, dst, s, f FROM late WHERE s < low OR f > high"))(lambda s, d: view.validate_history(_late(s, d)))
add("b02_clip_outliving", O.query(_LATE, "SELECT src, dst, greatest(s, low) AS s, least(f, high) AS f FROM late WHERE greatest(s, low) <= least(f, high)"))(lambda s, d: view.validate_history(_late(s, d), "clip").edges)
add("b08_neighbours_sharedlines", O.query(O.view("sharedlines"), "SELECT vv.id, coalesce(string_agg(nbr::VARCHAR, ',' ORDER BY nbr), '') AS nbrs FROM vv LEFT JOIN (SELECT DISTINCT id, nbr FROM nb) n ON n.id = vv.id GROUP BY vv.id"))(lambda s, d: view.neighbours(_view(s, d, "sharedlines")).select("id", F.array_join("nbrs", ",").alias("nbrs")))
add("a06_triangle_presence_planted", O.query(O.counted("planted"), f"SELECT a, b, c, hi - lo + 1 AS ticks, (hi - lo + 1) / {WINDOWS['planted'].ticks}.0::DOUBLE AS ratio FROM tri"))(lambda s, d: triangles.triangles(_view(s, d, "planted")).select("a", "b", "c", "ticks", (F.col("ticks") / WINDOWS["planted"].ticks).alias("ratio")))
add("a11_left_open_borders", O.query(O.GRAPHS["planted"], "SELECT src, dst, CASE WHEN s = f THEN s ELSE s + 1 END AS s, f FROM e0"))(lambda s, d: (e := BUILDERS["planted"](s, d).edges).select("src", "dst", *(c.alias(n) for n, c in zip("sf", spans.to_closed(F.col("s"), F.col("f"), "left_open")))))
add("a12_month_ticks_of_orders", "SELECT o_orderkey, ((year(o_orderdate) - 1995) * 12 + month(o_orderdate) - 1)::BIGINT AS m, date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE))::BIGINT AS d FROM orders")(lambda s, d: s.read.parquet(f"{d}/orders.parquet").select("o_orderkey", spans.to_ticks(F.col("o_orderdate"), "month", "1995-01-01").alias("m"), spans.to_ticks(F.col("o_orderdate"), "day", "1995-01-01").alias("d")))
add("b05_routing_pack_coactivity", O.query(O.GRAPHS["coactivity"], "SELECT id, count(*) AS entries, sum(s2)::BIGINT AS starts FROM (SELECT src AS id, s AS s2 FROM e0 UNION ALL SELECT dst, s FROM e0) GROUP BY id"))(lambda s, d: view.pack_routing(BUILDERS["coactivity"](s, d)).select("id", F.size("nbrs").cast("long").alias("entries"), F.aggregate("nbrs", F.lit(0).cast("long"), lambda a, n: a + n["s"]).alias("starts")))
add("b07_routing_window_coactivity", O.query(O.view("coactivity"), "SELECT vv.id, count(nbr) AS entries FROM vv LEFT JOIN nb USING (id) GROUP BY vv.id"))(lambda s, d: view.routing_in_window(view.pack_routing(BUILDERS["coactivity"](s, d)), WINDOWS["coactivity"]).select("id", F.size("nbrs").cast("long").alias("entries")))
add("b11_snapshot_planted", O.query(O.GRAPHS["planted"], "SELECT src, dst, 20::BIGINT AS lo, 20::BIGINT AS hi, 1::BIGINT AS ticks FROM e0 WHERE s <= 20 AND f >= 20"))(lambda s, d: view.snapshot(BUILDERS["planted"](s, d), 20).edges)
add("b12_scope_span_planted", O.query(O.view("planted"), "SELECT ve.* FROM ve JOIN vv a ON a.id = src JOIN vv b ON b.id = dst WHERE a.ticks = 24 AND b.ticks = 24"))(lambda s, d: view.window_view(BUILDERS["planted"](s, d), WINDOWS["planted"], "span").edges)
add("b13_multispan_triangles_runs", O.query(O.counted("coactivity_runs"), "SELECT a, b, c, lo, hi, hi - lo + 1 AS ticks FROM tri"))(lambda s, d: triangles.triangles(_view(s, d, "coactivity_runs")))
add("b16_window_batch_planted", O.query(O.GRAPHS["planted"], """, w AS (SELECT q AS qid, 1 + 9 * q AS lo, 12 + 9 * q AS hi FROM range(8) t(q))
SELECT qid, src, dst, greatest(s, lo) AS lo, least(f, hi) AS hi, least(f, hi) - greatest(s, lo) + 1 AS ticks FROM e0 JOIN w ON s <= hi AND f >= lo"""))(lambda s, d: view.window_views(BUILDERS["planted"](s, d).edges, s.range(8).select(F.col("id").alias("qid"), (1 + 9 * F.col("id")).alias("lo"), (12 + 9 * F.col("id")).alias("hi"))))

# --- triangles and counts ---------------------------------------------------
for _p in ("full_exchange", "low_to_high"):
    add(f"c0{1 if _p == 'full_exchange' else 2}_{_p}_coactivity", ORACLES["c03_triangles_coactivity"])(lambda s, d, p=_p: triangles.triangles(_view(s, d, "coactivity"), p))
add("c04_corners_planted", O.query(O.counted("planted"), "SELECT x, u, v, lo, hi, hi - lo + 1 AS ticks FROM cor"))(lambda s, d: triangles.corner_view(triangles.triangles(_view(s, d, "planted"))))
for _g in ("coactivity", "planted", "sharedlines", "coorder"):
    add(f"c13_prepared_{_g}", O.query(O.counted(_g), "SELECT id, n AS ticks, degree, t AS t_all, vt AS vt_all FROM pv"))(lambda s, d, g=_g: _prep(s, d, g).vertices)
    add(f"c08_edge_cover_{_g}", O.query(O.counted(_g), "SELECT src, dst, ticks FROM cov"))(lambda s, d, g=_g: triangles.edge_cover(triangles.triangles(_view(s, d, g))))
    add(f"d06_clustering_{_g}", O.query(O.clustering(_g), "SELECT id, degree, t AS t_all, cap, ppb FROM clu"))(lambda s, d, g=_g: measures.span_clustering(_prep(s, d, g)))
add("d07_capacity_wedges_planted", O.query(O.clustering("planted"), "SELECT id, cap FROM cp"))(lambda s, d: measures.capacity(_view(s, d, "planted"), "wedges"))
add("d08_capacity_sweep_runs", O.query(O.clustering("coactivity_runs"), "SELECT id, cap FROM clu JOIN deg USING (id) WHERE deg.degree > 0"))(lambda s, d: measures.capacity(_view(s, d, "coactivity_runs"), "sweep"))
add("c12_total_presence_planted", O.query(O.view("planted"), "SELECT sum(ticks)::BIGINT AS ticks FROM vv"))(lambda s, d: _view(s, d, "planted").vertices.agg(F.sum("ticks").alias("ticks")))

# --- scores, by the nation of the customer ------------------------------------
_N = O.counted("planted") + O.NATIONS
for _o in ("strict", "anchored"):
    add(f"d01_cohesion_nation_{_o}", O.query(O.scored(_N, _o), "SELECT id, com, ppb FROM sc"))(lambda s, d, o=_o: measures.cohesion(p := _prep(s, d, "planted"), _nations(s, d, p), o))
    add(f"d03_terms_{_o}", O.query(O.scored(_N, _o), "SELECT id, com, n AS ticks, t AS t_all, vt AS vt_all, t_in, mass, vo, ppb FROM sc"))(lambda s, d, o=_o: measures.cohesion_terms(p := _prep(s, d, "planted"), _nations(s, d, p), o))
_S = O.scored(_N, "strict")
add("d02_cohesion_to_set", O.query(O.scored(O.counted("planted") + ", lab AS MATERIALIZED (SELECT vv.id, CASE WHEN c_nationkey < 3 THEN 0 ELSE vv.id + 1 END AS com FROM vv JOIN customer ON c_custkey = vv.id)", "strict"), "SELECT id, ppb FROM sc WHERE com = 0"))(lambda s, d: measures.cohesion_to_set(p := _prep(s, d, "planted"), _nations(s, d, p).where("com < 3").select("id")))
add("d04_community_scores", O.query(_S, "SELECT com, count(*) AS members, sum(n)::BIGINT AS ticks, sum(ppb)::BIGINT AS ppb_sum FROM sc GROUP BY com"))(lambda s, d: measures.community_scores(p := _prep(s, d, "planted"), _nations(s, d, p)))
for _n, _e in (("presence", "(24 * sum(ppb) // sum(n))::BIGINT"), ("count", "(sum(ppb) // count(*))::BIGINT"), ("weighted", "(sum(ppb::HUGEINT * n) // sum(n))::BIGINT")):
    add(f"d05_partition_score_{_n}", O.query(_S, f"SELECT {_e} AS score_ppb FROM sc"))(lambda s, d, n=_n: measures.partition_score(p := _prep(s, d, "planted"), _nations(s, d, p), norm=n))
add("c06_mass_in_nation", O.query(_S, "SELECT id, t_in AS t FROM ti"))(lambda s, d: triangles.triangle_mass((p := _prep(s, d, "planted")).triangles, _nations(s, d, p)))
add("c11_presence_mass", O.query(_S, "SELECT id, com, mass::BIGINT AS mass FROM ms"))(lambda s, d: measures.presence_mass(p := _prep(s, d, "planted"), _nations(s, d, p)))

# --- seeds ---------------------------------------------------------------------
for _g in ("coactivity", "planted", "sharedlines", "trade"):
    add(f"e01_seeds_{_g}", O.query(O.stars(_g), "SELECT id, com, hub FROM stars"))(lambda s, d, g=_g: seeding.seed_stars(_prep(s, d, g)))
add("e02_mis_planted")(lambda s, d: seeding.seed_stars(_prep(s, d, "planted"), "mis"))
add("e05_star_rules_planted", "SELECT 0::BIGINT AS hubs_touching, 0::BIGINT AS rims_off_hub, 0::BIGINT AS rims_with_better_hub")(lambda s, d: seeding.check_stars(p := _prep(s, d, "planted"), seeding.seed_stars(p)))
add("g06_seeds_only_score_planted", O.query(O.scored(O.stars("planted") + ", lab AS MATERIALIZED (SELECT id, com FROM stars)", "strict"), "SELECT (24 * sum(ppb) // sum(n))::BIGINT AS score_ppb FROM sc"))(lambda s, d: measures.partition_score(p := _prep(s, d, "planted"), seeding.seed_stars(p).select("id", "com")))

# --- moves and whole queries ----------------------------------------------------
def _from_stars(s: SparkSession, d: str, graph: str, outside: str = "strict") -> tuple[Prepared, DataFrame]:
    p = _prep(s, d, graph)
    return p, measures.cohesion_terms(p, seeding.seed_stars(p).select("id", "com"), outside)


def _gains(s: SparkSession, d: str, graph: str, gain: str, outside: str = "strict") -> DataFrame:
    return refine.move_gains(*_from_stars(s, d, graph, outside), gain, outside)


def _trace(s: SparkSession, found: Communities) -> DataFrame:
    """(round, ppb_sum, moves, communities, rel_gain): the rounds, with the relative gain of each in ppb, rounded to zero."""
    rows, before = [], None
    for x, n in zip(found.trace, found.counts, strict=True):
        gain = x["ppb_sum"] - before if before else 0
        rows.append((x["round"], x["ppb_sum"], x["moves"], n, (1 if gain >= 0 else -1) * (abs(gain) * 10**9 // before) if before else None))
        before = x["ppb_sum"]
    return s.createDataFrame(rows, "round long, ppb_sum long, moves long, communities long, rel_gain long")


_MOVES = {"f02_remove": "b < 0", "f03_transfer": "b >= 0"}
for _name, _test in _MOVES.items():
    for _g, _o in (("coactivity", "strict"), ("trade", "anchored")):
        add(f"{_name}_gain_{_g}_{_o}", O.query(O.from_stars(_g, _o) + O.gains("0", "exact", _o), f"SELECT v, a, b, gain FROM ga0 WHERE {_test}"))(lambda s, d, g=_g, o=_o, t=_test: _gains(s, d, g, "exact", o).where(t))
for _k in ("self", "local", "exact"):
    for _g, _o in (("coactivity", "strict"), ("sharedlines", "anchored")):
        add(f"f04_best_moves_{_k}_{_g}_{_o}", O.query(O.from_stars(_g, _o) + O.gains("0", _k, _o), "SELECT v, a, b, gain FROM bm0"))(lambda s, d, g=_g, k=_k, o=_o: refine.best_moves(_gains(s, d, g, k, o)))
add("f05_one_round_coactivity", O.query(O.refined("coactivity", 1), "SELECT id, com FROM lab1"))(lambda s, d: refine.apply_moves((x := _from_stars(s, d, "coactivity"))[1], refine.best_moves(refine.move_gains(*x))))
#: Rounds written out in SQL for each whole query; they have to be enough at the scale of the check.
_ROUNDS = {"trade": 8, "sharedlines": 8, "coactivity": 20, "planted": 12, "turns": 1}
for _g, _n in _ROUNDS.items():
    add(f"g00_communities_{_g}", O.query(O.refined(_g, _n), "SELECT id, com FROM best"))(lambda s, d, g=_g: communities(BUILDERS[g](s, d), WINDOWS[g]).labels)
for _g, _k, _o in (("trade", "self", "strict"), ("sharedlines", "local", "anchored"), ("planted", "exact", "anchored")):
    add(f"g00_communities_{_g}_{_k}_{_o}", O.query(O.refined(_g, 20, _k, _o), "SELECT id, com FROM best"))(lambda s, d, g=_g, k=_k, o=_o: communities(BUILDERS[g](s, d), WINDOWS[g], gain=k, outside=o).labels)
add("g01_instant_planted", O.query(O.refined("planted", 12, win=Window(20, 20)), "SELECT id, com FROM best"))(lambda s, d: communities(BUILDERS["planted"](s, d), Window(20, 20)).labels)
add("g02_time_blind_planted", O.query(O.refined("planted", 12, blind=True), "SELECT id, com FROM best"))(lambda s, d: communities(BUILDERS["planted"](s, d), WINDOWS["planted"], blind=True).labels)
for _name, _w in (("g03_weighted_label_propagation", True), ("g10_label_propagation", False)):
    add(f"{_name}_sharedlines", O.query(O.propagated("sharedlines", _w), "SELECT id, com FROM lab"))(lambda s, d, w=_w: baselines.label_propagation(_view(s, d, "sharedlines"), weighted=w))
add("g09_components_sharedlines", "WITH RECURSIVE " + O.view("sharedlines") + """,
reach(x, y) AS (SELECT id, nbr FROM nb UNION SELECT reach.x, nb.nbr FROM reach JOIN nb ON nb.id = reach.y)
SELECT id, min(com) AS com FROM (SELECT id, id AS com FROM vv UNION ALL SELECT x, y FROM reach) GROUP BY id""")(lambda s, d: baselines.components(_view(s, d, "sharedlines")))
_STEPS = [Window(13, 18), Window(19, 24), Window(25, 30)]
_MATCH = "SELECT {k}::BIGINT AS step, p.com, q.com AS next, count(*) AS both, any_value(n1) + any_value(n2) - count(*) AS either FROM c{k} p JOIN c{j} q USING (id) JOIN (SELECT com, count(*) AS n1 FROM c{k} GROUP BY com) a ON a.com = p.com JOIN (SELECT com, count(*) AS n2 FROM c{j} GROUP BY com) b ON b.com = q.com GROUP BY p.com, q.com HAVING count(*) >= 0.3 * (any_value(n1) + any_value(n2) - count(*))"
add("g08_evolution_trade", "WITH " + ", ".join(f"c{k} AS MATERIALIZED ({O.query(O.refined('trade', 8, win=w), 'SELECT id, com FROM best')})" for k, w in enumerate(_STEPS)) + " " + " UNION ALL ".join(_MATCH.format(k=k, j=k + 1) for k in range(2)))(lambda s, d: baselines.evolution(BUILDERS["trade"](s, d), _STEPS))

# --- measures --------------------------------------------------------------------
for _g in ("coactivity", "coorder"):
    add(f"h04_exchange_cost_{_g}", O.query(O.view(_g), """, e AS (SELECT DISTINCT src, dst FROM ve), ed AS (SELECT src, dst, a.degree AS d1, b.degree AS d2 FROM e JOIN deg a ON a.id = src JOIN deg b ON b.id = dst),
up AS (SELECT CASE WHEN (d1, src) < (d2, dst) THEN src ELSE dst END AS x, count(*) AS k FROM ed GROUP BY 1)
SELECT 2 * count(*) AS tables_two_way, count(*) AS tables_one_way, sum(d1 + d2)::BIGINT AS volume_two_way, sum(least(d1, d2))::BIGINT AS volume_one_way,
  (SELECT sum(degree * (degree - 1) // 2)::BIGINT FROM deg) AS wedges, (SELECT sum(k * (k - 1) // 2)::BIGINT FROM up) AS oriented_wedges FROM ed"""))(lambda s, d, g=_g: triangles.exchange_cost(_view(s, d, g)))
add("h07_intra_share_nation", O.query(_S, "SELECT count(*) FILTER (WHERE cu = cx AND cv = cx)::BIGINT AS inside, count(*)::BIGINT AS corners FROM lc"))(lambda s, d: quality.intra_share((p := _prep(s, d, "planted")).triangles, _nations(s, d, p)))
add("h10_sizes_seeds_planted", O.query(O.stars("planted"), "SELECT size, count(*) AS communities FROM (SELECT com, count(*) AS size FROM stars GROUP BY com) GROUP BY size"))(lambda s, d: quality.community_sizes(seeding.seed_stars(_prep(s, d, "planted"))))
add("h11_agreement_seeds_planted", O.query(O.stars("planted"), """, j AS (SELECT stars.com AS a, c_nationkey AS b, count(*) AS n FROM stars JOIN customer ON c_custkey = id GROUP BY 1, 2),
t AS (SELECT sum(n) AS n FROM j), x AS (SELECT a, sum(n) AS n FROM j GROUP BY a), y AS (SELECT b, sum(n) AS n FROM j GROUP BY b),
mi AS (SELECT sum(j.n / t.n * ln(j.n * t.n / (x.n * y.n))) AS v FROM j JOIN x USING (a) JOIN y USING (b), t),
hx AS (SELECT -sum(x.n / t.n * ln(x.n / t.n)) AS v FROM x, t), hy AS (SELECT -sum(y.n / t.n * ln(y.n / t.n)) AS v FROM y, t),
pr AS (SELECT (SELECT sum(n * (n - 1) / 2) FROM j) AS p, (SELECT sum(n * (n - 1) / 2) FROM x) AS px, (SELECT sum(n * (n - 1) / 2) FROM y) AS py, t.n * (t.n - 1) / 2 AS pa FROM t)
SELECT round(2 * mi.v / (hx.v + hy.v), 9) AS nmi, round((p - px * py / pa) / ((px + py) / 2 - px * py / pa), 9) AS ari,
  round((SELECT sum(m) FROM (SELECT max(n) AS m FROM j GROUP BY a)) / t.n, 9) AS purity, round(2 * p / (px + py), 9) AS pair_f1 FROM mi, hx, hy, pr, t"""))(lambda s, d: quality.agreement(seeding.seed_stars(_prep(s, d, "planted")).select("id", "com"), truth(s, d)))
add("h12_modularity_nation", O.query(O.view("planted") + O.NATIONS, """, m AS (SELECT sum(ticks) AS m FROM ve), st AS (SELECT id, sum(hi - lo + 1) AS k FROM nb GROUP BY id),
i AS (SELECT a.com, sum(ticks) AS w FROM ve JOIN lab a ON a.id = src JOIN lab b ON b.id = dst WHERE a.com = b.com GROUP BY a.com), ck AS (SELECT com, sum(k) AS k FROM st JOIN lab USING (id) GROUP BY com)
SELECT round(sum(coalesce(w, 0) / m - (k / (2 * m)) * (k / (2 * m))), 9) AS modularity FROM ck LEFT JOIN i USING (com), m"""))(lambda s, d: quality.modularity(v := _view(s, d, "planted"), truth(s, d).join(v.vertices.select("id"), "id", "left_semi")))
add("h12_conductance_nation", O.query(O.view("planted") + O.NATIONS, """, x AS (SELECT a.com AS ca, b.com AS cb, ticks FROM ve JOIN lab a ON a.id = src JOIN lab b ON b.id = dst),
y AS (SELECT ca AS com, ticks, ca <> cb AS out FROM x UNION ALL SELECT cb, ticks, ca <> cb FROM x), t AS (SELECT sum(ticks) AS v FROM y)
SELECT com, sum(ticks) FILTER (WHERE out)::BIGINT AS cut, sum(ticks)::BIGINT AS volume, round(sum(ticks) FILTER (WHERE out) / least(sum(ticks), any_value(v) - sum(ticks)), 9) AS conductance FROM y, t GROUP BY com"""))(lambda s, d: quality.conductance(v := _view(s, d, "planted"), truth(s, d).join(v.vertices.select("id"), "id", "left_semi")))
for _g in ("trade", "planted"):
    add(f"h01_trace_{_g}", O.query(O.refined(_g, _ROUNDS[_g]), "SELECT k::BIGINT AS round, t::BIGINT AS ppb_sum, moves, coms AS communities, ((t - lag(t) OVER (ORDER BY k)) * 1000000000 // nullif(lag(t) OVER (ORDER BY k), 0))::BIGINT AS rel_gain FROM tr"))(lambda s, d, g=_g: _trace(s, communities(BUILDERS[g](s, d), WINDOWS[g])))

@add("h08_skew_coorder", O.query(O.view("coorder"), """, e AS (SELECT DISTINCT src, dst, a.degree AS d1, b.degree AS d2 FROM ve JOIN deg a ON a.id = src JOIN deg b ON b.id = dst),
r AS (SELECT dst AS id, d1 AS got, (d1, src) < (d2, dst) AS up FROM e UNION ALL SELECT src, d2, (d2, dst) < (d1, src) FROM e),
q AS (SELECT id, sum(got) AS two, coalesce(sum(got) FILTER (WHERE up), 0) AS one FROM r GROUP BY id)
SELECT max(two)::BIGINT AS most_two_way, max(one)::BIGINT AS most_one_way, sum(two)::BIGINT AS all_two_way, sum(one)::BIGINT AS all_one_way FROM q"""))
def _skew(s: SparkSession, d: str) -> DataFrame:
    return triangles.exchange_skew(_view(s, d, "coorder"))


_THETAS = (0.2, 0.1, 0.05, 0.01, 0.0)


@add("w13_theta_sweep_sharedlines", O.query(O.refined("sharedlines", 8, theta=0.0), f""", th AS (SELECT * FROM (VALUES {', '.join(f'({x}::DOUBLE)' for x in _THETAS)}) x(theta)),
ov AS (SELECT theta, k, t, moves, k > 0 AND (moves = 0 OR CASE WHEN p = 0 THEN t <= p ELSE t - p < theta * p END) AS over FROM (SELECT *, lag(t) OVER (ORDER BY k) AS p FROM al), th),
lst AS (SELECT theta, min(k) AS k FROM ov WHERE over GROUP BY theta)
SELECT ov.theta, max(ov.k) FILTER (WHERE ov.k = 0 OR moves > 0)::BIGINT AS rounds, max(t)::BIGINT AS best FROM ov JOIN lst ON lst.theta = ov.theta AND ov.k <= lst.k GROUP BY ov.theta"""))
def _theta_sweep(s: SparkSession, d: str) -> DataFrame:
    """(theta, rounds, best): what each threshold comes to; all share the rounds that theta 0 goes through."""
    trace = [x["ppb_sum"] for x in communities(BUILDERS["sharedlines"](s, d), WINDOWS["sharedlines"], theta=0.0).trace]
    rows = []
    for theta in _THETAS:
        last = next((k for k in range(1, len(trace)) if refine.converged(trace[k - 1], trace[k], theta)), len(trace) - 1)
        rows.append((theta, last, max(trace[: last + 1])))
    return s.createDataFrame(rows, "theta double, rounds long, best long")


# --- streams over events -----------------------------------------------------------
add("j44_stream_tumbling_counts", "SELECT event_type, CAST(date_trunc('day', ts) AS TIMESTAMP) AS day, count(*) AS n FROM events GROUP BY 1, 2")(streams.daily_counts)
add("j45_stream_session_spans", """WITH e AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w > INTERVAL 6 HOUR THEN 1 ELSE 0 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
g AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM e)
SELECT user_id, floor(epoch(min(ts)) / 3600)::BIGINT AS s, floor(epoch(max(ts) + INTERVAL 6 HOUR) / 3600)::BIGINT AS f, count(*) AS events FROM g GROUP BY user_id, k""")(streams.session_spans)
add("j47_stream_distinct_events", "SELECT count(DISTINCT event_id) AS n FROM events")(streams.distinct_events)
add("j49_stream_stream_join", """SELECT v.event_id AS view_id, p.event_id AS purchase_id FROM events v JOIN events p ON v.user_id = p.user_id AND p.ts BETWEEN v.ts AND v.ts + INTERVAL 1 HOUR
WHERE v.event_type = 'view' AND p.event_type = 'purchase'""")(streams.view_then_purchase)
add("j56_sampled_edges_coorder")(lambda s, d: triangles.triangles(_sampled(_view(s, d, "coorder"), 4)).agg((F.count("*") * 64).alias("triangles"), (F.coalesce(F.sum("ticks"), F.lit(0)) * 64).alias("ticks")))


def _sampled(v: View, one_in: int) -> View:
    """A view that keeps one edge in so many, by hash; triangle counts then stand for one_in ** 3 each."""
    return View(v.vertices, v.edges.where(F.pmod(F.xxhash64("src", "dst"), F.lit(one_in)) == 0), v.window)
