"""SQL twins of the relational steps, for DuckDB, built step by step from each graph's own SQL."""

from __future__ import annotations

from spangraph.schemas import Window
from spangraph.sources.graphs import WINDOWS

_EVENTS = """ev AS (SELECT DISTINCT user_id AS u, event_type AS t, CAST(floor(epoch(ts) / 600) AS BIGINT) AS bin,
  date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) + 1 AS d FROM events),
codays AS (SELECT DISTINCT a.u AS src, b.u AS dst, a.d AS d FROM ev a JOIN ev b ON a.t = b.t AND a.bin = b.bin AND a.u < b.u)"""
_MONTH = "((year({0}) - 1995) * 12 + month({0}))::BIGINT"
_HULL = "v0 AS (SELECT id, min(s) AS s, max(f) AS f FROM (SELECT src AS id, s, f FROM e0 UNION ALL SELECT dst, s, f FROM e0) GROUP BY id)"

GRAPHS = {
    "coactivity": _EVENTS + ", e0 AS (SELECT src, dst, min(d) AS s, max(d) AS f FROM codays GROUP BY src, dst), " + _HULL,
    "coactivity_runs": _EVENTS + ", runs AS (SELECT *, d - row_number() OVER (PARTITION BY src, dst ORDER BY d) AS g FROM codays), e0 AS (SELECT src, dst, min(d) AS s, max(d) AS f FROM runs GROUP BY src, dst, g), " + _HULL,
    "planted": f"""v0 AS (SELECT o_custkey AS id, min({_MONTH.format('o_orderdate')}) AS s, max({_MONTH.format('o_orderdate')}) AS f FROM orders GROUP BY 1),
nc AS (SELECT greatest(1, count(*)) AS n FROM customer),
c AS (SELECT v0.*, c_nationkey AS k FROM v0 JOIN customer ON id = c_custkey),
pairs AS (
  SELECT a.id AS x, b.id AS y, a.s AS s1, a.f AS f1, b.s AS s2, b.f AS f2 FROM c a JOIN c b ON a.k = b.k AND a.id < b.id, nc
  WHERE (7919 * a.id + 104729 * b.id) % 100000 < least(100000, 30000000 // n)
  UNION ALL
  SELECT a.id, b.id, a.s, a.f, b.s, b.f FROM c a, nc, c b WHERE b.id = (7919 * a.id + 104729) % n AND a.k <> b.k),
canon AS (SELECT DISTINCT least(x, y) AS src, greatest(x, y) AS dst, greatest(s1, s2) AS s, least(f1, f2) AS f FROM pairs),
e0 AS (SELECT * FROM (SELECT src, dst, s + (7919 * src + 104729 * dst) % 12 AS s, f - (7919 * src + 104729 * dst) % 7 AS f FROM canon) WHERE s <= f)""",
    "coorder": f"""l AS (SELECT l_orderkey AS o, l_partkey AS p, {_MONTH.format('l_shipdate')} AS m FROM lineitem),
e0 AS (SELECT a.p AS src, b.p AS dst, min(least(a.m, b.m)) AS s, max(greatest(a.m, b.m)) AS f FROM l a JOIN l b ON a.o = b.o AND a.p < b.p GROUP BY 1, 2), """ + _HULL,
    "sharedlines": """k AS (SELECT greatest(1, (SELECT count(*) FROM events) // greatest(1, (SELECT count(*) FROM documents))) AS step),
v0 AS (SELECT doc_id AS id, s, s + n_chars % 10 AS f FROM documents JOIN (
  SELECT event_id // step AS d, date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) + 1 AS s FROM events, k WHERE event_id % step = 0) ON d = doc_id),
ln AS (SELECT DISTINCT doc_id AS id, line FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents) WHERE length(line) >= 20),
rare AS (SELECT line FROM ln GROUP BY line HAVING count(*) BETWEEN 2 AND 50),
held AS (SELECT id, line FROM ln SEMI JOIN rare USING (line)),
pr AS (SELECT DISTINCT a.id AS src, b.id AS dst FROM held a JOIN held b ON a.line = b.line AND a.id < b.id),
e0 AS (SELECT * FROM (SELECT src, dst, greatest(a.s, b.s) AS s, least(a.f, b.f) AS f FROM pr JOIN v0 a ON a.id = src JOIN v0 b ON b.id = dst) WHERE s <= f)""",
    "trade": f"""e0 AS (SELECT least(c_nationkey, s_nationkey)::BIGINT AS src, greatest(c_nationkey, s_nationkey)::BIGINT AS dst,
  min({_MONTH.format('l_shipdate')}) AS s, max({_MONTH.format('l_shipdate')}) AS f
FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey
WHERE l_quantity >= 49 AND c_nationkey <> s_nationkey GROUP BY 1, 2), """ + _HULL,
    "coclients": f"""c AS (SELECT DISTINCT l_partkey AS p, {_MONTH.format('o_orderdate')} AS m, o_custkey AS c FROM lineitem JOIN orders ON l_orderkey = o_orderkey),
e0 AS (SELECT a.c AS src, b.c AS dst, min(a.m) AS s, max(a.m) AS f FROM c a JOIN c b ON a.p = b.p AND a.m = b.m AND a.c < b.c GROUP BY 1, 2), """ + _HULL,
    "suppliers": f"""l AS (SELECT l_orderkey AS o, l_suppkey AS k, {_MONTH.format('l_shipdate')} AS m FROM lineitem),
e0 AS (SELECT a.k AS src, b.k AS dst, min(least(a.m, b.m)) AS s, max(greatest(a.m, b.m)) AS f FROM l a JOIN l b ON a.o = b.o AND a.k < b.k GROUP BY 1, 2 HAVING count(*) >= 22), """ + _HULL,
    "turns": "t AS (SELECT DISTINCT conv_id * 100 + turn AS id, turn FROM conversations), e0 AS (SELECT a.id AS src, b.id AS dst, a.turn AS s, a.turn + 1 AS f FROM t a JOIN t b ON a.id + 1 = b.id), " + _HULL,
}


def view(graph: str, win: Window | None = None, blind: bool = False) -> str:
    """Steps down to the window view: vv(id, lo, hi, ticks), ve(src, dst, lo, hi, ticks), nb, deg."""
    w = win or WINDOWS[graph]
    span = f"greatest(s, {w.lo})::BIGINT AS lo, least(f, {w.hi})::BIGINT AS hi, (least(f, {w.hi}) - greatest(s, {w.lo}) + 1)::BIGINT AS ticks"
    if blind:
        span = f"{w.lo}::BIGINT AS lo, {w.hi}::BIGINT AS hi, {w.ticks}::BIGINT AS ticks"
    return GRAPHS[graph] + f""",
vv AS MATERIALIZED (SELECT {'DISTINCT' if blind else ''} id, {span} FROM v0 WHERE s <= {w.hi} AND f >= {w.lo}),
ve AS MATERIALIZED (SELECT {'DISTINCT' if blind else ''} src, dst, {span} FROM e0 WHERE s <= {w.hi} AND f >= {w.lo}),
nb AS MATERIALIZED (SELECT src AS id, dst AS nbr, lo, hi FROM ve UNION ALL SELECT dst, src, lo, hi FROM ve),
deg AS MATERIALIZED (SELECT vv.id, count(DISTINCT nbr) AS degree FROM vv LEFT JOIN nb USING (id) GROUP BY vv.id)"""


def counted(graph: str, win: Window | None = None, blind: bool = False) -> str:
    """On to triangles, corners, covers and per-vertex counts: tri, cor, cov, pv(id, n, degree, t, vt)."""
    return view(graph, win, blind) + """,
tri AS MATERIALIZED (
  SELECT * FROM (SELECT x.src AS a, x.dst AS b, y.dst AS c, greatest(x.lo, y.lo, z.lo) AS lo, least(x.hi, y.hi, z.hi) AS hi
  FROM ve x JOIN ve y ON x.src = y.src AND x.dst < y.dst JOIN ve z ON z.src = x.dst AND z.dst = y.dst) WHERE lo <= hi),
cor AS MATERIALIZED (SELECT a AS x, b AS u, c AS v, lo, hi FROM tri UNION ALL SELECT b, a, c, lo, hi FROM tri UNION ALL SELECT c, a, b, lo, hi FROM tri),
tick AS MATERIALIZED (SELECT DISTINCT src, dst, unnest(range(lo, hi + 1)) AS k FROM (SELECT a AS src, b AS dst, lo, hi FROM tri UNION ALL SELECT a, c, lo, hi FROM tri UNION ALL SELECT b, c, lo, hi FROM tri)),
cov AS MATERIALIZED (SELECT src, dst, count(*) AS ticks FROM tick GROUP BY src, dst),
tv AS (SELECT x AS id, sum(hi - lo + 1)::BIGINT AS t FROM cor GROUP BY x),
vtv AS (SELECT id, sum(ticks)::BIGINT AS vt FROM (SELECT src AS id, ticks FROM cov UNION ALL SELECT dst, ticks FROM cov) GROUP BY id),
pn AS (SELECT id, sum(ticks)::BIGINT AS n FROM vv GROUP BY id),
pv AS MATERIALIZED (SELECT id, n, degree, coalesce(t, 0) AS t, coalesce(vt, 0) AS vt FROM pn JOIN deg USING (id) LEFT JOIN tv USING (id) LEFT JOIN vtv USING (id))"""


_PPB = "CASE WHEN {d} > 0 THEN ((1000000000::HUGEINT * {n}) // {d})::BIGINT ELSE 0 END"


def clustering(graph: str, win: Window | None = None, blind: bool = False) -> str:
    """On to clu(id, degree, t, cap, ppb)."""
    return counted(graph, win, blind) + """,
wedge AS (SELECT * FROM (SELECT p.id, p.nbr AS u, r.nbr AS v, greatest(p.lo, r.lo) AS lo, least(p.hi, r.hi) AS hi FROM nb p JOIN nb r ON p.id = r.id AND p.nbr < r.nbr) WHERE lo <= hi),
full_ AS (SELECT w.id, w.u, w.v, w.lo, w.hi, count(e.src) AS n, sum(greatest(0, least(w.hi, e.hi) - greatest(w.lo, e.lo) + 1)) AS there FROM wedge w LEFT JOIN ve e ON e.src = w.u AND e.dst = w.v GROUP BY ALL),
cp AS (SELECT id, sum(CASE WHEN n > 0 THEN there ELSE hi - lo + 1 END)::BIGINT AS cap FROM full_ GROUP BY id),
clu AS MATERIALIZED (SELECT id, degree, t, coalesce(cap, 0) AS cap, """ + _PPB.format(n="t", d="coalesce(cap, 0)") + " AS ppb FROM pv LEFT JOIN cp USING (id))"


def stars(graph: str, rounds: int = 8, win: Window | None = None, blind: bool = False) -> str:
    """On to stars(id, com, hub), the rounds written out."""
    sql = clustering(graph, win, blind) + """,
rk AS MATERIALIZED (SELECT id, row_number() OVER (ORDER BY ppb DESC, degree DESC, id) AS r FROM clu),
lk AS MATERIALIZED (SELECT DISTINCT nb.id, nb.nbr, a.r AS r, b.r AS nr FROM nb JOIN rk a ON a.id = nb.id JOIN rk b ON b.id = nb.nbr), u0 AS (SELECT id FROM rk)"""
    for k in range(rounds):
        sql += f""",
b{k} AS MATERIALIZED (SELECT DISTINCT lk.id FROM lk SEMI JOIN u{k} a ON a.id = lk.id SEMI JOIN u{k} b ON b.id = lk.nbr WHERE lk.nr < lk.r),
h{k} AS MATERIALIZED (SELECT id FROM u{k} ANTI JOIN b{k} USING (id)),
u{k + 1} AS MATERIALIZED (SELECT id FROM u{k} WHERE id NOT IN (SELECT id FROM h{k}) AND id NOT IN (SELECT nbr FROM lk SEMI JOIN h{k} USING (id)))"""
    hubs = " UNION ALL ".join(f"SELECT id FROM h{k}" for k in range(rounds))
    return sql + f""",
hubs AS MATERIALIZED ({hubs}),
rim AS (SELECT id, arg_min(nbr, nr) AS hub FROM lk WHERE nbr IN (SELECT id FROM hubs) AND id NOT IN (SELECT id FROM hubs) GROUP BY id),
st AS (SELECT id, hub FROM rim UNION ALL SELECT id, id FROM hubs),
stars AS MATERIALIZED (SELECT id, min(id) OVER (PARTITION BY hub) AS com, hub FROM st)"""


NATIONS = ", lab AS MATERIALIZED (SELECT vv.id, c_nationkey::BIGINT AS com FROM vv JOIN customer ON c_custkey = vv.id)"


def scored(base: str, outside: str) -> str:
    """From a step that ends in lab(id, com): sc(id, com, n, t, vt, t_in, mass, vo, ppb)."""
    return base + state("", outside)


def _ticks_outside(rows: str, keys: str, outside: str) -> str:
    """Distinct ticks of covers of vertices outside: from rows of corners with communities ``now``, ``cu`` and ``cv``."""
    both = "cu <> now AND cv <> now"
    u, v = (both, both) if outside == "strict" else ("cu <> now", "cv <> now")
    return f"SELECT {keys}, count(*) AS vo FROM (SELECT DISTINCT {keys}, o, unnest(range(lo, hi + 1)) AS tick FROM (SELECT {keys}, u AS o, lo, hi FROM {rows} WHERE {u} UNION ALL SELECT {keys}, v, lo, hi FROM {rows} WHERE {v})) GROUP BY {keys}"


def state(k: str, outside: str) -> str:
    """Scores of the partition lab<k>, as steps that carry its number."""
    return f""",
lc{k} AS MATERIALIZED (SELECT cor.*, a.com AS cx, a.com AS now, b.com AS cu, c.com AS cv FROM cor JOIN lab{k} a ON a.id = x JOIN lab{k} b ON b.id = u JOIN lab{k} c ON c.id = v),
ti{k} AS (SELECT x AS id, sum(hi - lo + 1)::BIGINT AS t_in FROM lc{k} WHERE cu = cx AND cv = cx GROUP BY x),
vo_{k} AS (SELECT x AS id, vo FROM ({_ticks_outside(f'lc{k}', 'x', outside)})),
ms{k} AS (SELECT id, com, sum(n) OVER (PARTITION BY com) - n AS mass FROM pv JOIN lab{k} USING (id)),
sc{k} AS MATERIALIZED (SELECT id, com, n, t, vt, coalesce(t_in, 0) AS t_in, mass::BIGINT AS mass, coalesce(vo, 0) AS vo,
  CASE WHEN coalesce(t_in, 0) > 0 THEN {_PPB.format(n='(t_in * vt)', d='(t * (mass + coalesce(vo, 0)))')} ELSE 0 END AS ppb
  FROM pv JOIN ms{k} USING (id) LEFT JOIN ti{k} USING (id) LEFT JOIN vo_{k} USING (id))"""


def gains(k: str, gain: str, outside: str) -> str:
    """Gains of all moves from lab<k>, each by scoring anew whoever it counts: ga<k>(v, a, b, gain), and the best of each vertex, bm<k>."""
    who = {"self": "WHERE l.id = s.v", "local": "WHERE l.id = s.v OR (s.v, l.id) IN (SELECT x, y FROM par)", "exact": ""}[gain]
    return f""",
mm{k} AS MATERIALIZED (SELECT DISTINCT s.id AS v, s.com AS a, q.com AS b FROM sc{k} s JOIN par ON par.x = s.id JOIN lab{k} q ON q.id = par.y WHERE q.com <> s.com UNION ALL SELECT id, com, -1 - id FROM sc{k} WHERE mass > 0),
af{k} AS MATERIALIZED (SELECT s.v, s.a, s.b, l.id AS y, CASE WHEN l.id = s.v THEN s.b ELSE l.com END AS now FROM (SELECT *, a AS c FROM mm{k} UNION ALL SELECT *, b FROM mm{k}) s JOIN lab{k} l ON l.com = s.c {who}),
ac{k} AS MATERIALIZED (SELECT f.v AS mover, f.b, f.y, f.now, cor.u, cor.v, cor.lo, cor.hi, CASE WHEN cor.u = f.v THEN f.b ELSE p.com END AS cu, CASE WHEN cor.v = f.v THEN f.b ELSE q.com END AS cv
  FROM af{k} f JOIN cor ON cor.x = f.y JOIN lab{k} p ON p.id = cor.u JOIN lab{k} q ON q.id = cor.v),
tn{k} AS (SELECT mover, b, y, sum(hi - lo + 1)::BIGINT AS t_in FROM ac{k} WHERE cu = now AND cv = now GROUP BY ALL),
vn{k} AS ({_ticks_outside(f'ac{k}', 'mover, b, y', outside)}),
cm{k} AS MATERIALIZED (SELECT com, sum(n) AS m FROM sc{k} GROUP BY com),
nw{k} AS (SELECT f.v, f.a, f.b, o.ppb AS old, o.t, o.vt, coalesce(tn{k}.t_in, 0) AS t_in,
  CASE WHEN f.y = f.v THEN coalesce(cb.m, 0) WHEN f.now = f.a THEN ca.m - w.n - o.n ELSE cb.m + w.n - o.n END + coalesce(vn{k}.vo, 0) AS rest
  FROM af{k} f JOIN sc{k} o ON o.id = f.y JOIN sc{k} w ON w.id = f.v JOIN cm{k} ca ON ca.com = f.a LEFT JOIN cm{k} cb ON cb.com = f.b
  LEFT JOIN tn{k} ON tn{k}.mover = f.v AND tn{k}.b = f.b AND tn{k}.y = f.y LEFT JOIN vn{k} ON vn{k}.mover = f.v AND vn{k}.b = f.b AND vn{k}.y = f.y),
ga{k} AS MATERIALIZED (SELECT v, a, b, sum(CASE WHEN t_in > 0 THEN {_PPB.format(n='(t_in * vt)', d='(t * rest)')} ELSE 0 END - old)::BIGINT AS gain FROM nw{k} GROUP BY v, a, b),
bm{k} AS MATERIALIZED (SELECT v, a, b, gain FROM (SELECT *, row_number() OVER (PARTITION BY v ORDER BY gain DESC, (b >= 0) DESC, b) AS place FROM ga{k} WHERE gain > 0) WHERE place = 1)"""


PARTNERS = ",\npar AS MATERIALIZED (SELECT x, u AS y FROM cor UNION SELECT x, v FROM cor)"


def from_stars(graph: str, outside: str = "strict", win: Window | None = None, blind: bool = False, seeds: int = 8) -> str:
    """On to the seeds' partition lab0 and its scores."""
    return stars(graph, seeds, win, blind) + ", lab0 AS MATERIALIZED (SELECT id, com FROM stars)" + PARTNERS + state("0", outside)


def refined(graph: str, rounds: int, gain: str = "exact", outside: str = "strict", theta: float = 0.01, win: Window | None = None, blind: bool = False) -> str:
    """On to every round written out: tr(k, t, moves, coms) holds those that happen, best(id, com) the best partition.

    ``rounds`` has to be no fewer than the rounds that happen; if the last one
    written still doesn't end them, there is no result at all.
    """
    sql = from_stars(graph, outside, win, blind)
    for k in range(rounds):
        sql += gains(str(k), gain, outside) + f""",
lab{k + 1} AS MATERIALIZED (SELECT id, min(id) OVER (PARTITION BY spot) AS com FROM (SELECT lab{k}.id, coalesce(bm{k}.b, lab{k}.com) AS spot FROM lab{k} LEFT JOIN bm{k} ON bm{k}.v = lab{k}.id))""" + state(str(k + 1), outside)
    every = " UNION ALL ".join(f"SELECT {k} AS k, (SELECT coalesce(sum(ppb), 0) FROM sc{k}) AS t, {f'(SELECT count(*) FROM bm{k - 1})' if k else 0} AS moves, (SELECT count(DISTINCT com) FROM lab{k}) AS coms" for k in range(rounds + 1))
    labels = " UNION ALL ".join(f"SELECT {k} AS k, id, com FROM lab{k}" for k in range(rounds + 1))
    return sql + f""",
al AS MATERIALIZED ({every}),
en AS MATERIALIZED (SELECT *, k > 0 AND (moves = 0 OR CASE WHEN p = 0 THEN t <= p ELSE t - p < {theta} * p END) AS over FROM (SELECT *, lag(t) OVER (ORDER BY k) AS p FROM al)),
tr AS MATERIALIZED (SELECT k, t, moves, coms FROM en WHERE (SELECT bool_or(over) FROM en) AND k <= (SELECT min(k) FROM en WHERE over) AND (k = 0 OR moves > 0)),
best AS MATERIALIZED (SELECT id, com FROM ({labels}) WHERE k = (SELECT k FROM tr ORDER BY t DESC, k LIMIT 1))"""


def propagated(graph: str, weighted: bool, rounds: int = 20) -> str:
    """On to lab(id, com) by label propagation; rounds after nothing changes change nothing."""
    w = "sum(hi - lo + 1)" if weighted else "count(*)"
    sql = view(graph) + ",\nne AS MATERIALIZED (SELECT id, nbr, min(lo) AS lo, min(lo) + sum(hi - lo + 1) - 1 AS hi FROM nb GROUP BY id, nbr), l0 AS MATERIALIZED (SELECT DISTINCT id, id AS com FROM vv)"
    for k in range(rounds):
        sql += f""",
l{k + 1} AS MATERIALIZED (SELECT a.id, CASE WHEN a.id % 2 = {k % 2} THEN coalesce(b.com, a.com) ELSE a.com END AS com FROM l{k} a LEFT JOIN (
  SELECT id, com FROM (SELECT id, com, row_number() OVER (PARTITION BY id ORDER BY w DESC, com) AS place FROM (SELECT ne.id, q.com, {w} AS w FROM ne JOIN l{k} q ON q.id = ne.nbr GROUP BY ne.id, q.com)) WHERE place = 1) b USING (id))"""
    return sql + f",\nlab AS (SELECT id, com FROM l{rounds})"


def query(steps: str, select: str) -> str:
    return f"WITH {steps}\n{select}"
