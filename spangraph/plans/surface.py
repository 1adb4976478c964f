"""Queries around the methods: predicates, joins, aggregation, windows, sets and functions over the tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from spangraph.functions.udfs import register
from spangraph.operators.spans import relation
from spangraph.sources.graphs import month
from spangraph.sources.tables import read_table as T

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def add(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def put(f: Query) -> Query:
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return put


_M = "((year(o_orderdate) - 1995) * 12 + month(o_orderdate))::BIGINT"
_LIFE = f"life AS (SELECT o_custkey AS id, min({_M}) AS s, max({_M}) AS f FROM orders GROUP BY 1)"


def life(s: SparkSession, d: str) -> DataFrame:
    """(id, s, f): first and last order month of each customer."""
    return T(s, d, "orders").groupBy(F.col("o_custkey").alias("id")).agg(F.min(month("o_orderdate")).alias("s"), F.max(month("o_orderdate")).alias("f"))


def money(c: str) -> Column:
    return F.col(c).cast("decimal(18,2)")


@add("j08_interval_relations", f"WITH {_LIFE} SELECT id, s <= 40 AND 30 <= f AS overlaps, s <= 30 AND 40 <= f AS contains, 30 <= s AND f <= 40 AS during, f + 1 = 30 AS meets, f < 30 AS precedes FROM life")
def _(s, d):
    return life(s, d).select("id", *(c.alias(n) for n, c in relation(F.col("s"), F.col("f"), F.lit(30), F.lit(40)).items()))


@add("j09_predicates", "SELECT p_partkey, CASE WHEN p_size < 10 THEN 'small' WHEN p_size BETWEEN 10 AND 30 THEN 'middle' ELSE 'large' END AS kind FROM part WHERE (p_type LIKE '%STEEL%' OR p_size IN (1, 5, 9) OR regexp_matches(p_brand, '[13]$')) AND p_brand IS DISTINCT FROM 'Brand#11'")
def _(s, d):
    p = T(s, d, "part").where((F.col("p_type").like("%STEEL%") | F.col("p_size").isin(1, 5, 9) | F.col("p_brand").rlike("[13]$")) & ~F.col("p_brand").eqNullSafe("Brand#11"))
    return p.select("p_partkey", F.when(F.col("p_size") < 10, "small").when(F.col("p_size").between(10, 30), "middle").otherwise("large").alias("kind"))


for _kind in ("inner", "left", "right", "full"):
    add(f"j10_join_{_kind}", f"WITH a AS (SELECT o_custkey AS k, count(*) AS n FROM orders WHERE o_orderstatus = 'F' GROUP BY 1), b AS (SELECT c_custkey AS k, c_nationkey::BIGINT AS m FROM customer WHERE c_nationkey < 15) SELECT k, n, m FROM a {_kind} JOIN b USING (k)")(
        lambda s, d, k=_kind: T(s, d, "orders").where("o_orderstatus = 'F'").groupBy(F.col("o_custkey").alias("k")).agg(F.count("*").alias("n")).join(T(s, d, "customer").where("c_nationkey < 15").select(F.col("c_custkey").alias("k"), F.col("c_nationkey").cast("long").alias("m")), "k", k)
    )
for _hint in ("broadcast", "shuffle_hash", "merge"):
    add(f"j12_join_hint_{_hint}", "SELECT n_name, count(*) AS customers FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name")(
        lambda s, d, h=_hint: T(s, d, "customer").join(T(s, d, "nation").hint(h), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count("*").alias("customers"))
    )
add("j13_semi", "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_orderpriority LIKE '1%')")(lambda s, d: T(s, d, "customer").join(T(s, d, "orders").where(F.col("o_orderpriority").like("1%")).select(F.col("o_custkey").alias("c_custkey")), "c_custkey", "left_semi").select("c_custkey"))
add("j13_anti", "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders WHERE o_orderpriority LIKE '1%')")(lambda s, d: T(s, d, "customer").join(T(s, d, "orders").where(F.col("o_orderpriority").like("1%")).select(F.col("o_custkey").alias("c_custkey")), "c_custkey", "left_anti").select("c_custkey"))


@add("j17_points_in_spans", f"WITH {_LIFE}, w AS (SELECT q AS qid, 7 * q AS p FROM range(12) t(q)) SELECT qid, count(*) AS alive FROM w JOIN life ON p BETWEEN s AND f GROUP BY qid")
def _(s, d):
    spans = life(s, d).withColumn("bin", F.explode(F.sequence(F.floor(F.col("s") / 8), F.floor(F.col("f") / 8))))
    points = s.range(12).select(F.col("id").alias("qid"), (7 * F.col("id")).alias("at")).withColumn("bin", F.floor(F.col("at") / 8))
    return points.join(spans, "bin").where("at between s and f").groupBy("qid").agg(F.count("*").alias("alive"))


@add("j18_as_of", "WITH e AS (SELECT event_id, user_id, ts FROM events WHERE event_type = 'purchase'), p AS (SELECT user_id, ts, max(event_id) AS view_id FROM events WHERE event_type = 'view' GROUP BY 1, 2) SELECT e.event_id, p.view_id FROM e ASOF LEFT JOIN p ON e.user_id = p.user_id AND e.ts >= p.ts")
def _(s, d):
    e = T(s, d, "events")
    both = e.where("event_type in ('view', 'purchase')").select("user_id", "ts", "event_id", F.when(F.col("event_type") == "view", F.col("event_id")).alias("v"))
    w = W.partitionBy("user_id").orderBy("ts", F.col("v").isNull(), "v").rowsBetween(W.unboundedPreceding, 0)
    return both.select("event_id", F.col("v").alias("own"), F.last("v", ignorenulls=True).over(w).alias("view_id")).where("own is null").select("event_id", "view_id")


add("j20_aggregate", "SELECT l_returnflag, l_linestatus, count(*) AS n, sum(l_quantity::DECIMAL(18,2)) AS qty FROM lineitem GROUP BY 1, 2")(lambda s, d: T(s, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.sum(money("l_quantity")).alias("qty")))
add("j21_distinct_counts", "SELECT event_type, count(DISTINCT user_id) AS users, count(DISTINCT CAST(ts AS DATE)) AS days FROM events GROUP BY 1")(lambda s, d: T(s, d, "events").groupBy("event_type").agg(F.countDistinct("user_id").alias("users"), F.countDistinct(F.to_date("ts")).alias("days")))
for _how in ("cube", "rollup"):
    add(f"j22_{_how}", f"SELECT n_regionkey::BIGINT AS r, n_name AS n, count(*) AS customers FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY {_how}(1, 2)")(
        lambda s, d, h=_how: getattr(T(s, d, "customer").join(T(s, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).select(F.col("n_regionkey").cast("long").alias("r"), F.col("n_name").alias("n")), h)("r", "n").agg(F.count("*").alias("customers"))
    )
add("j23_pivot", "SELECT o_custkey AS k, count(*) FILTER (WHERE o_orderstatus = 'F') AS f, count(*) FILTER (WHERE o_orderstatus = 'O') AS o FROM orders GROUP BY 1")(lambda s, d: T(s, d, "orders").groupBy(F.col("o_custkey").alias("k")).pivot("o_orderstatus", ["F", "O"]).count().select("k", F.coalesce("F", F.lit(0)).alias("f"), F.coalesce("O", F.lit(0)).alias("o")))
add("j23_unpivot", "SELECT p_partkey AS k, unnest(['size', 'len']) AS what, unnest([p_size::BIGINT, length(p_name)]) AS v FROM part")(lambda s, d: T(s, d, "part").select(F.col("p_partkey").alias("k"), F.col("p_size").cast("long").alias("size"), F.length("p_name").cast("long").alias("len")).unpivot("k", ["size", "len"], "what", "v"))
add("j24_max_by", "SELECT c_nationkey::BIGINT AS n, max(c_custkey) AS last, bool_and(c_acctbal > -1000) AS ok FROM customer GROUP BY 1")(lambda s, d: T(s, d, "customer").groupBy(F.col("c_nationkey").cast("long").alias("n")).agg(F.max_by("c_custkey", "c_custkey").alias("last"), F.bool_and(F.col("c_acctbal") > -1000).alias("ok")))
add("j25_statistics", "SELECT l_returnflag, round(avg(l_quantity), 6) AS mean, round(stddev_samp(l_quantity), 6) AS sd, round(corr(l_quantity, l_discount), 6) AS r FROM lineitem GROUP BY 1")(lambda s, d: T(s, d, "lineitem").groupBy("l_returnflag").agg(F.round(F.avg("l_quantity"), 6).alias("mean"), F.round(F.stddev_samp("l_quantity"), 6).alias("sd"), F.round(F.corr("l_quantity", "l_discount"), 6).alias("r")))
add("j28_having", "SELECT l_suppkey, count(*) AS n FROM lineitem GROUP BY 1 HAVING count(*) FILTER (WHERE l_quantity >= 45) >= 60")(lambda s, d: T(s, d, "lineitem").groupBy("l_suppkey").agg(F.count("*").alias("n"), F.count_if(F.col("l_quantity") >= 45).alias("big")).where("big >= 60").select("l_suppkey", "n"))


@add("j29_ranking", "SELECT c_custkey, row_number() OVER w AS rn, ntile(4) OVER w AS q, round(percent_rank() OVER w, 9) AS pr FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_custkey)")
def _(s, d):
    w = W.partitionBy("c_nationkey").orderBy("c_custkey")
    return T(s, d, "customer").select("c_custkey", F.row_number().over(w).cast("long").alias("rn"), F.ntile(4).over(w).cast("long").alias("q"), F.round(F.percent_rank().over(w), 9).alias("pr"))


@add("j30_gaps", f"WITH o AS (SELECT DISTINCT o_custkey AS k, {_M} AS m FROM orders) SELECT k, m, m - lag(m) OVER w AS gap, lead(m) OVER w AS next FROM o WINDOW w AS (PARTITION BY k ORDER BY m)")
def _(s, d):
    w = W.partitionBy("k").orderBy("m")
    o = T(s, d, "orders").select(F.col("o_custkey").alias("k"), month("o_orderdate").alias("m")).distinct()
    return o.select("k", "m", (F.col("m") - F.lag("m").over(w)).alias("gap"), F.lead("m").over(w).alias("next"))


@add("j31_trailing", f"WITH o AS (SELECT {_M} AS m, count(*) AS n FROM orders GROUP BY 1) SELECT m, sum(n) OVER (ORDER BY m RANGE BETWEEN 5 PRECEDING AND CURRENT ROW)::BIGINT AS half_year FROM o")
def _(s, d):
    o = T(s, d, "orders").groupBy(month("o_orderdate").alias("m")).agg(F.count("*").alias("n"))
    return o.select("m", F.sum("n").over(W.orderBy("m").rangeBetween(-5, 0)).alias("half_year"))


add("j34_top_per_group", "SELECT n, c_custkey FROM (SELECT c_nationkey::BIGINT AS n, c_custkey, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS r FROM customer) WHERE r <= 3")(lambda s, d: T(s, d, "customer").select(F.col("c_nationkey").cast("long").alias("n"), "c_custkey", F.row_number().over(W.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")).alias("r")).where("r <= 3").select("n", "c_custkey"))
for _op, _sql in (("intersect", "INTERSECT"), ("exceptAll", "EXCEPT ALL"), ("union", "UNION ALL")):
    add(f"j35_{_op.lower()}", f"SELECT o_custkey AS k FROM orders WHERE o_orderstatus = 'F' {_sql} SELECT o_custkey FROM orders WHERE o_orderstatus = 'O'")(lambda s, d, o=_op: getattr(T(s, d, "orders").where("o_orderstatus = 'F'").select(F.col("o_custkey").alias("k")), o)(T(s, d, "orders").where("o_orderstatus = 'O'").select(F.col("o_custkey").alias("k"))))
add("j36_strings", "SELECT p_partkey, upper(p_name) AS u, substring(p_brand, 1, 5) AS b, replace(p_type, ' ', '_') AS t, lpad(p_partkey::VARCHAR, 8, '0') AS l FROM part")(lambda s, d: T(s, d, "part").select("p_partkey", F.upper("p_name").alias("u"), F.substring("p_brand", 1, 5).alias("b"), F.replace("p_type", F.lit(" "), F.lit("_")).alias("t"), F.lpad(F.col("p_partkey").cast("string"), 8, "0").alias("l")))
add("j37_dates", "SELECT o_orderkey, year(o_orderdate) AS y, CAST(date_trunc('month', o_orderdate) AS DATE)::VARCHAR AS m, last_day(o_orderdate)::VARCHAR AS e, date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS n FROM orders")(lambda s, d: T(s, d, "orders").select("o_orderkey", F.year("o_orderdate").cast("long").alias("y"), F.date_trunc("month", "o_orderdate").cast("date").cast("string").alias("m"), F.last_day("o_orderdate").cast("string").alias("e"), F.datediff("o_orderdate", F.lit("1995-01-01").cast("date")).cast("long").alias("n")))
add("j39_arrays", "SELECT vec_id, len(embedding) AS n, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 6) AS norm2 FROM embeddings")(lambda s, d: T(s, d, "embeddings").select("vec_id", F.size("embedding").cast("long").alias("n"), F.round(F.aggregate("embedding", F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double")), 6).alias("norm2")))
add("j41_json", "SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events")(lambda s, d: T(s, d, "events").select("event_id", F.from_json("props", "k long")["k"].alias("k")))


@add("j51_presence_udf", f"WITH {_LIFE} SELECT id, greatest(0, least(f, 36) - greatest(s, 13) + 1) / 24.0::DOUBLE AS ratio FROM life")
def _(s, d):
    register(s)
    return life(s, d).select("id", F.call_function("presence_ratio", "s", "f", F.lit(13).cast("long"), F.lit(36).cast("long")).alias("ratio"))


@add("j52_cover_udaf", f"WITH {_LIFE}, n AS (SELECT c_nationkey::BIGINT AS n, s, f FROM life JOIN customer ON id = c_custkey) SELECT n, count(*) AS ticks FROM (SELECT DISTINCT n, unnest(range(s, f + 1)) AS k FROM n) GROUP BY n")
def _(s, d):
    register(s)
    j = life(s, d).join(T(s, d, "customer"), F.col("id") == F.col("c_custkey"))
    return j.groupBy(F.col("c_nationkey").cast("long").alias("n")).agg(F.call_function("cover_len", "s", "f").alias("ticks"))


@add("j53_ticks_udtf", f"WITH {_LIFE} SELECT k AS tick, count(*) AS alive FROM (SELECT unnest(range(s, f + 1)) AS k FROM life) GROUP BY k")
def _(s, d):
    register(s)
    life(s, d).createOrReplaceTempView("spangraph_life")
    return s.sql("SELECT t.tick, count(*) AS alive FROM spangraph_life, LATERAL explode_ticks(s, f) t GROUP BY t.tick")


add("j15_theta_join", f"WITH {_LIFE}, w AS (SELECT q AS qid, 7 * q AS p FROM range(12) t(q)) SELECT qid, count(*) AS alive FROM w JOIN life ON p BETWEEN s AND f GROUP BY qid")(lambda s, d: F.broadcast(s.range(12).select(F.col("id").alias("qid"), (7 * F.col("id")).alias("p"))).join(life(s, d), F.expr("p between s and f")).groupBy("qid").agg(F.count("*").alias("alive")))
add("j19_cross_join", "SELECT r_name, k FROM region, (VALUES ('a'), ('b')) t(k)")(lambda s, d: T(s, d, "region").select("r_name").crossJoin(F.broadcast(s.createDataFrame([("a",), ("b",)], "k string"))))
add("j33_top", "SELECT c_custkey, c_acctbal FROM customer ORDER BY c_acctbal DESC, c_custkey LIMIT 20 OFFSET 5")(lambda s, d: T(s, d, "customer").select("c_custkey", "c_acctbal").orderBy(F.desc("c_acctbal"), "c_custkey").offset(5).limit(20))
add("j38_math", "SELECT p_partkey, abs(p_size - 25)::BIGINT AS a, round(sqrt(p_size), 9) AS r, floor(p_retailprice)::BIGINT AS f, ceil(p_retailprice)::BIGINT AS c, (p_size % 7)::BIGINT AS m, (p_size // 7)::BIGINT AS q, round(ln(p_size), 9) AS l FROM part")(lambda s, d: T(s, d, "part").select("p_partkey", F.abs(F.col("p_size") - 25).cast("long").alias("a"), F.round(F.sqrt("p_size"), 9).alias("r"), F.floor("p_retailprice").alias("f"), F.ceil("p_retailprice").alias("c"), F.pmod("p_size", F.lit(7)).cast("long").alias("m"), F.expr("p_size div 7").alias("q"), F.round(F.log("p_size"), 9).alias("l")))
add("j40_maps", "SELECT n_regionkey::BIGINT AS r, count(*) AS n, sum(length(n_name))::BIGINT AS letters FROM nation GROUP BY 1")(lambda s, d: T(s, d, "nation").groupBy(F.col("n_regionkey").cast("long").alias("r")).agg(F.map_from_entries(F.collect_list(F.struct("n_nationkey", F.length("n_name").cast("long").alias("k")))).alias("m")).select("r", F.size(F.map_keys("m")).cast("long").alias("n"), F.aggregate(F.map_values("m"), F.lit(0).cast("long"), lambda a, x: a + x).alias("letters")))
add("j26_approx_distinct", "SELECT event_type, true AS near FROM events GROUP BY 1")(lambda s, d: T(s, d, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id", 0.02).alias("about"), F.countDistinct("user_id").alias("n")).select("event_type", (F.abs(F.col("about") - F.col("n")) <= 0.1 * F.col("n")).alias("near")))


@add("j54_grouped_map", f"WITH {_LIFE}, n AS (SELECT c_nationkey::BIGINT AS n, s, f FROM life JOIN customer ON id = c_custkey), t AS (SELECT n, unnest(range(s, f + 1)) AS k FROM n), c AS (SELECT n, k, count(*) AS alive FROM t GROUP BY n, k) SELECT n, max(alive)::BIGINT AS peak, arg_min(k, (-alive, k))::BIGINT AS at FROM c GROUP BY n")
def _(s, d):
    # a row per nation and tick goes to Python, so a group is as long as the history, not as its rows
    j = life(s, d).join(T(s, d, "customer"), F.col("id") == F.col("c_custkey")).select(F.col("c_nationkey").cast("long").alias("n"), F.explode(F.sequence("s", "f")).alias("k"))
    alive = j.groupBy("n", "k").agg(F.count("*").alias("alive"))

    def busiest(rows):
        return rows.sort_values(["alive", "k"], ascending=[False, True]).head(1).rename(columns={"alive": "peak", "k": "at"})[["n", "peak", "at"]]

    return alive.groupBy("n").applyInPandas(busiest, "n long, peak long, at long")
