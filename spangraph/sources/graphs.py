"""Graphs over the given tables: who was there together, and when."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from spangraph.operators.view import hull_vertices
from spangraph.schemas import SpanGraph, Window
from spangraph.sources.meetings import meetings
from spangraph.sources.tables import read_table

WINDOWS = {"coactivity": Window(6, 20), "coactivity_runs": Window(6, 20), "planted": Window(13, 36), "coorder": Window(37, 48), "sharedlines": Window(10, 20), "trade": Window(13, 36), "turns": Window(1, 4), "coclients": Window(1, 96), "suppliers": Window(37, 48)}
#: Residues of the hash of a pair of customers.
RESIDUES = 100_000


def month(ts: str) -> Column:
    """Months since December 1994."""
    return ((F.year(ts) - 1995) * 12 + F.month(ts)).cast("long")


def _day(ts: str) -> Column:
    return (F.datediff(ts, F.lit("2024-01-01").cast("date")) + 1).cast("long")


def _seen(spark: SparkSession, folder: str) -> DataFrame:
    """(u, t, bin, d): users by the type, the ten-minute bin and the day of their events."""
    return read_table(spark, folder, "events").select(F.col("user_id").alias("u"), F.col("event_type").alias("t"), F.floor(F.unix_timestamp(F.col("ts").cast("timestamp")) / 600).alias("bin"), _day("ts").alias("d"))


def _co_days(spark: SparkSession, folder: str) -> DataFrame:
    """(src, dst, d): users with an event of one type in one ten-minute bin, and the day."""
    e = _seen(spark, folder).distinct()
    a, b = e.withColumnRenamed("u", "src"), e.select(F.col("u").alias("dst"), "t", "bin")
    return a.join(b, ["t", "bin"]).where("src < dst").select("src", "dst", "d")


def coactivity(spark: SparkSession, folder: str) -> SpanGraph:
    """Users with an event of one type in one ten-minute bin, from the first such day to the last."""
    met = lambda what: meetings(_seen(spark, folder), ["t", "bin"], what)
    return SpanGraph(met("vertices"), met("edges"), met("tables"))


def coactivity_runs(spark: SparkSession, folder: str) -> SpanGraph:
    """As coactivity, but each run of consecutive days is a span of its own."""
    d = _co_days(spark, folder).distinct()
    run = F.col("d") - F.row_number().over(W.partitionBy("src", "dst").orderBy("d"))
    e = d.withColumn("run", run).groupBy("src", "dst", "run").agg(F.min("d").alias("s"), F.max("d").alias("f")).drop("run")
    return SpanGraph(hull_vertices(e), e)


def planted(spark: SparkSession, folder: str, by_residue: bool | None = None) -> SpanGraph:
    """Customers: dense inside a nation, sparse across; the nation is the truth.

    Partners inside a nation are those whose residue of a hash is small: on the
    circle of residues, a range as long as ``limit`` that each customer knows. The
    circle is cut into blocks of that length, so a customer asks for the blocks that
    its range meets, three at most, by an equi-join. With ``by_residue`` false, all
    pairs of a nation are tried. No side is broadcast: sizes are guessed from files.
    """
    c = read_table(spark, folder, "customer").select(F.col("c_custkey").alias("id"), F.col("c_nationkey").alias("n"))
    n = c.count()
    life = read_table(spark, folder, "orders").groupBy(F.col("o_custkey").alias("id")).agg(F.min(month("o_orderdate")).alias("s"), F.max(month("o_orderdate")).alias("f"))
    c = c.hint("merge").join(life, "id")
    a, b = c.select(*(F.col(x).alias(f"a_{x}") for x in c.columns)), c.select(*(F.col(x).alias(f"b_{x}") for x in c.columns))
    h = lambda x, y: 7919 * F.col(x) + 104729 * F.col(y)
    limit = min(RESIDUES, 30_000_000 // max(1, n))
    near = (F.col("a_id") < F.col("b_id")) & (F.pmod(h("a_id", "b_id"), F.lit(RESIDUES)) < limit)
    if not limit:
        intra = a.join(b, F.lit(False))
    elif by_residue is None or by_residue:
        intra = _asked(a, limit).hint("merge").join(b.withColumn("block", F.expr(f"pmod(104729 * b_id, {RESIDUES}) div {limit}")), ["block"]).where(F.col("a_n") == F.col("b_n")).where(near)
    else:
        intra = a.hint("merge").join(b, F.col("a_n") == F.col("b_n")).where(near)
    cross = a.withColumn("b_id0", F.pmod(7919 * F.col("a_id") + 104729, F.lit(max(1, n)))).hint("merge").join(b, F.col("b_id0") == F.col("b_id")).where("a_n <> b_n")
    pairs = intra.select("a_id", "b_id", "a_s", "a_f", "b_s", "b_f").unionByName(cross.select("a_id", "b_id", "a_s", "a_f", "b_s", "b_f"))
    e = pairs.select(F.least("a_id", "b_id").alias("src"), F.greatest("a_id", "b_id").alias("dst"), F.greatest("a_s", "b_s").alias("s0"), F.least("a_f", "b_f").alias("f0")).distinct()
    e = e.select("src", "dst", (F.col("s0") + F.pmod(h("src", "dst"), F.lit(12))).alias("s"), (F.col("f0") - F.pmod(h("src", "dst"), F.lit(7))).alias("f")).where("s <= f")
    return SpanGraph(life, e)


def _asked(a: DataFrame, limit: int) -> DataFrame:
    """A row per block of residues that a customer's range meets; a range may run over the end of the circle."""
    first = f"pmod(-7919 * a_id, {RESIDUES})"
    last = f"({first} + {limit - 1})"
    blocks = f"array_distinct(array({first} div {limit}, least({last}, {RESIDUES - 1}) div {limit}, if({last} < {RESIDUES}, {first} div {limit}, 0L)))"
    return a.withColumn("block", F.explode(F.expr(blocks)))


def coorder(spark: SparkSession, folder: str) -> SpanGraph:
    l = read_table(spark, folder, "lineitem").select("l_orderkey", F.col("l_partkey").alias("p"), month("l_shipdate").alias("m"))
    a, b = l.select("l_orderkey", F.col("p").alias("src"), F.col("m").alias("m1")), l.select("l_orderkey", F.col("p").alias("dst"), F.col("m").alias("m2"))
    e = a.join(b, "l_orderkey").where("src < dst").groupBy("src", "dst").agg(F.min(F.least("m1", "m2")).alias("s"), F.max(F.greatest("m1", "m2")).alias("f"))
    return SpanGraph(hull_vertices(e), e)


def sharedlines(spark: SparkSession, folder: str) -> SpanGraph:
    """Documents that share a line of 20 characters or more, held by 2 to 50 documents."""
    docs, events = read_table(spark, folder, "documents"), read_table(spark, folder, "events")
    step = max(1, events.count() // max(1, docs.count()))
    starts = events.where(F.col("event_id") % step == 0).select((F.col("event_id") / step).cast("long").alias("id"), _day("ts").alias("s"))
    life = docs.select(F.col("doc_id").alias("id"), "n_chars").join(starts, "id").select("id", "s", (F.col("s") + F.col("n_chars") % 10).alias("f"))
    lines = docs.select(F.col("doc_id").alias("id"), F.explode(F.split("text", "\n")).alias("line")).where(F.length("line") >= 20).select("id", F.xxhash64("line").alias("k"), "line").distinct()
    rare = lines.groupBy("k", "line").agg(F.count("*").alias("n")).where("n between 2 and 50").select("k", "line")
    held = lines.join(rare, ["k", "line"]).select("id", "k", "line")
    pairs = held.withColumnRenamed("id", "src").join(held.withColumnRenamed("id", "dst"), ["k", "line"]).where("src < dst").select("src", "dst").distinct()
    e = pairs.join(life.select(F.col("id").alias("src"), F.col("s").alias("s1"), F.col("f").alias("f1")), "src").join(life.select(F.col("id").alias("dst"), F.col("s").alias("s2"), F.col("f").alias("f2")), "dst")
    return SpanGraph(life, e.select("src", "dst", F.greatest("s1", "s2").alias("s"), F.least("f1", "f2").alias("f")).where("s <= f"))


def trade(spark: SparkSession, folder: str) -> SpanGraph:
    """Nations whose customers bought 49 pieces or more from each other's suppliers."""
    l = read_table(spark, folder, "lineitem").where("l_quantity >= 49").select(F.col("l_orderkey").alias("o"), F.col("l_suppkey").alias("k"), month("l_shipdate").alias("m"))
    o = read_table(spark, folder, "orders").select(F.col("o_orderkey").alias("o"), F.col("o_custkey").alias("c"))
    c = read_table(spark, folder, "customer").select(F.col("c_custkey").alias("c"), F.col("c_nationkey").cast("long").alias("n1"))
    s = read_table(spark, folder, "supplier").select(F.col("s_suppkey").alias("k"), F.col("s_nationkey").cast("long").alias("n2"))
    e = l.join(o, "o").join(c, "c").join(s, "k").where("n1 <> n2").groupBy(F.least("n1", "n2").alias("src"), F.greatest("n1", "n2").alias("dst")).agg(F.min("m").alias("s"), F.max("m").alias("f"))
    return SpanGraph(hull_vertices(e), e)


def turns(spark: SparkSession, folder: str) -> SpanGraph:
    """Consecutive turns of a conversation: no triangles at all."""
    t = read_table(spark, folder, "conversations").select((F.col("conv_id") * 100 + F.col("turn")).alias("src"), "turn").distinct()
    b = t.select(F.col("src").alias("dst"))
    e = t.join(b, F.col("src") + 1 == F.col("dst")).select("src", "dst", F.col("turn").alias("s"), (F.col("turn") + 1).alias("f"))
    return SpanGraph(hull_vertices(e), e)


def coclients(spark: SparkSession, folder: str) -> SpanGraph:
    """Customers who ordered one part in one month."""
    l = read_table(spark, folder, "lineitem").select(F.col("l_orderkey").alias("o"), F.col("l_partkey").alias("p"))
    o = read_table(spark, folder, "orders").select(F.col("o_orderkey").alias("o"), F.col("o_custkey").alias("c"), month("o_orderdate").alias("m"))
    c = l.join(o, "o").select("p", "m", "c").distinct()
    e = c.withColumnRenamed("c", "src").join(c.withColumnRenamed("c", "dst"), ["p", "m"]).where("src < dst").groupBy("src", "dst").agg(F.min("m").alias("s"), F.max("m").alias("f"))
    return SpanGraph(hull_vertices(e), e)


def suppliers(spark: SparkSession, folder: str, least: int = 22) -> SpanGraph:
    """Suppliers that meet in so many pairs of lines of one order, or more: edges that last."""
    l = read_table(spark, folder, "lineitem").select("l_orderkey", F.col("l_suppkey").alias("k"), month("l_shipdate").alias("m"))
    a, b = l.select("l_orderkey", F.col("k").alias("src"), F.col("m").alias("m1")), l.select("l_orderkey", F.col("k").alias("dst"), F.col("m").alias("m2"))
    e = a.join(b, "l_orderkey").where("src < dst").groupBy("src", "dst").agg(F.count("*").alias("n"), F.min(F.least("m1", "m2")).alias("s"), F.max(F.greatest("m1", "m2")).alias("f"))
    e = e.where(F.col("n") >= least).drop("n")
    return SpanGraph(hull_vertices(e), e)


BUILDERS = {"coclients": coclients, "suppliers": suppliers, "coactivity": coactivity, "coactivity_runs": coactivity_runs, "planted": planted, "coorder": coorder, "sharedlines": sharedlines, "trade": trade, "turns": turns}


def truth(spark: SparkSession, folder: str) -> DataFrame:
    """(id, com): the nation of each customer."""
    return read_table(spark, folder, "customer").select(F.col("c_custkey").alias("id"), F.col("c_nationkey").cast("long").alias("com"))
