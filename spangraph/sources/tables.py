"""Reading tables and edge lists, and keeping histories."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from spangraph.operators.spans import to_closed
from spangraph.schemas import SpanGraph


def read_table(spark: SparkSession, folder: str, name: str) -> DataFrame:
    """A Parquet table of a folder; times without zone stay so."""
    return spark.read.parquet(f"{folder}/{name}.parquet")


def read_edges(spark: SparkSession, path: str, fmt: str, mapping: dict[str, str] | None = None, bounds: str = "closed", **options: str) -> DataFrame:
    """(src, dst, s, f) from CSV, JSON, ORC, Parquet or any other format; ``mapping`` names the source columns."""
    df = spark.read.format(fmt).options(**options).load(path)
    m = {"src": "src", "dst": "dst", "s": "s", "f": "f"} | (mapping or {})
    s, f = to_closed(F.col(m["s"]).cast("long"), F.col(m["f"]).cast("long"), bounds)
    return df.select(F.col(m["src"]).cast("long").alias("src"), F.col(m["dst"]).cast("long").alias("dst"), s.alias("s"), f.alias("f"))


def from_rows(spark: SparkSession, vertices: list[tuple[int, int, int]], edges: list[tuple[int, int, int, int]]) -> SpanGraph:
    """A small graph from rows in memory."""
    return SpanGraph(spark.createDataFrame(vertices, "id long, s long, f long"), spark.createDataFrame(edges, "src long, dst long, s long, f long"))


def write_history(edges: DataFrame, path: str, epoch_ticks: int = 32, mode: str = "overwrite") -> None:
    """Edges by epoch of their start, sorted by start inside, so a window reads few files.

    Spans longer than an epoch go to a partition of their own (-1): their wide
    range would spoil the others' statistics.
    """
    epoch = F.when(F.col("f") - F.col("s") >= epoch_ticks, F.lit(-1)).otherwise(F.floor(F.col("s") / epoch_ticks)).cast("int")
    edges.withColumn("epoch", epoch).repartition("epoch").sortWithinPartitions("epoch", "s", "src").write.mode(mode).option("partitionOverwriteMode", "dynamic").partitionBy("epoch").parquet(path)


def read_history(spark: SparkSession, path: str, lo: int, hi: int, epoch_ticks: int = 32) -> DataFrame:
    """Edges that meet [lo, hi]; epochs that can't are not read."""
    df = spark.read.parquet(path)
    near = (F.col("epoch") == -1) | F.col("epoch").between(lo // epoch_ticks - 1, hi // epoch_ticks)
    return df.where(near & (F.col("s") <= hi) & (F.col("f") >= lo)).select("src", "dst", "s", "f")
