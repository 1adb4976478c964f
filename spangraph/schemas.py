"""Shapes of the tables that the engine passes around, and the query window."""

from __future__ import annotations

import tempfile
import uuid
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

VERTICES = "id long, s long, f long"
EDGES = "src long, dst long, s long, f long"
VIEW_VERTICES = "id long, lo long, hi long, ticks long"
VIEW_EDGES = "src long, dst long, lo long, hi long, ticks long"
TRIANGLES = "a long, b long, c long, lo long, hi long, ticks long"
LABELS = "id long, com long"


@dataclass(frozen=True)
class Window:
    """A query window of closed ticks; one tick if both ends are equal."""

    lo: int
    hi: int

    def __post_init__(self) -> None:
        if self.hi < self.lo:
            raise ValueError("a window ends before it starts")

    @property
    def ticks(self) -> int:
        return self.hi - self.lo + 1


@dataclass
class SpanGraph:
    """A graph whose vertices (id, s, f) and edges (src, dst, s, f) are valid from s to f.

    Several rows per vertex or pair are disjoint spans of one object. ``tables`` are
    the same vertices, each with its neighbours' spans (id, s, f, nbrs), where a
    source makes them vertex by vertex.
    """

    vertices: DataFrame
    edges: DataFrame
    tables: DataFrame | None = None


@dataclass
class View:
    """The graph as a window sees it: observed spans and their ticks.

    ``tables`` are the graph's, not yet cut to the window, where a source makes them
    vertex by vertex.
    """

    vertices: DataFrame
    edges: DataFrame
    window: Window
    tables: DataFrame | None = None


@dataclass
class Prepared:
    """What no partition changes: per-vertex counts, triangles, covers of edges."""

    view: View
    vertices: DataFrame  # id, ticks, degree, t_all, vt_all
    triangles: DataFrame
    cover: DataFrame  # src, dst, ticks


def cut(df: DataFrame, **options: int) -> DataFrame:
    """Cut lineage by a table in the folder the cluster names for checkpoints.

    A table, not ``checkpoint()``: that keeps the plan's constraints, which grow
    with every round of an iteration until planning takes longer than running.
    """
    spark: SparkSession = df.sparkSession
    sc = spark.sparkContext
    base = spark.conf.get("spark.checkpoint.dir", None) or sc.getConf().get("spark.checkpoint.dir")
    if base is None:
        base = getattr(sc, "_spangraph_tables", None) or "file://" + tempfile.mkdtemp(prefix="spangraph-")
        sc._spangraph_tables = base
    path = f"{base.rstrip('/')}/table-{uuid.uuid4().hex}"
    df.write.options(**options).parquet(path)
    return spark.read.schema(df.schema).parquet(path)
