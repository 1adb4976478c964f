"""Shared plumbing of the training-data operators: shared folders, settling, ids.

Nothing here keeps state on one machine: whatever has to outlive a stage is a
table in the folder the cluster names in ``spark.checkpoint.dir``.
"""

from __future__ import annotations

import ctypes
import gc
import io
import re
import tempfile
import uuid
import zipfile
from collections.abc import Callable, Iterator
from pathlib import Path

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from spangraph.llm.tokens import forget

#: Width of an id bucket. A bucket holds at most this many distinct ids, so a
#: window over one bucket is bounded whatever the table's size.
ID_BUCKET = 512
#: Bytes of rows that may be broadcast, once counted; beyond, the join is shuffled.
BROADCAST_BYTES = 32 << 20
#: Parts of a running total that one window adds up.
PARTS = 1024
#: Rows of an Arrow batch of texts.
BATCH_ROWS = 2000
#: Batches that a task yields between two returns of freed memory.
BETWEEN = 4


def ship(spark: SparkSession) -> None:
    """Send this package to the Python workers, once per session.

    Needed where the package isn't installed on the executors; Spark's own file
    server carries the archive. Texts are long, so Arrow batches are kept to
    ``BATCH_ROWS`` rows, which bounds what a worker holds.
    """
    sc = spark.sparkContext
    if int(spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")) > BATCH_ROWS:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(BATCH_ROWS))
    if getattr(sc, "_spangraph_shipped", False):
        return
    top = Path(__file__).resolve().parents[1]
    data = io.BytesIO()
    with zipfile.ZipFile(data, "w") as archive:
        for file in sorted(top.rglob("*.py")):
            archive.write(file, str(file.relative_to(top.parent)))
    path = Path(tempfile.mkdtemp(prefix="spangraph-")) / "spangraph_package.zip"
    path.write_bytes(data.getvalue())
    sc.addPyFile(str(path))
    sc._spangraph_shipped = True


def give_back() -> None:
    """Give memory that this process has freed back to the system."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)


Batches = Iterator[pa.RecordBatch]


def lean(run: Callable[[Batches], Batches], vocabulary: bool = False) -> Callable[[Batches], Batches]:
    """``run`` for ``mapInArrow``, in a worker that keeps no more than it needs between tasks.

    Workers are reused from stage to stage, beside a JVM that keeps its heap. What
    a task has freed goes back every ``BETWEEN`` batches and at its end, and
    vocabularies go when a worker turns to a task that uses none (without
    ``vocabulary``).
    """

    def over(batches: Batches) -> Batches:
        if not vocabulary:
            forget()
        try:
            for k, out in enumerate(run(batches), 1):
                yield out
                del out
                if k % BETWEEN == 0:
                    give_back()
        finally:
            give_back()

    return over


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share, as the session names it.

    Only where ``spark.checkpoint.dir`` is unset on a single machine (tests) is a
    temporary folder made, once per session; on a cluster that is an error.
    """
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if named:
        return named.rstrip("/")
    own = getattr(spark.sparkContext, "_spangraph_shared", None)
    if own is None:
        if re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master) is None:
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        own = "file://" + tempfile.mkdtemp(prefix="spangraph-")
        spark.sparkContext._spangraph_shared = own
    return own


def fresh_path(spark: SparkSession, what: str) -> str:
    """A new, unused path below the shared folder."""
    return f"{shared_dir(spark)}/{what}-{uuid.uuid4().hex}"


def settle(df: DataFrame, what: str = "settled") -> DataFrame:
    """Write ``df`` to the shared folder as Parquet and read it again.

    Cuts lineage and fixes results that depend on how rows were dealt out; the
    files survive the loss of an executor.
    """
    path = fresh_path(df.sparkSession, what)
    schema = df.schema
    df.write.parquet(path)
    return df.sparkSession.read.schema(schema).parquet(path)


def discard(df: DataFrame) -> None:
    """Delete the files of a settled table that nothing reads any more."""
    spark = df.sparkSession
    jvm = spark.sparkContext._jvm
    conf = spark.sparkContext._jsc.hadoopConfiguration()
    for folder in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
        if folder.startswith(shared_dir(spark).replace("file://", "file:").rstrip("/")) or shared_dir(spark) in folder:
            path = jvm.org.apache.hadoop.fs.Path(folder)
            path.getFileSystem(conf).delete(path, True)


def release(spark: SparkSession) -> None:
    """Let Spark delete the shuffle files of frames that nothing holds any more, which waits for the driver's collector."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def small(df: DataFrame, rows: int, most: int = BROADCAST_BYTES) -> DataFrame:
    """``df``, of so many counted rows, with a broadcast hint if they are few bytes.

    A row counts 16 bytes and 16 a column. Of a column of arrays, ``rows`` has to
    count the elements.
    """
    return F.broadcast(df) if rows * 16 * (1 + len(df.columns)) <= most else df


def unused(name: str, *frames: DataFrame) -> str:
    """``name``, with underscores before it until no frame has such a column."""
    taken = {c.lower() for df in frames for c in df.columns}
    while name.lower() in taken:
        name = "_" + name
    return name


def ranked(rows: DataFrame, group: list[str], order: list[str], name: str) -> DataFrame:
    """``rows``, settled, with column ``name``: the rank from 0 within ``group``.

    Rows are dealt by ranges, so no task holds a group, whatever its size and
    however ids are spread. A range has its own ranks, and starts where the counts
    of the ranges before it end; these counts, at most one for each range and one
    for each group, are all that is gathered. Ties keep the order of reading.
    """
    part, tie, inside, before = (unused(x, rows) for x in ("part", "tie", "inside", "before"))
    dealt = rows.withColumn(tie, F.monotonically_increasing_id()).repartitionByRange(*group, *order, tie)
    dealt = settle(dealt.withColumn(part, F.spark_partition_id()), "ranges")
    counts = dealt.groupBy(*group, part).agg(F.count("*").alias(before))
    earlier = Window.partitionBy(*group).orderBy(part).rowsBetween(Window.unboundedPreceding, -1)
    starts = counts.select(*(F.col(g).alias(f"{before}_{g}") for g in group), F.col(part).alias(f"{before}_part"), F.coalesce(F.sum(before).over(earlier), F.lit(0)).alias(before))
    on = F.col(part) == F.col(f"{before}_part")
    for g in group:
        on = on & F.col(g).eqNullSafe(F.col(f"{before}_{g}"))
    numbered = dealt.withColumn(inside, F.row_number().over(Window.partitionBy(part, *group).orderBy(*order, tie)) - 1)
    return numbered.join(F.broadcast(starts), on).select(*rows.columns, (F.col(before) + F.col(inside)).cast("long").alias(name))


def id_bucket(col: str, width: int = ID_BUCKET) -> Column:
    """Bucket of an integer id; null ids share one bucket of their own."""
    return F.floor(F.col(col) / F.lit(width)).cast("long")


def whole_text(col: str = "text") -> Column:
    """A text column with null read as the empty text."""
    return F.coalesce(F.col(col).cast("string"), F.lit(""))
