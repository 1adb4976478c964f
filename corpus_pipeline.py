"""The corpus pipeline: quality, line dedup, near dedup, mixing, packing.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame, which is written
as Parquet and read again as the next stage's ``docs``. All but the last return
the columns of ``documents``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from spangraph.llm import best_fit_packing, line_dedup, quality_classifier, shingle_near_dedup, source_mixing
from spangraph.llm.common import settle, unused
from spangraph.llm.queries import vocabulary


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keep what the quality classifier scores at one half or more."""
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    model = quality_classifier.train(docs, labels)
    name = unused("score", docs)
    return quality_classifier.score(docs, model, name=name).where(F.col(name) >= 0.5).select(*docs.columns)


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Take repeated lines out of the texts; n_chars follows."""
    done = line_dedup.dedup_lines(docs)
    return done.withColumn("n_chars", F.when(F.col("n_removed") > 0, F.length("text").cast("long")).otherwise(F.col("n_chars"))).select(*docs.columns)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keep one document of each group joined by Jaccard 0.8 of five-word shingles: by fingerprints, then what they miss."""
    return shingle_near_dedup.keep_one(docs).select(*docs.columns)


def mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Put the documents in the order of the mix."""
    return source_mixing.in_mixed_order(docs).select(*docs.columns)


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pack the documents' tokens into sequences, in the order of the mix: a row per piece."""
    return best_fit_packing.packed_in_order(best_fit_packing.with_places(docs), vocabulary("word_bpe_49k.json"), end_id=1, size=4096)


STAGES = [("quality classifier", quality), ("line dedup", lines), ("shingle near-dedup", near_duplicates), ("source mixing", mixing), ("best-fit packing", packing)]

#: No SQL: a learned classifier and a tokenizer stand in the way.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents of ``sf_dir``."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = settle(docs, f"stage{k}")
    return docs
