"""Headline queries over $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import tempfile
import time
from pathlib import Path

ROOT = Path(__file__).resolve().parent
sys.path.insert(0, str(ROOT))
os.environ["PYTHONPATH"] = f"{ROOT}:{os.environ.get('PYTHONPATH', '')}"

from pyspark.sql import SparkSession  # noqa: E402

from spangraph.operators import measures, seeding, triangles  # noqa: E402
from spangraph.operators.detect import communities  # noqa: E402
from spangraph.operators.view import window_view  # noqa: E402
from spangraph.sources.graphs import BUILDERS, WINDOWS  # noqa: E402


def main() -> None:
    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", str(2 * int(cpus))).config("spark.driver.memory", "12g").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").config("spark.checkpoint.dir", "file://" + tempfile.mkdtemp()).getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    view = lambda g: window_view(BUILDERS[g](spark, sf), WINDOWS[g])
    queries = {
        "view_coorder": lambda: view("coorder").edges,
        "triangles_coorder": lambda: triangles.triangles(view("coorder")),
        "triangles_low_to_high_coactivity": lambda: triangles.triangles(view("coactivity"), "low_to_high"),
        "triangles_oriented_coactivity": lambda: triangles.triangles(view("coactivity")),
        "prepared_coorder": lambda: measures.prepare(view("coorder")).vertices,
        "clustering_planted": lambda: measures.span_clustering(measures.prepare(view("planted"))),
        "seeds_planted": lambda: seeding.seed_stars(measures.prepare(view("planted"))),
        "communities_sharedlines": lambda: communities(BUILDERS["sharedlines"](spark, sf), WINDOWS["sharedlines"], gain="self", max_rounds=4).labels,
        "communities_sharedlines_exact": lambda: communities(BUILDERS["sharedlines"](spark, sf), WINDOWS["sharedlines"]).labels,
    }
    try:
        from spangraph.llm.queries import QUERIES
    except ImportError:
        QUERIES = {}
    queries |= {n: (lambda n=n: QUERIES[n](spark, sf)) for n in QUERIES}
    took = {}
    for name, make in queries.items():
        began = time.time()
        make().write.format("noop").mode("overwrite").save()
        took[name] = round(time.time() - began, 3)
        print(name, took[name], file=sys.stderr, flush=True)
    print(json.dumps({"metric": "total seconds of the headline queries", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": sf}))


if __name__ == "__main__":
    main()
