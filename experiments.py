"""Runs the experiments W1 to W8 at stated sizes and prints one JSON row per run: python experiments.py [W1 W3 ...]."""

from __future__ import annotations

import json
import os
import sys

ROOT = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = os.pathsep.join(filter(None, (ROOT, os.environ.get("PYTHONPATH", ""))))


def main(wanted: list[str]) -> None:
    from pyspark.sql import SparkSession

    from grovejoin.plans import workloads as W
    from grovejoin.sources import builders as B
    from grovejoin.sources.synthetic import synthetic_trees

    d, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "8g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")

    def told(name: str, rows) -> None:
        for row in rows:
            print(json.dumps({"experiment": name} | {k: round(v, 3) if isinstance(v, float) else v for k, v in row.items()}), flush=True)

    def held(trees):
        trees = trees.cache()
        trees.count()
        return trees

    W.measured("partition", synthetic_trees(spark, 40), 1)  # the first run of a session starts the Python workers
    if "W1" in wanted:  # W2 with it
        for name, trees in (("synthetic", synthetic_trees(spark, 2_000)), ("conversations", B.conversation_trees(spark, d)), ("binary sessions", B.binary_session_trees(spark, d))):
            told("W1", W.by_threshold(held(trees), name, taus=(1, 3, 5)))
    if "W3" in wanted:  # W4 with it
        told("W3", W.by_cardinality(held(synthetic_trees(spark, 10_000)), "synthetic", tau=3, methods=("partition", "string")))
    if "W5" in wanted:
        told("W5", W.sensitivity(spark, 400))
    if "W6" in wanted:
        told("W6", W.partitioning(held(synthetic_trees(spark, 2_000))))
    if "W7" in wanted:
        told("W7", W.index_ablation(held(synthetic_trees(spark, 300, size=40)), 2))
    if "W8" in wanted:
        told("W8", W.applications(spark, d))


if __name__ == "__main__":
    main(sys.argv[1:] or ["W1", "W3", "W5", "W6", "W7", "W8"])
