"""Headline workloads on $BENCH_SF_DIR at local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

ROOT = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = os.pathsep.join(filter(None, (ROOT, os.environ.get("PYTHONPATH", ""))))


def main() -> None:
    from pyspark.sql import SparkSession

    from grovejoin.operators import join, metrics
    from grovejoin.plans import catalog, relations, workloads  # noqa: F401  relations adds its queries to the catalog
    from grovejoin.sources import builders as B
    from grovejoin.sources.synthetic import synthetic_trees

    d, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "8g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    seconds: dict[str, float] = {}
    measures: dict[str, dict] = {}

    def run(name: str, action) -> None:
        began = time.time()
        got = action()
        seconds[name] = round(time.time() - began, 2)
        if isinstance(got, dict):
            measures[name] = {k: round(v, 3) if isinstance(v, float) else v for k, v in got.items()}

    sink = lambda df: df.write.format("noop").mode("overwrite").save()
    for size, taus, methods in ((2_000, (1, 3), ("partition", "string", "branch")), (10_000, (1, 3), ("partition", "string"))):
        trees = synthetic_trees(spark, size).cache()
        trees.count()
        workloads.measured("partition", trees.limit(40), 1)  # the first run of a session starts the Python workers
        for tau in taus:
            for method in methods:
                run(f"synthetic_{size}_{method}_t{tau}", lambda m=method, t=tau: workloads.measured(m, trees, t))  # noqa: B023
            run(f"synthetic_{size}_partition_alone_t{tau}", lambda t=tau: metrics.timed("partition", trees, t))  # noqa: B023
        trees.unpersist()
    documents = B.document_trees(spark, d).cache()
    documents.count()
    run("documents_partition_t2", lambda: sink(join.partition_join(documents, 2, collapse=True, prefilters=("string",))))
    documents.unpersist()
    for name in ("tree_stats_orders", "lcrs_orders", "equal_trees_orders", "asof_event_before_order", "running_sizes", "json_props_trees", "html_dom_nodes", "funnel_by_method", "bracket_order_trees"):
        run(name, lambda n=name: sink(catalog.QUERIES[n](spark, d)))
    try:
        from grovejoin.llm import queries as corpus
    except ModuleNotFoundError:
        corpus = None
    for name in ("op1_monotone_packing", "op3_license_templates", "op6_mpeg_frames", "op7_line_frequency", "op8_simhash_vantage", "op9_prefix_targets", "op10_byte_shards") if corpus else ():
        run(name, lambda n=name: sink(corpus.queries()[n](spark, d)))
    print(json.dumps({"metric": "total_seconds", "value": round(sum(seconds.values()), 2), "unit": "sec", "queries": seconds, "sf": os.path.basename(d.rstrip("/")).removeprefix("sf"), "measures": measures}))


if __name__ == "__main__":
    main()
