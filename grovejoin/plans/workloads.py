"""The experiments W1 to W8: each yields rows of measures as dictionaries."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from grovejoin.operators import baselines, join, metrics
from grovejoin.sources import builders as B
from grovejoin.sources.synthetic import decay, synthetic_trees
from grovejoin.streaming.incremental import TreeStore

METHODS = ("partition", "string", "branch")
#: The sweeps; defaults are fanout 3, depth 5, labels 20, size 80.
SWEEPS = {"fanout": (2, 3, 4, 5, 6), "depth": (4, 5, 6, 7, 8), "labels": (3, 5, 10, 20, 50), "size": (40, 80, 120, 160, 200)}
SETS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "orders": B.order_trees, "conversations": B.conversation_trees, "binary_sessions": B.binary_session_trees, "pages": B.page_trees, "documents": B.document_trees,
    "synthetic": lambda spark, d: synthetic_trees(spark, 500),
}


def share(trees: DataFrame, fifths: int) -> DataFrame:
    """A nested fraction of a collection, by hash of the id."""
    return trees.filter(F.pmod(F.xxhash64("tree_id"), F.lit(5)) < fifths)


#: How each method is run where methods are compared: the partition join by its anchored index, with the string bound behind the match.
OPTIONS: dict[str, dict] = {"partition": {"select": "anchored", "prefilters": ("string",)}}


def measured(method: str, trees: DataFrame, tau: int) -> dict:
    return metrics.timed(method, trees, tau, **OPTIONS.get(method, {}))


def by_threshold(trees: DataFrame, name: str, taus=(1, 2, 3, 4, 5), methods=METHODS) -> Iterator[dict]:
    """W1 and W2: seconds by phase, candidates and results against tau."""
    for tau in taus:
        for method in methods:
            yield {"set": name, "tau": tau, "method": method} | measured(method, trees, tau)


def by_cardinality(trees: DataFrame, name: str, tau: int = 3, methods=METHODS) -> Iterator[dict]:
    """W3 and W4: the same against five equal steps of a collection."""
    for fifths in range(1, 6):
        part = share(trees, fifths).cache()
        try:
            for method in methods:
                yield {"set": name, "percent": 20 * fifths, "method": method} | measured(method, part, tau)
        finally:
            part.unpersist()


def sensitivity(spark: SparkSession, n_trees: int = 500, tau: int = 3, parameters=tuple(SWEEPS), methods=METHODS) -> Iterator[dict]:
    """W5: one generator parameter at a time, the others at their defaults."""
    for parameter in parameters:
        for value in SWEEPS[parameter]:
            trees = synthetic_trees(spark, n_trees, **{parameter: value}).cache()
            try:
                for method in methods:
                    yield {"parameter": parameter, "value": value, "method": method} | measured(method, trees, tau)
            finally:
                trees.unpersist()


def partitioning(trees: DataFrame, tau: int = 3) -> Iterator[dict]:
    """W6: balanced, floor and random cuts."""
    for scheme in ("balanced", "floor", "random"):
        yield {"scheme": scheme} | metrics.timed("partition", trees, tau, scheme=scheme) | metrics.piece_stats(trees, tau, scheme).first().asDict()


def index_ablation(trees: DataFrame, tau: int = 3) -> Iterator[dict]:
    """W7: selections, and the printed against the repaired window with its recall."""
    truth = baselines.exact_join(trees, tau).cache()
    for select, window in (("brute", "none"), ("label", "none"), ("position", "repaired"), ("two_layer", "repaired"), ("two_layer", "printed")):
        found = join.partition_join(trees, tau, select=select, window=window)
        yield {"select": select, "window": window} | metrics.index_funnel(trees, tau, select, window).first().asDict() | metrics.recall(found, truth).first().asDict()
    truth.unpersist()


def applications(spark: SparkSession, d: str, tau: int = 2) -> Iterator[dict]:
    """W8: near-duplicate documents, similar conversations, similar parts and those of competing brands: pairs and clusters; and a collection of pages that are refreshed."""
    for name, trees in (("documents", B.document_trees(spark, d)), ("conversations", B.conversation_trees(spark, d)), ("parts", B.part_trees(spark, d))):
        pairs = join.partition_join(trees, tau, collapse=True, prefilters=("string",)).cache()
        row = {"set": name, "tau": tau, "pairs": pairs.count(), "clusters": metrics.clusters(pairs).select("cluster").distinct().count()}
        if name == "parts":
            brand = trees.select(F.col("tree_id"), F.col("label")[0].alias("brand"))
            a, b = (brand.select(F.col("tree_id").alias(f"{side}_id"), F.col("brand").alias(f"{side}_brand")) for side in ("left", "right"))
            row["competitors"] = pairs.join(a, "left_id").join(b, "right_id").filter("left_brand <> right_brand").count()
        yield row
        pairs.unpersist()
    yield {"set": "page refreshes", "tau": tau} | refreshes(spark, B.page_trees(spark, d), tau)


def refreshes(spark: SparkSession, pages: DataFrame, tau: int, every: int = 5) -> dict:
    """Pages arrive, then every fifth comes again changed: pairs of the store without the old versions, against a bulk join of what is current."""
    again = F.pmod("tree_id", F.lit(every)) == 0
    fresh = decay(pages.filter(again), 0.02, labels=5).withColumn("tree_id", F.col("tree_id") + 1_000_000_000)
    store = TreeStore(spark, f"{metrics.checkpoint_root(spark).rstrip('/')}/refreshes-{uuid.uuid4().hex}", tau)
    store.add(pages, 0)
    store.add(fresh, 1)
    found = store.without(pages.filter(again)).cache()
    bulk = join.partition_join(pages.filter(~again).unionByName(fresh), tau).cache()
    row = {"pairs": found.count(), "missing": bulk.exceptAll(found).count(), "extra": found.exceptAll(bulk).count()}
    found.unpersist()
    bulk.unpersist()
    return row
