"""Similarity search: one query tree, or a few, against a collection."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from grovejoin.functions.distance import branch_distance, sequence_distance
from grovejoin.functions.trees import Shape, general_postorder

from .join import partition_join_rs
from .verify import verify

METHODS = ("partition", "string", "branch", "exact")


def query_frame(trees: DataFrame, label: Sequence, parent: Sequence[int], query_id: int = -1) -> DataFrame:
    Shape(label, parent)
    return trees.sparkSession.createDataFrame([(query_id, len(label), list(label), list(parent))], "tree_id long, n int, label array<" + trees.schema["label"].dataType.elementType.simpleString() + ">, parent array<int>")


def tree_search(trees: DataFrame, query: tuple[Sequence, Sequence[int]], tau: int, method: str = "partition") -> DataFrame:
    """tree_id, dist of the trees within tau of the query (label, parent). The query is one row, so it is broadcast."""
    if method not in METHODS:
        raise ValueError(f"unknown method {method}")
    label, parent = list(query[0]), list(query[1])
    asked = query_frame(trees, label, parent)
    near = trees.filter(F.col("n").between(len(label) - tau, len(label) + tau))  # reaches the scan if n is stored
    if method == "partition":
        found = partition_join_rs(asked, near, tau)
        return found.select(F.col("right_id").alias("tree_id"), "dist")
    if method != "exact":
        post = lambda t: [x for _, x in sorted(zip(general_postorder(Shape(*t)), t[0], strict=True), key=lambda x: x[0])]
        own = post((label, parent))

        def kept(batches):
            import pyarrow as pa

            for batch in batches:
                rows = zip(batch.column("label").to_pylist(), batch.column("parent").to_pylist(), strict=True)
                if method == "branch":
                    keep = [branch_distance((label, parent), t) <= 5 * tau for t in rows]
                else:
                    keep = [sequence_distance(label, t[0], tau) <= tau and sequence_distance(own, post(t), tau) <= tau for t in rows]
                yield batch.filter(pa.array(keep, pa.bool_()))

        near = near.select("tree_id", "n", "label", "parent").mapInArrow(kept, near.select("tree_id", "n", "label", "parent").schema)
    pairs = near.select(F.lit(-1).cast("long").alias("left_id"), F.col("tree_id").alias("right_id"))
    return verify(pairs, F.broadcast(asked), near, tau).select(F.col("right_id").alias("tree_id"), "dist")


def nearest(trees: DataFrame, query: tuple[Sequence, Sequence[int]], k: int, reach: int, method: str = "partition") -> DataFrame:
    """The k nearest trees within reach, ties by tree_id."""
    return tree_search(trees, query, reach, method).orderBy("dist", "tree_id").limit(k)
