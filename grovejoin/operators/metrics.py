"""Measures of a join: the funnel from all pairs to results, recall, times, pieces, collections."""

from __future__ import annotations

import time
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from grovejoin.functions.cuts import Cutter
from grovejoin.functions.forest import Forest
from grovejoin.functions.trees import Shape

from . import baselines, join
from .blockwise import block_join
from .index import cut_pieces, hits, piece_count, piece_keys, size_pairs
from .stored import checkpoint_root, kept
from .verify import hit_counts, match_counts, verify

METHODS = ("partition", "string", "branch", "exact")


def method_candidates(method: str, trees: DataFrame, tau: int, **options) -> DataFrame:
    """left_id, right_id of the pairs that a method checks exactly."""
    if method == "partition":
        return join.candidates(trees, tau, **options)
    if method == "string":
        return baselines.string_candidates(trees, tau, **options)
    if method == "branch":
        return baselines.branch_candidates(trees, tau, **options)
    if method == "exact":
        slim = trees.select("tree_id", "n")
        return join.ordered(size_pairs(slim, slim, tau))
    raise ValueError(f"unknown method {method}")


def method_join(method: str, trees: DataFrame, tau: int, **options) -> DataFrame:
    return verify(method_candidates(method, trees, tau, **options), trees, trees, tau)


def window_pairs(trees: DataFrame, tau: int) -> DataFrame:
    """One row: pairs in the size window, from counts per size alone."""
    sizes = trees.groupBy("n").agg(F.count(F.lit(1)).alias("cnt"))
    other = sizes.select(F.col("n").alias("m"), F.col("cnt").alias("more"))
    reach = sizes.withColumn("m", F.explode(F.sequence("n", F.col("n") + tau)))
    return reach.join(other, "m").agg(F.coalesce(F.sum(F.when(F.col("m") == F.col("n"), F.col("cnt") * (F.col("cnt") - 1) / 2).otherwise(F.col("cnt") * F.col("more"))).cast("long"), F.lit(0)).alias("pairs_size"))


def funnel(method: str, trees: DataFrame, tau: int, **options) -> DataFrame:
    """One row: method, tau, pairs_all, pairs_size, candidates, results, false_candidates, precision."""
    n = trees.agg(F.count(F.lit(1)).alias("trees"))
    if method == "exact" and not options:  # every pair of the size window is checked: in blocks, which count both
        taken = kept(block_join(join.checked(trees), tau, counted=True), "taken")
        checked, results = (taken.agg(F.coalesce(F.sum(c), F.lit(0)).alias(name)) for c, name in (("checked", "candidates"), ("near", "results")))
    else:
        found = kept(method_candidates(method, trees, tau, **options), "candidates")  # counted and checked
        checked = found.agg(F.count(F.lit(1)).alias("candidates"))
        results = verify(found, trees, trees, tau).agg(F.count(F.lit(1)).alias("results"))
    row = n.join(window_pairs(trees, tau)).join(checked).join(results)  # one row each
    return row.select(
        F.lit(method).alias("method"), F.lit(tau).alias("tau"), (F.col("trees") * (F.col("trees") - 1) / 2).cast("long").alias("pairs_all"), "pairs_size", "candidates", "results",
        (F.col("candidates") - F.col("results")).alias("false_candidates"), F.when(F.col("candidates") > 0, F.col("results") / F.col("candidates")).alias("precision"),
    )


def index_funnel(trees: DataFrame, tau: int, select: str = "two_layer", window: str = "repaired", scheme: str = "balanced", layout: str = "exact", region: bool = False) -> DataFrame:
    """One row: index hits (piece, node), those that signatures leave, pairs with a hit, pairs with a match, pairs of the small-tree path."""
    pieces = kept(piece_keys(trees, tau, select, window, scheme), "pieces")
    met = hits(pieces, trees, tau, select, window, layout, region, told=True)
    slim = trees.select("tree_id", "n")
    counts = hit_counts(met, trees, trees, tau, pieces, window)
    row = counts.agg(*[F.coalesce(F.sum(c), F.lit(0)).cast("long").alias(c) for c in counts.columns])
    return kept(row.join(join.small_trees(slim, slim, tau).agg(F.count(F.lit(1)).alias("small_pairs"))), "funnel")  # one row each; worked out here, so that several funnels run one after another


def recall(found: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: truth, kept, recall (1 if there is nothing to find), extra."""
    keys = ["left_id", "right_id"]
    common = truth.select(*keys).join(found.select(*keys), keys).agg(F.count(F.lit(1)).alias("kept"))
    counts = truth.agg(F.count(F.lit(1)).alias("truth")).join(common).join(found.agg(F.count(F.lit(1)).alias("found")))
    return counts.select("truth", "kept", F.when(F.col("truth") > 0, F.col("kept") / F.col("truth")).otherwise(F.lit(1.0)).alias("recall"), (F.col("found") - F.col("kept")).alias("extra"))


def timed(method: str, trees: DataFrame, tau: int, **options) -> dict[str, float]:
    """Seconds of candidate generation (bounds included) and of verification, and the counts; candidates are cached between the two."""
    began = time.time()
    found = method_candidates(method, trees, tau, **options).cache()
    try:
        candidates = found.count()
        middle = time.time()
        results = verify(found, trees, trees, tau).count()
        return {"candidate_s": middle - began, "verify_s": time.time() - middle, "seconds": time.time() - began, "candidates": candidates, "results": results}
    finally:
        found.unpersist()


def speedup(seconds: dict[str, float], method: str = "partition") -> dict[str, float]:
    """Best competitor over the method, and the share of time saved."""
    best = min(v for k, v in seconds.items() if k != method)
    return {"speedup": best / seconds[method], "improvement": 1 - seconds[method] / best}


def piece_stats(trees: DataFrame, tau: int, scheme: str = "balanced", seed: int = 0) -> DataFrame:
    """One row: pieces, trees, size smallest, average, largest, average of each tree's smallest, and exact-layout keys per tree."""
    pieces = cut_pieces(trees, tau, scheme, seed)
    reach = F.least(F.lit(tau), F.lit(piece_count(tau)) - F.col("k"))
    by_tree = pieces.groupBy("tree_id").agg(F.count(F.lit(1)).alias("pieces"), F.min("size").alias("least"), F.max("size").alias("most"), F.sum("size").alias("nodes"), F.sum((2 * reach + 1) * (tau + 1)).alias("keys"))
    return by_tree.agg(
        F.count(F.lit(1)).alias("trees"), F.sum("pieces").alias("pieces"), F.min("least").alias("min_size"), F.max("most").alias("max_size"),
        (F.sum("nodes") / F.sum("pieces")).alias("avg_size"), F.avg("least").alias("avg_least"), F.avg("keys").alias("keys_per_tree"),
    )


def collection_stats(trees: DataFrame) -> DataFrame:
    """One row: trees, nodes, avg_n, min_n, max_n, labels, max_fanout, avg_depth (of nodes), avg_height (deepest node of each tree), max_depth."""
    nodes = trees.select("tree_id", F.explode(F.arrays_zip("label", "parent")).alias("x"))
    labels = nodes.agg(F.count_distinct("x.label").alias("labels"))
    fanout = nodes.filter("x.parent >= 0").groupBy("tree_id", "x.parent").count().agg(F.coalesce(F.max("count"), F.lit(0)).alias("max_fanout"))
    sizes = trees.agg(F.count(F.lit(1)).alias("trees"), F.sum("n").cast("long").alias("nodes"), F.avg("n").alias("avg_n"), F.min("n").alias("min_n"), F.max("n").alias("max_n"))
    total = F.aggregate("depth", F.lit(0).cast("long"), lambda s, x: s + x)
    deep = depths(trees).agg((F.sum(total) / F.sum(F.size("depth"))).alias("avg_depth"), F.avg(F.array_max("depth").cast("double")).alias("avg_height"), F.max(F.array_max("depth")).alias("max_depth"))
    return sizes.join(labels).join(fanout).join(deep)  # one row each


def depths(trees: DataFrame) -> DataFrame:
    """tree_id and the depth of each node, in preorder; narrow and linear."""

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                f = Forest(batch.column(0), batch.column(1), batch.column(2))
                ends = pa.array(np.concatenate([[0], np.cumsum(f.n)]), pa.int32())
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.ListArray.from_arrays(ends, pa.array(f.depth, pa.int32()))], names=["tree_id", "depth"])

    return trees.select("tree_id", "label", "parent").mapInArrow(rows, "tree_id long, depth array<int>")


def cut_work(trees: DataFrame, tau: int) -> DataFrame:
    """tree_id, n, least (smallest piece of the balanced cut), tests: feasibility tests made to find it; narrow."""
    delta = piece_count(tau)

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for tree_id, label, parent in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                cutter = Cutter(Shape(label, parent))
                least, _ = cutter.max_min_size(delta)
                out.append((tree_id, len(label), least, cutter.tests))
            yield pa.RecordBatch.from_arrays([pa.array([r[c] for r in out], t) for c, t in enumerate((pa.int64(), pa.int32(), pa.int32(), pa.int32()))], names=["tree_id", "n", "least", "tests"])

    return trees.filter(F.col("n") >= delta).select("tree_id", "label", "parent").mapInArrow(rows, "tree_id long, n int, least int, tests int")


def match_work(trees: DataFrame, tau: int, select: str = "two_layer", window: str = "repaired", scheme: str = "balanced") -> DataFrame:
    """One row: match calls and node comparisons that they make over all index hits of a self-join, and the hits that stood."""
    pieces = kept(piece_keys(trees, tau, select, window, scheme), "pieces")
    told = match_counts(hits(pieces, trees, tau, select, window, signed=False), trees, trees, tau, pieces, window)
    zero = lambda c: F.coalesce(F.sum(c), F.lit(0)).cast("long").alias(c)
    return kept(told.agg(zero("calls"), zero("comparisons"), zero("stood")), "work")  # worked out here, so that several run one after another


def spanning_links(pairs: DataFrame) -> DataFrame:
    """left_id, right_id: links with the same components as the pairs, from each tree of a task to the smallest that the task's pairs lead to. Where trees are dense their pairs are many more than these; narrow, and a task holds two numbers a tree."""

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, low = np.zeros(0, np.int64), np.zeros(0, np.int64)
        for batch in batches:
            left, right = np.concatenate([ids, batch.column(0).to_numpy()]), np.concatenate([low, batch.column(1).to_numpy()])
            ids, at = np.unique(np.concatenate([left, right]), return_inverse=True)
            a, b = at[: len(left)], at[len(left) :]
            top = np.arange(len(ids))
            while (top[a] != top[b]).any():
                x, y = np.minimum(top[a], top[b]), np.maximum(top[a], top[b])
                np.minimum.at(top, y, x)
                while (top[top] != top).any():
                    top = top[top]
            low = ids[top]
        some = ids != low
        yield pa.RecordBatch.from_arrays([pa.array(low[some]), pa.array(ids[some])], names=["left_id", "right_id"])

    return pairs.select("left_id", "right_id").mapInArrow(rows, "left_id long, right_id long")


def clusters(pairs: DataFrame, rounds: int = 50) -> DataFrame:
    """tree_id, cluster: the smallest id that links lead to. Rounds of minimum labels with pointer jumps; each is checkpointed, so a lost executor costs nothing."""
    spark = pairs.sparkSession
    if spark.sparkContext._jsc.sc().getCheckpointDir().isEmpty():
        spark.sparkContext.setCheckpointDir(checkpoint_root(spark))
    edges = pairs.select(F.col("left_id").alias("a"), F.col("right_id").alias("b"))
    edges = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct().checkpoint()
    now = edges.groupBy("a").agg(F.least(F.col("a"), F.min("b")).alias("low")).checkpoint()
    for _ in range(rounds):
        other = now.select(F.col("a").alias("b"), F.col("low").alias("theirs"))
        spread = edges.join(other, "b").groupBy("a").agg(F.min("theirs").alias("theirs")).join(now, "a").select("a", F.least("low", "theirs").alias("low"))
        jump = now.select(F.col("a").alias("low"), F.col("low").alias("lower"))
        after = spread.join(jump, "low", "left").select("a", F.least("low", F.coalesce("lower", "low")).alias("low")).checkpoint()
        changed = after.join(now.withColumnRenamed("low", "old"), "a").filter("low <> old").limit(1).count()
        now = after
        if not changed:
            return now.select(F.col("a").alias("tree_id"), F.col("low").alias("cluster"))
    raise RuntimeError("clusters didn't settle")
