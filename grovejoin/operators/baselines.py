"""The joins that the partition join is compared with."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from grovejoin.functions.forest import NO_LABEL, Forest, mixed, twig_keys
from grovejoin.functions.trees import Shape, general_postorder

from .blockwise import block_join
from .index import SPELLED_NODES, size_pairs
from .join import checked, ordered
from .segments import segment_pairs
from .verify import traversal_strings, verify


def exact_join(trees: DataFrame, tau: int, kernel: str = "within") -> DataFrame:
    """Every pair in the size window gets the exact distance: the ground truth."""
    trees = checked(trees)
    if kernel == "within":
        return block_join(trees, tau)
    slim = trees.select("tree_id", "n")
    return verify(ordered(size_pairs(slim, slim, tau)), trees, trees, tau, kernel)


def traversal_sequences(trees: DataFrame) -> DataFrame:
    """tree_id, n, pre, post as label arrays, for any number of labels."""
    name = trees.schema["label"].dataType.simpleString()

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            post = []
            for label, parent in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True):
                back = [None] * len(label)
                for x, rank in zip(label, general_postorder(Shape(label, parent)), strict=True):
                    back[rank] = x
                post.append(back)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), batch.column(2), pa.array(post, batch.column(2).type)], names=["tree_id", "n", "pre", "post"])

    return trees.select("tree_id", "n", "label", "parent").mapInArrow(rows, f"tree_id long, n int, pre {name}, post {name}")


def string_candidates(trees: DataFrame, tau: int, orders: tuple[str, ...] = ("pre", "post")) -> DataFrame:
    """Pairs in the size window whose label sequences are within tau in each of the orders.

    Trees of more than tau nodes meet by segments of their sequences, smaller ones by their sizes. Labels are one character each of about a million, by hash: no
    dictionary is gathered and any number of labels goes the same way. Two labels that share one can only bring a pair in; the exact distance tells it apart.
    """
    if not orders or set(orders) - {"pre", "post"}:
        raise ValueError("orders are pre and post")
    trees = checked(trees)
    tiny = traversal_strings(trees.filter(F.col("n") <= 2 * tau))
    pairs = size_pairs(tiny.filter(F.col("n") <= tau), tiny, tau, columns=orders)
    for o in orders:
        pairs = pairs.filter(F.levenshtein(f"small_{o}", f"large_{o}", tau) >= 0)
    met = segment_pairs(trees, tau, orders)
    long = traversal_strings(trees.filter(F.col("n") > SPELLED_NODES - tau))  # of others the bounds in the index were exact
    for side in ("small", "large"):
        met = met.join(long.select(F.col("tree_id").alias(f"{side}_id"), *[F.col(o).alias(f"{side}_{o}") for o in orders]), f"{side}_id", "left")
    for o in orders:
        met = met.filter(F.coalesce(F.levenshtein(f"small_{o}", f"large_{o}", tau), F.lit(0)) >= 0)
    return ordered(pairs.select("small_id", "large_id").unionByName(met.select("small_id", "large_id")))


def string_join(trees: DataFrame, tau: int, orders: tuple[str, ...] = ("pre", "post"), kernel: str = "within") -> DataFrame:
    return verify(string_candidates(trees, tau, orders), trees, trees, tau, kernel)


def branch_rows(trees: DataFrame, transform: str = "siblings") -> DataFrame:
    """tree_id, n, branch (hash), cnt: the bag of one-level twigs of the left-child/right-sibling form, or of trees that are binary already; narrow."""
    if transform not in ("siblings", "binary"):
        raise ValueError("transform is siblings or binary")

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            f = Forest(batch.column(0), batch.column(1), batch.column(2))
            branch = _branch_hashes(f, transform)
            order = np.lexsort((branch, f.tree))
            first = np.ones(len(order), bool)
            first[1:] = (branch[order[1:]] != branch[order[:-1]]) | (f.tree[order[1:]] != f.tree[order[:-1]])
            at = np.flatnonzero(first)
            tree = f.tree[order[at]]
            yield pa.RecordBatch.from_arrays([
                pa.array(f.tree_id[tree], pa.int64()), pa.array(f.n[tree], pa.int32()), pa.array(branch[order[at]], pa.int64()), pa.array(np.diff(np.append(at, len(order))), pa.int32()),
            ], names=["tree_id", "n", "branch", "cnt"])

    return trees.select("tree_id", "label", "parent").mapInArrow(rows, "tree_id long, n int, branch long, cnt int")


def branch_overlaps(trees: DataFrame, tau: int, transform: str = "siblings") -> DataFrame:
    """small_id, large_id, small_n, large_n, common: pairs in the size window that share a branch, and how many."""
    bag = branch_rows(checked(trees), transform)
    a = bag.withColumn("size_key", F.explode(F.sequence(F.col("n"), F.col("n") + tau))).select("branch", "size_key", F.col("tree_id").alias("small_id"), F.col("n").alias("small_n"), F.col("cnt").alias("small_cnt"))
    b = bag.select("branch", F.col("n").alias("size_key"), F.col("tree_id").alias("large_id"), F.col("n").alias("large_n"), F.col("cnt").alias("large_cnt"))
    met = a.join(b, ["branch", "size_key"]).filter("small_n < large_n or small_id < large_id")
    return met.groupBy("small_id", "large_id", "small_n", "large_n").agg(F.sum(F.least("small_cnt", "large_cnt")).alias("common"))


#: Numbers that branches are counted in, and how many of them go to each task: any order of branches serves, but the rarer come first the fewer trees meet.
RARITY = 1 << 16


def _branch_hashes(forest: Forest, transform: str) -> np.ndarray:
    """Of each node the twig below it."""
    if transform == "siblings":
        left, right = forest.lc, forest.rs
    else:
        left, right = forest.lc, forest.follow(forest.lc, forest.rs)
        if (forest.follow(right, forest.rs) >= 0).any():
            raise ValueError("a node has more than two children")
    return twig_keys(np.zeros(len(forest.node), np.int64), forest.hash, forest.of(left, forest.hash, NO_LABEL), forest.of(right, forest.hash, NO_LABEL))


def _branch_tokens(forest: Forest, transform: str) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """tree, branch and token of each node, by tree and branch; a branch's first, second, ... occurrence in a tree are different tokens, so what two bags share are the tokens of both."""
    branch = _branch_hashes(forest, transform)
    order = np.lexsort((branch, forest.tree))
    tree, branch = forest.tree[order], branch[order]
    first = np.ones(len(order), bool)
    first[1:] = (branch[1:] != branch[:-1]) | (tree[1:] != tree[:-1])
    starts = np.flatnonzero(first)
    nth = np.arange(len(order)) - starts[np.cumsum(first) - 1]
    return tree, branch, mixed(branch.view(np.uint64), nth.astype(np.uint64))


def _by_batch(trees: DataFrame, made, ddl: str) -> DataFrame:
    """Rows that a function of a batch's Forest gives; narrow."""

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                yield made(Forest(batch.column(0), batch.column(1), batch.column(2)))

    return trees.select("tree_id", "label", "parent").mapInArrow(rows, ddl)


def branch_rarity(trees: DataFrame, transform: str = "siblings") -> np.ndarray:
    """How many nodes have a branch of each of RARITY numbers: as much to gather for any collection."""

    def counted(f: Forest) -> pa.RecordBatch:
        held = np.bincount((_branch_hashes(f, transform).view(np.uint64) % np.uint64(RARITY)).astype(np.int64), minlength=RARITY)
        some = np.flatnonzero(held)
        return pa.RecordBatch.from_arrays([pa.array(some, pa.int64()), pa.array(held[some], pa.int64())], names=["number", "nodes"])

    told = _by_batch(trees, counted, "number long, nodes long").groupBy("number").agg(F.sum("nodes").alias("nodes")).toArrow()
    out = np.zeros(RARITY, np.int64)
    out[told.column("number").to_numpy()] = told.column("nodes").to_numpy()
    return out


def rare_branches(trees: DataFrame, tau: int, rarity: np.ndarray, probing: bool, transform: str = "siblings") -> DataFrame:
    """key, tree_id, n, place, one, two: the rarest tokens of each tree that a partner within 5 * tau has to share, with their place and two sketches of all tokens. probing: a row for each size of the smaller partner."""
    names = ["key", "tree_id", "n", "place", "one", "two"]

    def made(f: Forest) -> pa.RecordBatch:
        tree, branch, token = _branch_tokens(f, transform)
        order = np.lexsort((token, branch, rarity[(branch.view(np.uint64) % np.uint64(RARITY)).astype(np.int64)], tree))
        place, sorted_token = np.arange(len(order)) - f.base, token[order]
        sketches = [np.bitwise_xor.reduceat(np.uint64(1) << (mixed(token, np.uint64(salt)) >> np.uint64(58)), f.start).view(np.int64) for salt in (1, 2)]
        owners, keys, places = [], [], []
        for more in range(tau + 1) if probing else (0,):
            some = np.flatnonzero((place <= (5 * tau + (more if probing else 0)) // 2) & (f.n[tree] > more))
            owners.append(tree[some])
            keys.append(mixed(sorted_token[some], (f.n[tree[some]] - more).astype(np.uint64)))
            places.append(place[some])
        at = np.concatenate(owners)
        return pa.RecordBatch.from_arrays([
            pa.array(np.concatenate(keys).view(np.int64)), pa.array(f.tree_id[at], pa.int64()), pa.array(f.n[at], pa.int32()), pa.array(np.concatenate(places), pa.int32()), *(pa.array(x[at]) for x in sketches),
        ], names=names)

    return _by_batch(trees, made, "key long, tree_id long, n int, place int, one long, two long")


def branch_bags(trees: DataFrame, transform: str = "siblings") -> DataFrame:
    """tree_id, bag: all tokens as bytes of sorted numbers; narrow."""

    def made(f: Forest) -> pa.RecordBatch:
        tree, _, token = _branch_tokens(f, transform)
        token = token[np.lexsort((token, tree))]
        return pa.RecordBatch.from_arrays([pa.array(f.tree_id, pa.int64()), pa.array([token[a : a + n].tobytes() for a, n in zip(f.start.tolist(), f.n.tolist(), strict=True)], pa.binary())], names=["tree_id", "bag"])

    return _by_batch(trees, made, "tree_id long, bag binary")


def _near_bags(pairs: DataFrame, trees: DataFrame, tau: int, transform: str) -> DataFrame:
    """The pairs (small_id, large_id) whose bags differ by at most 5 * tau."""
    bags = branch_bags(trees, transform)
    for side in ("small", "large"):
        pairs = pairs.join(bags.select(F.col("tree_id").alias(f"{side}_id"), F.col("bag").alias(f"{side}_bag")), f"{side}_id")

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            bags = [[np.frombuffer(x, np.uint64) for x in batch.column(c).to_pylist()] for c in (2, 3)]
            sizes = [np.array([len(x) for x in held], np.int64) for held in bags]
            token = np.concatenate([np.zeros(0, np.uint64), *bags[0], *bags[1]])
            pair = np.concatenate([np.repeat(np.arange(batch.num_rows), n) for n in sizes])
            order = np.lexsort((token, pair))
            token, pair = token[order], pair[order]
            common = np.bincount(pair[1:][(token[1:] == token[:-1]) & (pair[1:] == pair[:-1])], minlength=batch.num_rows)
            some = pa.array(np.flatnonzero(sizes[0] + sizes[1] - 2 * common <= 5 * tau))
            yield pa.RecordBatch.from_arrays([batch.column(0).take(some), batch.column(1).take(some)], names=["small_id", "large_id"])

    return pairs.select("small_id", "large_id", "small_bag", "large_bag").mapInArrow(rows, "small_id long, large_id long")


def branch_candidates(trees: DataFrame, tau: int, transform: str = "siblings") -> DataFrame:
    """Pairs in the size window whose branch distance is at most 5 * tau, those that share no branch included.

    Bags of n and m branches that near share (n + m - 5 * tau) / 2 at least, so one of the rarest of each, as many as may be missing and one more; by these trees meet, and
    the whole bags of those that meet are compared.
    """
    if transform not in ("siblings", "binary"):
        raise ValueError("transform is siblings or binary")
    trees = checked(trees)
    rarity = branch_rarity(trees, transform)
    a = rare_branches(trees, tau, rarity, False, transform).select("key", *[F.col(c).alias(f"small_{c}") for c in ("n", "place", "one", "two")], F.col("tree_id").alias("small_id"))
    b = rare_branches(trees, tau, rarity, True, transform).withColumnsRenamed({"tree_id": "large_id", "n": "large_n"})
    more = F.col("large_n") - F.col("small_n")
    near = more.between(0, tau) & ((F.col("small_n") < F.col("large_n")) | (F.col("small_id") < F.col("large_id")))
    near &= (F.col("small_place") <= (5 * tau - more) / 2) & (F.col("place") <= (5 * tau + more) / 2) & (F.col("small_n") + F.col("large_n") > 5 * tau)
    for c in ("one", "two"):
        near &= F.bit_count(F.col(c).bitwiseXOR(F.col(f"small_{c}"))) <= 5 * tau
    met = a.join(b, "key").filter(near).select("small_id", "large_id").distinct()
    tiny = trees.filter(F.col("n") <= 5 * tau).select("tree_id", "n")
    apart = size_pairs(tiny, tiny, tau).filter(F.col("small_n") + F.col("large_n") <= 5 * tau)
    return ordered(_near_bags(met, trees, tau, transform).unionByName(apart.select("small_id", "large_id")))


def branch_join(trees: DataFrame, tau: int, transform: str = "siblings", kernel: str = "within") -> DataFrame:
    return verify(branch_candidates(trees, tau, transform), trees, trees, tau, kernel)


def branch_distances(trees: DataFrame, tau: int) -> DataFrame:
    """left_id, right_id, branch_dist of pairs in the size window that share a branch."""
    got = branch_overlaps(trees, tau)
    return got.select(F.least("small_id", "large_id").alias("left_id"), F.greatest("small_id", "large_id").alias("right_id"), (F.col("small_n") + F.col("large_n") - 2 * F.col("common")).cast("long").alias("branch_dist"))
