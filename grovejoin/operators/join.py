"""The partition join and its variants. Every join returns left_id, right_id, dist (dist <= tau)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .blockwise import block_join
from .index import SPREAD, hits, meeting_twigs, piece_count, piece_keys, size_pairs
from .stored import kept
from .verify import checked_options, matched, verify, within_strings


def checked(trees: DataFrame) -> DataFrame:
    """trees, failing while it runs on a null tree_id; ids are to be unique."""
    safe = F.when(F.col("tree_id").isNull(), F.raise_error(F.lit("tree_id is null")).cast("long")).otherwise(F.col("tree_id").cast("long"))
    return trees.select(safe.alias("tree_id"), "n", "label", "parent")


def ordered(pairs: DataFrame) -> DataFrame:
    """Self-join pairs with the smaller id on the left."""
    return pairs.select(F.least("small_id", "large_id").alias("left_id"), F.greatest("small_id", "large_id").alias("right_id"))


def small_trees(left: DataFrame, right: DataFrame, tau: int, both_ways: bool = False) -> DataFrame:
    """Pairs in the size window whose smaller tree has too few nodes to be cut: all are candidates."""
    few = F.col("n") < piece_count(tau)
    pairs = size_pairs(left.filter(few), right, tau, both_ways)
    return pairs.select("small_id", "large_id")


#: Trees of so many nodes altogether are sent to every task that matches their pairs; of more, pairs and trees are dealt by id.
SENT_NODES = 500_000


def few_nodes(pieces: DataFrame) -> bool:
    """Whether the trees of stored pieces have at most SENT_NODES nodes."""
    return (pieces.filter("k = 1").agg(F.sum("n")).first()[0] or 0) <= SENT_NODES


def small_join(trees: DataFrame, tau: int, kernel: str = "within", prefilters: tuple[str, ...] = ()) -> DataFrame:
    """left_id, right_id, dist of the small_trees() pairs of a self-join within tau. They are nearly all pairs of their sizes, so with the banded kernel,
    which takes many at once, they are joined in blocks and need no string bound; with other kernels and bounds one by one."""
    if kernel == "within" and not set(prefilters) - {"string"}:
        return block_join(trees, tau, below=piece_count(tau))
    slim = trees.select("tree_id", "n")
    return verify(ordered(small_trees(slim, slim, tau)), trees, trees, tau, kernel, prefilters)


def keyed_hits(trees: DataFrame, probed: DataFrame, tau: int, select="two_layer", window="repaired", scheme="balanced", layout="exact", region=False, seed=0, both_ways=False, bounded=False, spelled=False) -> tuple[DataFrame, DataFrame]:
    """Pieces of trees that meet nodes of probed trees in the index, and all pieces, stored: each tree is cut once. bounded and spelled: as in hits(), where the window has a bound.
    A bounded self-join of many nodes leaves out twigs that only one tree has."""
    pieces = kept(piece_keys(trees, tau, select, window, scheme, seed, spelled), "pieces")
    probed = probed.filter(F.col("n") >= (1 if both_ways else piece_count(tau)))
    pruned = bounded and not both_ways and select in ("label", "two_layer", "anchored") and not few_nodes(pieces)
    return hits(pieces, probed, tau, select, window, layout, region, both_ways, bounded=bounded and window != "printed", spelled=spelled, meeting=meeting_twigs(pieces, probed) if pruned else None), pieces


def piece_candidates(trees: DataFrame, probed: DataFrame, tau: int, window: str = "repaired", **options) -> DataFrame:
    """Distinct small_id, large_id that share a piece."""
    met, pieces = keyed_hits(trees, probed, tau, window=window, **options)
    return matched(met, trees, probed, tau, pieces, window)


def candidates(trees: DataFrame, tau: int, prefilters: tuple[str, ...] = (), **options) -> DataFrame:
    """left_id, right_id of all pairs that reach the exact distance in a self-join; with prefilters ("string",) those that this bound leaves."""
    checked_options("within", prefilters)
    trees = checked(trees)
    slim = trees.select("tree_id", "n")
    found = ordered(piece_candidates(trees, trees, tau, **options).unionByName(small_trees(slim, slim, tau)))
    return within_strings(found, trees, trees, tau) if "string" in prefilters else found


def equal_trees(trees: DataFrame) -> DataFrame:
    """Pairs of equal trees: through their classes, so no array is compared twice and a class's pairs are spelled out by several tasks."""
    return class_pairs(tree_classes(trees))


def class_pairs(members: DataFrame) -> DataFrame:
    """left_id, right_id, dist 0 of all trees (tree_id) that share a class_id. A class is dealt over SPREAD tasks, the other side goes to each."""
    a = members.select("class_id", F.col("tree_id").alias("left_id"), F.pmod(F.xxhash64("tree_id"), F.lit(SPREAD)).cast("int").alias("part"))
    b = members.select("class_id", F.col("tree_id").alias("right_id"), F.explode(F.sequence(F.lit(0), F.lit(SPREAD - 1))).alias("part"))
    return a.join(b, ["class_id", "part"]).filter("left_id < right_id").select("left_id", "right_id", F.lit(0).alias("dist"))


def partition_join(trees: DataFrame, tau: int, *, select: str = "two_layer", window: str = "repaired", scheme: str = "balanced", layout: str = "exact", region: bool = False, prefilters: tuple[str, ...] = (), kernel: str = "within", seed: int = 0, collapse: bool = False) -> DataFrame:
    """Self-join. With collapse, equal trees are joined once, through the one of smallest id, and their pairs spelled out at the end."""
    piece_count(tau)
    if tau == 0:
        return equal_trees(trees)
    if collapse:
        return _collapsed(trees, tau, dict(select=select, window=window, scheme=scheme, layout=layout, region=region, prefilters=prefilters, kernel=kernel, seed=seed))
    trees = checked(trees)
    met, pieces = keyed_hits(trees, trees, tau, select, window, scheme, layout, region, seed, bounded=True, spelled=True)
    cut = trees.filter(F.col("n") >= piece_count(tau))
    found = matched(met, cut, cut, tau, pieces, window, kernel, prefilters, sent=few_nodes(pieces)).select(F.least("small_id", "large_id").alias("left_id"), F.greatest("small_id", "large_id").alias("right_id"), "dist")
    return found.unionByName(small_join(trees, tau, kernel, prefilters))


def tree_classes(trees: DataFrame) -> DataFrame:
    """tree_id, class_id: the smallest id among the equal trees. Copies are never gathered in one row or window: the classes' arrays are joined back to the trees."""
    trees = checked(trees)
    classes = trees.groupBy("label", "parent").agg(F.min("tree_id").alias("class_id"))
    return trees.select("tree_id", "label", "parent").join(classes, ["label", "parent"]).select("tree_id", "class_id")


def class_holders(trees: DataFrame) -> DataFrame:
    """The tree of smallest id of each class of equal trees, as tree rows, and held: how many trees are in the class. Classes are counted before anything is shuffled, so copies cost a row of a task at most."""
    classes = checked(trees).groupBy("label", "parent").agg(F.min("tree_id").alias("tree_id"), F.first("n").alias("n"), F.count(F.lit(1)).alias("held"))
    return classes.select("tree_id", "n", "label", "parent", "held")


def equal_links(trees: DataFrame) -> DataFrame:
    """One link from each copy to its class's smallest id: the components of equal_trees() with as many rows as there are copies."""
    return tree_classes(trees).filter("class_id <> tree_id").select(F.col("class_id").alias("left_id"), F.col("tree_id").alias("right_id"), F.lit(0).alias("dist"))


def class_join(trees: DataFrame, tau: int, **options) -> DataFrame:
    """Pairs of class representatives within tau. With tree_classes() they tell every pair, without spelling out the copies."""
    trees = checked(trees)
    holders = kept(class_holders(trees).drop("held"), "classes")
    return partition_join(holders, tau, **options)


def _collapsed(trees: DataFrame, tau: int, options: dict) -> DataFrame:
    trees = kept(trees, "trees")
    members = tree_classes(trees)
    left, right = (members.select("class_id", F.col("tree_id").alias(name)) for name in ("x", "y"))
    within = class_pairs(members).select(F.col("left_id").alias("x"), F.col("right_id").alias("y"), "dist")
    across = class_join(trees, tau, **options)
    across = across.join(left.withColumnRenamed("class_id", "left_id"), "left_id").join(right.withColumnRenamed("class_id", "right_id"), "right_id").select("x", "y", "dist")
    return within.unionByName(across).select(F.least("x", "y").alias("left_id"), F.greatest("x", "y").alias("right_id"), "dist")


def partition_join_rs(left: DataFrame, right: DataFrame, tau: int, *, select: str = "two_layer", window: str = "repaired", scheme: str = "balanced", layout: str = "exact", region: bool = False, prefilters: tuple[str, ...] = (), kernel: str = "within", seed: int = 0) -> DataFrame:
    """All pairs of a tree of left and a tree of right within tau. Trees of left are cut, whichever is larger; ids may be shared."""
    left, right = checked(left), checked(right)
    met, pieces = keyed_hits(left, right, tau, select, window, scheme, layout, region, seed, both_ways=True, bounded=True)
    found = matched(met, left, right, tau, pieces, window, kernel, prefilters).select(F.col("small_id").alias("left_id"), F.col("large_id").alias("right_id"), "dist")
    slim = lambda t: t.select("tree_id", "n")
    few = small_trees(slim(left), slim(right), tau, both_ways=True).select(F.col("small_id").alias("left_id"), F.col("large_id").alias("right_id"))
    return found.unionByName(verify(few, left, right, tau, kernel, prefilters))
