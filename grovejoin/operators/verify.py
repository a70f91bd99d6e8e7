"""Exact checks of candidate pairs, and matching of pieces."""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from grovejoin.functions import distance as D
from grovejoin.functions.blocks import OVERHEAD, Coded, Shapes, listed_distances, stacked
from grovejoin.functions.cuts import piece_stands, radius
from grovejoin.functions.forest import Forest
from grovejoin.functions.runs import whole_runs
from grovejoin.functions.trees import Shape

KERNELS = {"hybrid": D.ted_hybrid, "left": D.ted_left, "right": D.ted_right, "heavy": D.ted_heavy, "forest": D.ted_forest}
PREFILTERS = ("hash", "histogram", "string", "branch")


def may_match(a: tuple, b: tuple, tau: int, prefilters: tuple[str, ...]) -> bool:
    """False only for pairs farther apart than tau, by the bounds that are taken on the trees themselves."""
    for name in prefilters:
        if name == "histogram":
            x, y = Counter(a[0]), Counter(b[0])
            # a rename changes two counts by one, an insertion or deletion one
            if max(sum((x - y).values()), sum((y - x).values())) > tau:
                return False
        elif name == "branch":
            if D.branch_distance(a, b) > 5 * tau:
                return False
    return True


class Prepared:
    """The trees that a task has met last, so that a tree of many pairs is prepared once; bounded by their nodes."""

    def __init__(self, most_nodes: int = 300_000):
        self.most, self.nodes, self.held = most_nodes, 0, {}

    def get(self, tree_id: int, label: pa.ListScalar, parent: pa.ListScalar) -> D.Sides:
        found = self.held.get(tree_id)
        if found is None:
            found = D.Sides(label.as_py(), parent.as_py())
            if self.nodes + len(found.tree[0]) > self.most:
                self.held.clear()
                self.nodes = 0
            self.held[tree_id] = found
            self.nodes += len(found.tree[0])
        return found


class Listed:
    """Distances of whole batches of pairs in a task."""

    #: Kernels and prefilters of which pairs of the same shapes are taken together.
    KERNELS = ("within", "left", "right", "hybrid")

    def __init__(self, tau: int, kernel: str, prefilters: tuple[str, ...]):
        self.tau, self.kernel, self.together = tau, kernel, kernel in self.KERNELS and not set(prefilters) - {"string"}
        self.lefts, self.rights, self.coded, self.shapes = Prepared(), Prepared(), Coded(), Shapes()

    def sides(self, batch: pa.RecordBatch, arrays: int) -> tuple[list[D.Sides], list[D.Sides], np.ndarray, np.ndarray]:
        """The batch's different trees on both sides, and the number of each pair's. Ids are columns 0 and 1, arrays of labels and parents of both trees begin at a column."""
        out = []
        for column, held, at in ((0, self.lefts, arrays), (1, self.rights, arrays + 2)):
            ids, first, which = np.unique(batch.column(column).to_numpy(zero_copy_only=False), return_index=True, return_inverse=True)
            label, parent = batch.column(at), batch.column(at + 1)
            out.append(([held.get(i, label[r], parent[r]) for i, r in zip(ids.tolist(), first.tolist(), strict=True)], which.ravel()))
        return out[0][0], out[1][0], out[0][1], out[1][1]

    def distances(self, lefts: list[D.Sides], rights: list[D.Sides], one: np.ndarray, two: np.ndarray, lone: bool = True) -> np.ndarray:
        return listed_distances(lefts, rights, one, two, self.tau, self.coded, self.shapes, self.kernel, lone)


def pair_distance(a: D.Sides, b: D.Sides, tau: int, kernel: str, prefilters: tuple[str, ...]) -> int | None:
    if "hash" in prefilters and a.tree == b.tree:
        return 0
    if prefilters and not may_match(a.tree, b.tree, tau, prefilters):
        return None
    if kernel == "within":
        return D.sides_within(a, b, tau)
    found = D.sides_hybrid(a, b) if kernel == "hybrid" else KERNELS[kernel](a.tree, b.tree)
    return found if found <= tau else None


def checked_options(kernel: str, prefilters: tuple[str, ...]) -> None:
    if kernel != "within" and kernel not in KERNELS or set(prefilters) - set(PREFILTERS):
        raise ValueError("unknown kernel or prefilter")


def traversal_strings(trees: DataFrame) -> DataFrame:
    """tree_id, n, pre, post: label sequences as strings of one character per label, by hash (see Forest.code_points); narrow."""

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                pre, post = Forest(batch.column(0), batch.column(2), batch.column(3)).strings()
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(pre, pa.string()), pa.array(post, pa.string())], names=["tree_id", "n", "pre", "post"])

    return trees.select("tree_id", "n", "label", "parent").mapInArrow(rows, "tree_id long, n int, pre string, post string")


def within_strings(pairs: DataFrame, left: DataFrame, right: DataFrame, tau: int, names: tuple[str, str] = ("left_id", "right_id"), sent: bool = False) -> DataFrame:
    """The pairs whose label sequences are within tau in both orders: a built-in expression, before any array is joined on. sent: the trees are few and go to every task."""
    one, two = names
    a = traversal_strings(left).select(F.col("tree_id").alias(one), F.col("pre").alias("pre_a"), F.col("post").alias("post_a"))
    b = traversal_strings(right).select(F.col("tree_id").alias(two), F.col("pre").alias("pre_b"), F.col("post").alias("post_b"))
    if sent:
        a, b = F.broadcast(a), F.broadcast(b)
    met = pairs.join(a, one).join(b, two)
    return met.filter((F.levenshtein("pre_a", "pre_b", tau) >= 0) & (F.levenshtein("post_a", "post_b", tau) >= 0)).select(*pairs.columns)


_DISTANCES = pa.schema([("left_id", pa.int64()), ("right_id", pa.int64()), ("dist", pa.int32())])


def _with_trees(pairs: DataFrame, left: DataFrame, right: DataFrame, names: tuple[str, str], sent: bool = False) -> DataFrame:
    """pairs with the arrays of both trees behind their own columns. sent: the trees are few and go to every task."""
    one, two = names
    a = left.select(F.col("tree_id").alias(one), F.col("label").alias("label_a"), F.col("parent").alias("parent_a"))
    b = right.select(F.col("tree_id").alias(two), F.col("label").alias("label_b"), F.col("parent").alias("parent_b"))
    if sent:
        a, b = F.broadcast(a), F.broadcast(b)
    return pairs.join(a, one).join(b, two).select(*pairs.columns, "label_a", "parent_a", "label_b", "parent_b")


def verify(pairs: DataFrame, left: DataFrame, right: DataFrame, tau: int, kernel: str = "within", prefilters: tuple[str, ...] = ()) -> DataFrame:
    """left_id, right_id, dist of the pairs (left_id, right_id) within tau. Trees are joined on by id, so pairs travel without arrays until here."""
    checked_options(kernel, prefilters)
    pairs = pairs.select("left_id", "right_id")
    if "string" in prefilters:
        pairs = within_strings(pairs, left, right, tau)

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        listed = Listed(tau, kernel, prefilters)
        for batch in batches:
            lefts, rights, one, two = listed.sides(batch, 2)
            if listed.together:
                dist = listed.distances(lefts, rights, one, two)
            else:
                told = (pair_distance(lefts[i], rights[j], tau, kernel, prefilters) for i, j in zip(one.tolist(), two.tolist(), strict=True))
                dist = np.array([tau + 1 if d is None else d for d in told], np.int32)
            some = pa.array(np.flatnonzero(dist <= tau))
            yield pa.RecordBatch.from_arrays([batch.column(0).take(some), batch.column(1).take(some), pa.array(dist).take(some)], schema=_DISTANCES)

    return _with_trees(pairs, left, right, ("left_id", "right_id")).mapInArrow(rows, "left_id long, right_id long, dist int")


def _stands(small: Shape, small_up: list[int], cuts: set[int], spot: dict, large: Shape, large_up: list[int], tau: int, window: str, counter: list[int] | None = None) -> bool:
    """Whether the piece of a hit stands in the large tree: up from the looked-up node to the root, then down through the piece."""
    i, j, root = spot["at"], spot["node"], spot["root"]
    while i != root:
        if small.inc[i] != large.inc[j]:
            return False
        i, j = small_up[i], large_up[j]
        if j < 0:
            return False
    if small.inc[root] != large.inc[j] or window == "repaired" and abs(j - root) > radius(spot["k"], tau):
        return False
    return piece_stands(small, cuts, root, large, j, counter)


def _compared(small: Shape, small_up: list[int], cuts: set[int], spot: tuple[int, int, int, int], large: Shape, large_up: list[int], tau: int, window: str) -> np.ndarray | None:
    """The pairs of nodes whose labels decide whether the piece of a hit (k, root, at, node) stands; None where the shapes alone forbid it. The same for all trees of two shapes."""
    k, root, i, j = spot
    while i != root:
        if small.inc[i] != large.inc[j]:
            return None
        i, j = small_up[i], large_up[j]
        if j < 0:
            return None
    if small.inc[root] != large.inc[j] or window == "repaired" and abs(j - root) > radius(k, tau):
        return None
    stack, met = [(root, j)], []
    while stack:
        i, j = stack.pop()
        met.append((i, j))
        for x, y in ((small.rs[i], large.rs[j]), (small.lc[i], large.lc[j])):
            if x >= 0:
                if y < 0:
                    return None
                if x not in cuts:
                    stack.append((x, y))
    return np.array(met, np.int64).T


def stood_rows(batch: pa.RecordBatch, rows: np.ndarray, lefts: list[D.Sides], rights: list[D.Sides], one: np.ndarray, two: np.ndarray, tau: int, window: str, coded: Coded) -> np.ndarray:
    """Those of the rows (pairs) of which some spot's piece stands. Spots of the same shapes, cuts and places take the same steps, so their labels are compared as arrays; few of a kind are matched one by one.

    Column 2 holds the spots, column 3 the cuts, which are the same in all rows of a small tree.
    """
    lists, cut_lists = batch.column(2).take(pa.array(rows)), batch.column(3)
    counts = np.diff(lists.offsets.to_numpy())
    spots = np.stack([c.to_numpy(zero_copy_only=False).astype(np.int64) for c in (lists.flatten().field(name) for name in ("k", "root", "at", "node"))])
    owner = np.repeat(np.arange(len(rows)), counts)
    own_cuts: dict[int, tuple[int, ...]] = {}
    left, right = one[rows], two[rows]
    for tree, at in zip(*(x.tolist() for x in np.unique(left, return_index=True)), strict=True):
        own_cuts[tree] = tuple(cut_lists[int(rows[at])].as_py())
    shape_a, row_a, held_a = stacked(lefts, coded, own_cuts)
    shape_b, row_b, held_b = stacked(rights, coded)
    kind = np.stack([shape_a[left[owner]], shape_b[right[owner]], *spots])
    order = np.lexsort(kind)
    told = kind[:, order]
    out = np.zeros(len(rows), bool)
    for some in np.split(order, np.flatnonzero((told[:, 1:] != told[:, :-1]).any(axis=0)) + 1) if len(order) else ():
        some = some[~out[owner[some]]]
        if not len(some):
            continue
        i, j, spot = left[owner[some]], right[owner[some]], tuple(spots[:, some[0]].tolist())
        if len(some) <= OVERHEAD:
            named = dict(zip(("k", "root", "at", "node"), spot, strict=True))
            good = [_stands(a.shape, a.up, set(own_cuts[x]), named, b.shape, b.up, tau, window) for x, a, b in ((x, lefts[x], rights[y]) for x, y in zip(i.tolist(), j.tolist(), strict=True))]
        else:
            a, b = lefts[i[0]], rights[j[0]]
            met = _compared(a.shape, a.up, set(own_cuts[int(i[0])]), spot, b.shape, b.up, tau, window)
            if met is None:
                continue
            good = (held_a[shape_a[i[0]]][1][row_a[i]][:, met[0]] == held_b[shape_b[j[0]]][1][row_b[j]][:, met[1]]).all(axis=1)
        out[owner[some[np.asarray(good, bool)]]] = True
    return rows[out]


_SPOT = ("k", "root", "at", "node")


def listed_spots(hits: DataFrame) -> DataFrame:
    """small_id, large_id, spots: a row per pair with the four numbers of each of its hits as bytes. Hits are dealt and sorted by pair as rows of numbers, and their runs are put together: an aggregate of lists would sort them in each task, deal lists and sort again."""

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch, first in whole_runs(batches, 2):
            spots = np.stack([batch.column(c).to_numpy() for c in _SPOT], axis=1)
            ends = pa.array(np.append(first, batch.num_rows) * spots.itemsize * len(_SPOT), pa.int32())
            at = pa.array(first)
            yield pa.RecordBatch.from_arrays([batch.column(0).take(at), batch.column(1).take(at), pa.Array.from_buffers(pa.binary(), len(first), [None, ends.buffers()[1], pa.py_buffer(spots.tobytes())])], names=["small_id", "large_id", "spots"])

    dealt = hits.select("small_id", "large_id", *_SPOT).repartition("small_id", "large_id").sortWithinPartitions("small_id", "large_id")
    return dealt.mapInArrow(rows, "small_id long, large_id long, spots binary")


def _read_spots(packed: pa.Array) -> pa.ListArray:
    """The lists of hits that listed_spots() packed."""
    numbers = [np.frombuffer(x, np.int32).reshape(-1, len(_SPOT)) for x in packed.to_pylist()]
    ends = np.cumsum([0, *map(len, numbers)])
    flat = np.concatenate([np.zeros((0, len(_SPOT)), np.int32), *numbers])
    return pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.StructArray.from_arrays([pa.array(c) for c in flat.T], names=list(_SPOT)))


def matched(hits: DataFrame, small: DataFrame, large: DataFrame, tau: int, pieces: DataFrame, window: str = "repaired", kernel: str | None = None, prefilters: tuple[str, ...] = (), sent: bool = False) -> DataFrame:
    """small_id, large_id of the pairs of which some hit's piece stands at its node, one row each; with a kernel also dist, only of pairs within tau. pieces: those that made the hits; the small trees' cuts are read from them.

    Matching and the exact distance share one join of the trees' arrays. sent: the trees are few and go to every task, so pairs stay where their hits were put together.
    """
    if kernel:
        checked_options(kernel, prefilters)
    pairs = listed_spots(hits)
    if kernel and "string" in prefilters:
        pairs = within_strings(pairs, small, large, tau, ("small_id", "large_id"), sent)

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        listed = Listed(tau, kernel or "", prefilters)
        for batch in batches:
            batch = batch.set_column(2, "spots", _read_spots(batch.column(2)))
            lefts, rights, one, two = listed.sides(batch, 4)
            # where distances of many pairs are taken together they cost less than the match, which then holds only what is near
            near = listed.distances(lefts, rights, one, two, lone=False) if kernel and listed.together else np.full(batch.num_rows, -1, np.int32)
            some, out = stood_rows(batch, np.flatnonzero(near <= tau), lefts, rights, one, two, tau, window, listed.coded), []
            if not kernel:
                yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(some)), batch.column(1).take(pa.array(some)), pa.array(np.zeros(len(some), np.int32))], names=["small_id", "large_id", "dist"])
                continue
            for r, i, j in zip(some.tolist(), one[some].tolist(), two[some].tolist(), strict=True):
                found = int(near[r]) if near[r] >= 0 else pair_distance(lefts[i], rights[j], tau, kernel, prefilters)
                if found is not None:
                    out.append((r, found))
            at = pa.array([r for r, _ in out], pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column(0).take(at), batch.column(1).take(at), pa.array([d for _, d in out], pa.int32())], names=["small_id", "large_id", "dist"])

    # every tree that is cut has one piece of number 1
    cuts = pieces.filter("k = 1").select(F.col("tree_id").alias("small_id"), "cuts")
    if sent:
        cuts = F.broadcast(cuts)
    joined = _with_trees(pairs.join(cuts, "small_id").select("small_id", "large_id", "spots", "cuts"), small, large, ("small_id", "large_id"), sent)
    got = joined.mapInArrow(rows, "small_id long, large_id long, dist int")
    return got if kernel else got.drop("dist")


def hit_matches(hits: pa.Table, small: pa.Table, large: pa.Table, tau: int, window: str) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of every hit the number of its pair (small tree's row times the large trees' rows, and the large tree's row), whether the piece stands and how many nodes were compared; all hits take their steps together, each the steps of _stands().

    hits: small_id, large_id, k, root, at, node; trees: tree_id, label, parent, and cuts of the small ones.
    """
    held = []
    for trees, name in ((small, "small_id"), (large, "large_id")):
        ids, label, parent = (trees.column(c).combine_chunks() for c in ("tree_id", "label", "parent"))
        order = np.argsort(ids.to_numpy())
        held.append((Forest(ids, label, parent), label.flatten(), order[np.searchsorted(ids.to_numpy()[order], hits.column(name).to_numpy())]))
    (a, labels_a, one), (b, labels_b, two) = held
    codes = pa.concat_arrays([labels_a, labels_b]).dictionary_encode().indices.fill_null(-1).to_numpy(zero_copy_only=False)
    code_a, code_b = codes[: len(labels_a)], codes[len(labels_a) :]
    cuts = small.column("cuts").combine_chunks()
    cut = np.zeros(len(a.node), bool)
    cut[cuts.flatten().to_numpy() + np.repeat(a.start, cuts.value_lengths().fill_null(0).to_numpy())] = True
    number, root, i, j = (hits.column(c).to_numpy().astype(np.int64) for c in _SPOT)
    root, i, j = root + a.start[one], i + a.start[one], j + b.start[two]
    good, compared = np.ones(len(one), bool), np.zeros(len(one), np.int64)
    climbing = np.flatnonzero(i != root)
    while len(climbing):
        good[climbing[a.inc[i[climbing]] != b.inc[j[climbing]]]] = False
        climbing = climbing[good[climbing]]
        i[climbing], j[climbing] = a.up[i[climbing]], b.up[j[climbing]]
        good[climbing[j[climbing] < 0]] = False
        climbing = climbing[good[climbing] & (i[climbing] != root[climbing])]
    good &= a.inc[root] == b.inc[j]
    if window == "repaired":
        good &= np.abs(b.node[j] - a.node[root]) <= np.minimum(tau, 2 * tau + 1 - number)
    here = np.flatnonzero(good)
    stack, height = np.stack([root[here], j[here]])[:, :, None], np.ones(len(here), np.int64)
    while len(here):
        height -= 1
        row = np.arange(len(here))
        x, y = stack[:, row, height]
        compared[here] += 1
        fine = code_a[x] == code_b[y]
        if height.max() + 2 > stack.shape[2]:
            stack = np.concatenate([stack, np.zeros_like(stack), np.zeros((2, len(here), 2), np.int64)], axis=2)
        for small, large in ((a.rs[x], b.rs[y]), (a.lc[x], b.lc[y])):
            fine &= (small < 0) | (large >= 0)
            more = fine & (small >= 0) & ~cut[small]
            stack[0, row[more], height[more]], stack[1, row[more], height[more]] = small[more], large[more]
            height[more] += 1
        good[here[~fine]] = False
        on = fine & (height > 0)
        here, height, stack = here[on], height[on], stack[:, on]
    return one * len(b.n) + two, good, compared


#: So many trees of either side meet in a task's block.
BLOCK_TREES = 2_000


def _block_rows(hits: DataFrame, small: DataFrame, large: DataFrame, tau: int, pieces: DataFrame, window: str, told, ddl: str) -> DataFrame:
    """What told(hits, pair, stood, compared) gives of the hits of each block of trees. Hits are dealt by the blocks of their trees and meet them there: no tree travels with its pairs, each goes to as many blocks as the other side has."""
    blocks = max(4, -(-max(small.count(), large.count()) // BLOCK_TREES))
    block = lambda c: F.pmod(F.xxhash64(c), F.lit(blocks)).cast("int")
    every = F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))
    cuts = pieces.filter("k = 1").select("tree_id", "cuts")
    a = small.join(cuts, "tree_id").select(block("tree_id").alias("one"), every.alias("two"), F.lit(True).alias("cut"), "tree_id", "label", "parent", "cuts")
    b = large.select(every.alias("one"), block("tree_id").alias("two"), F.lit(False).alias("cut"), "tree_id", "label", "parent", F.lit(None).cast("array<int>").alias("cuts"))
    dealt = hits.select(block("small_id").alias("one"), block("large_id").alias("two"), "small_id", "large_id", *_SPOT, *[c for c in hits.columns if c == "agree"])

    def met(held: pa.Table, trees: pa.Table) -> pa.Table:
        sides = [trees.filter(trees.column("cut")), trees.filter(pa.compute.invert(trees.column("cut")))] if trees.num_rows else [trees, trees]
        return told(held, *hit_matches(held, *sides, tau, window)) if held.num_rows else told(held, *(np.zeros(0, np.int64) for _ in range(3)))

    return dealt.groupBy("one", "two").cogroup(a.unionByName(b).groupBy("one", "two")).applyInArrow(met, ddl)


def match_counts(hits: DataFrame, small: DataFrame, large: DataFrame, tau: int, pieces: DataFrame, window: str = "repaired") -> DataFrame:
    """small_id, large_id, calls, comparisons, stood: every hit of each pair is matched, without stopping at the first that stands. pieces: those that made the hits."""
    names = ["small_id", "large_id", "calls", "comparisons", "stood"]

    def told(held: pa.Table, pair: np.ndarray, stood: np.ndarray, compared: np.ndarray) -> pa.Table:
        _, first, which, calls = np.unique(pair, return_index=True, return_inverse=True, return_counts=True)
        sums = (np.bincount(which, x, len(first)).astype(np.int64) for x in (compared, stood))
        return pa.table([*(held.column(c).take(pa.array(first)) for c in names[:2]), pa.array(calls, pa.int64()), *(pa.array(x) for x in sums)], names=names)

    return _block_rows(hits, small, large, tau, pieces, window, told, ", ".join(f"{c} long" for c in names))


def hit_counts(hits: DataFrame, small: DataFrame, large: DataFrame, tau: int, pieces: DataFrame, window: str = "repaired") -> DataFrame:
    """index_hits, signed_hits (those whose column agree is true), selected_pairs, matched_pairs of each block of trees: the hits are dealt and matched once for all four."""
    names = ["index_hits", "signed_hits", "selected_pairs", "matched_pairs"]

    def told(held: pa.Table, pair: np.ndarray, stood: np.ndarray, compared: np.ndarray) -> pa.Table:
        counts = (len(pair), held.column("agree").to_numpy().sum() if len(pair) else 0, len(np.unique(pair)), len(np.unique(pair[stood.astype(bool)])))
        return pa.table([pa.array([int(x)], pa.int64()) for x in counts], names=names)

    return _block_rows(hits, small, large, tau, pieces, window, told, ", ".join(f"{c} long" for c in names))
