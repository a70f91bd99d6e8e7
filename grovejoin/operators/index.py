"""Pieces, probe nodes and the keyed join that brings them together.

Pieces of the smaller tree and nodes of the larger one meet in one equi-join. Bands become keys: the
partner's size and the node's position are exploded on the piece side (layout "exact") or cut into cells
of the band's width, of which a band meets two at most (layout "grid"); exact conditions follow as
residuals, so both layouts give the same hits.

A piece is looked up by the twig of its root ("label", "two_layer"), or ("anchored") by that of its node whose
label is rarest in its own tree: where roots are boilerplate, such nodes aren't. An untouched piece keeps all its
nodes, and no node's rank moves by more than tau, so nothing is lost; the match goes up from the node to the
root and holds the root to the published band. Signatures of the labels two and three steps below and two steps
above the looked-up node are compared as numbers inside the join, before anything is matched node by node.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType

from grovejoin.functions.cuts import INSIDE, cut_tree, pieces_of
from grovejoin.functions.forest import NO_LABEL, Forest, signatures, twig_keys, upward
from grovejoin.functions.trees import Shape, binary_postorder

SELECTIONS = ("brute", "label", "position", "two_layer", "anchored")
WINDOWS = ("none", "repaired", "printed")
LAYOUTS = ("exact", "grid")
#: Trees of one size are dealt over so many tasks where sizes alone are joined.
SPREAD = 8


def label_type(trees: DataFrame) -> tuple[str, pa.DataType]:
    kind = trees.schema["label"].dataType
    if not isinstance(kind, ArrayType):
        raise ValueError("label is an array")
    name = kind.elementType.simpleString()
    found = {"string": pa.string(), "int": pa.int32(), "bigint": pa.int64()}
    if name not in found:
        raise ValueError(f"labels of type {name} aren't supported")
    return name, found[name]


def piece_count(tau: int) -> int:
    if isinstance(tau, bool) or not isinstance(tau, int) or tau < 0:
        raise ValueError("tau is a whole number from 0 on")
    return 2 * tau + 1


def cut_pieces(trees: DataFrame, tau: int, scheme: str = "balanced", seed: int = 0) -> DataFrame:
    """One row per piece of every tree with at least 2 * tau + 1 nodes; narrow."""
    if scheme not in ("balanced", "floor", "random"):
        raise ValueError(f"unknown scheme {scheme}")
    delta = piece_count(tau)
    name, kind = label_type(trees)
    fields = [("tree_id", pa.int64()), *((c, pa.int32()) for c in ("n", "k", "root_pre", "root_bpost", "k_bpost", "inc", "depth", "below", "size")), ("top", kind), ("left", kind), ("right", kind), ("codes", pa.list_(kind)), ("stubs", pa.list_(pa.int32()))]
    arrow = pa.schema(fields)
    ddl = f"tree_id long, n int, k int, root_pre int, root_bpost int, k_bpost int, inc int, depth int, below int, size int, top {name}, left {name}, right {name}, codes array<{name}>, stubs array<int>"

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for tree_id, label, parent in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                shape = Shape(label, parent)
                for p in pieces_of(shape, cut_tree(shape, delta, scheme, seed, tree_id)):
                    kinds = divmod(p.stubs[0], 3)
                    out.append({
                        "tree_id": tree_id, "n": shape.n, "k": p.k, "root_pre": p.root, "root_bpost": p.root_rank, "k_bpost": p.k_rank, "inc": p.inc, "depth": shape.depth[p.root], "below": shape.size[p.root], "size": len(p.codes),
                        "top": p.codes[0], "left": shape.label[shape.lc[p.root]] if kinds[0] == INSIDE else None, "right": shape.label[shape.rs[p.root]] if kinds[1] == INSIDE else None, "codes": p.codes, "stubs": p.stubs,
                    })
            yield pa.RecordBatch.from_pylist(out, arrow)

    return trees.filter(F.col("n") >= delta).select("tree_id", "label", "parent").mapInArrow(rows, ddl)


def probe_nodes(trees: DataFrame) -> DataFrame:
    """One row per node with what a probe needs: position, incoming kind, region, own and child labels; narrow."""
    name, kind = label_type(trees)
    arrow = pa.schema([("tree_id", pa.int64()), *((c, pa.int32()) for c in ("n", "node", "bpost", "inc", "depth", "below")), ("top", kind), ("left", kind), ("right", kind)])

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            cols: list[list] = [[] for _ in arrow.names]
            for tree_id, label, parent in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                s = Shape(label, parent)
                n = s.n
                for held, more in zip(cols, (
                    [tree_id] * n, [n] * n, range(n), binary_postorder(s), s.inc, s.depth, s.size, s.label,
                    [s.label[x] if x >= 0 else None for x in s.lc], [s.label[x] if x >= 0 else None for x in s.rs],
                ), strict=True):
                    held += more
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(cols, arrow, strict=True)], schema=arrow)

    return trees.select("tree_id", "label", "parent").mapInArrow(rows, f"tree_id long, n int, node int, bpost int, inc int, depth int, below int, top {name}, left {name}, right {name}")


def twig_key(left: Column, right: Column) -> Column:
    """Of incoming kind, own label and the children's labels, null where a child is left out."""
    return F.xxhash64(F.col("inc"), F.col("top"), left.isNotNull(), left, right.isNotNull(), right)


def with_probe_keys(probes: DataFrame) -> DataFrame:
    """A row per lookup key of each node: with both, either or no child label."""
    a, b = F.col("left"), F.col("right")
    none = F.lit(None).cast(probes.schema["left"].dataType)
    keys = F.array_distinct(F.array(twig_key(a, b), twig_key(a, none), twig_key(none, b), twig_key(none, none)))
    return probes.withColumn("twig", F.explode(keys))


def _checked_options(select: str, window: str, layout: str = "exact") -> None:
    for value, known in ((select, SELECTIONS), (window, WINDOWS), (layout, LAYOUTS)):
        if value not in known:
            raise ValueError(f"unknown option {value}")
    if select == "anchored" and window == "printed":
        raise ValueError("the printed window is one of roots")


_NUMBERS = ("n", "k", "root", "at", "place", "reach", "inc", "depth", "below")
_SIGNS = ("twig", "sign", "sign_mask", "above", "above_mask", "before", "after")
_PIECE_KEYS = pa.schema([("tree_id", pa.int64()), *((c, pa.int32()) for c in _NUMBERS), *((c, pa.int64()) for c in _SIGNS), ("cuts", pa.list_(pa.int32()))])


def _forest(batch: pa.RecordBatch) -> Forest:
    return Forest(batch.column(0), batch.column(1), batch.column(2))


def _binary_ranks(batch: pa.RecordBatch) -> np.ndarray:
    return np.array([r for x, p in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True) for r in binary_postorder(Shape(x, p))], np.int64)


#: Trees of up to so many nodes have their label sequence in the index's rows, where it is asked for.
SPELLED_NODES = 32


def _spelled(forest: Forest) -> pa.Array:
    """Of each tree its labels in preorder as a string (see Forest.code_points), null for larger trees."""
    return pa.array([x if len(x) <= SPELLED_NODES else None for x in forest.strings()[0]], pa.string())


def piece_keys(trees: DataFrame, tau: int, select: str = "two_layer", window: str = "repaired", scheme: str = "balanced", seed: int = 0, spelled: bool = False) -> DataFrame:
    """One row per piece of every tree with at least 2 * tau + 1 nodes: where it is looked up (at), its band (place, reach), keys, signatures, and the tree's cuts; narrow.

    Pieces are told by their root and the cuts, so their nodes don't travel: the match reads them from the tree. With spelled, small trees' labels are told too (pre).
    """
    _checked_options(select, window)
    if scheme not in ("balanced", "floor", "random"):
        raise ValueError(f"unknown scheme {scheme}")
    delta = piece_count(tau)
    arrow = _PIECE_KEYS.append(pa.field("pre", pa.string())) if spelled else _PIECE_KEYS

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            f = _forest(batch)
            cuts = [sorted(cut_tree(Shape(x, p), delta, scheme, seed, t)) for t, x, p in zip(*(c.to_pylist() for c in batch.columns), strict=True)]
            inside = f.node > 0
            inside[np.concatenate([np.array(c, np.int64) + b for c, b in zip(cuts, f.start.tolist(), strict=True)])] = False
            owner = np.where(inside, f.up, np.arange(len(f.node)))
            while (owner[owner] != owner).any():
                owner = owner[owner]
            roots = np.flatnonzero(~inside)
            if select == "anchored":
                _, which, held = np.unique(np.stack([f.tree.astype(np.uint64), f.hash]), axis=1, return_inverse=True, return_counts=True)
                kids = sum(np.where(x >= 0, inside[x], False).astype(int) for x in (f.lc, f.rs))
                order = np.lexsort((f.node, -kids, held[which.ravel()], owner))
                at = order[np.searchsorted(owner[order], roots)]
            else:
                at = roots
            # k counts down to the tree's first root, which is a tree's row 0
            row = np.arange(len(roots))
            k = delta - row % delta
            if window == "printed":
                rank = _binary_ranks(batch)
                k_rank = np.empty(len(roots), np.int64)
                k_rank[np.lexsort((rank[roots], f.tree[roots]))] = row % delta + 1
                place, reach = rank[roots], tau - k_rank // 2
            else:
                place, reach = f.node[at], np.full(len(roots), tau) if select == "anchored" else np.minimum(tau, delta - k)
            left, right = (np.where((x >= 0) & np.where(x >= 0, inside[x], False), f.of(x, f.hash, NO_LABEL), NO_LABEL) for x in (f.lc, f.rs))
            sign, above, (before, after) = signatures(f, inside), upward(f, inside), f.sketches()
            numbers = {"n": f.n[f.tree[at]], "k": k, "root": f.node[roots], "at": f.node[at], "place": place, "reach": reach, "inc": f.inc[at], "depth": f.depth[at], "below": f.size[at]}
            signs = {"twig": twig_keys(f.inc[at], f.hash[at], left[at], right[at]), "sign": sign[0][at], "sign_mask": sign[1][at], "above": above[0][at], "above_mask": above[1][at], "before": before[at], "after": after[at]}
            own_cuts = pa.array([c for c in cuts for _ in range(delta)], pa.list_(pa.int32()))
            yield pa.RecordBatch.from_arrays([pa.array(f.tree_id[f.tree[at]], pa.int64()), *(pa.array(numbers[c], pa.int32()) for c in _NUMBERS), *(pa.array(signs[c], pa.int64()) for c in _SIGNS), own_cuts, *([_spelled(f).take(pa.array(f.tree[at]))] if spelled else [])], schema=arrow)

    ddl = ", ".join(["tree_id long", *(f"{c} int" for c in _NUMBERS), *(f"{c} long" for c in _SIGNS), "cuts array<int>", *(["pre string"] if spelled else [])])
    return trees.filter(F.col("n") >= delta).select("tree_id", "label", "parent").mapInArrow(rows, ddl)


_NODE_NUMBERS = ("n", "node", "spot", "inc", "depth", "below")


#: Twigs are told apart by so many numbers where it's asked which ones can bring trees together.
TWIGS = 1 << 22


def _node_twigs(f: Forest, by_label: bool = True) -> tuple[np.ndarray, np.ndarray]:
    """Nodes and their lookup keys: with both, either or no child label; without by_label one key a node."""
    every = np.arange(len(f.node))
    left, right = f.of(f.lc, f.hash, NO_LABEL), f.of(f.rs, f.hash, NO_LABEL)
    chosen, keys = [every], [twig_keys(f.inc, f.hash, left, right)]
    if by_label:
        for without_left, without_right in ((True, False), (False, True), (True, True)):
            # a child that isn't there gives no key of its own
            some = every[(f.lc >= 0) if without_left and not without_right else (f.rs >= 0) if not without_left else (f.lc >= 0) & (f.rs >= 0)]
            chosen.append(some)
            keys.append(twig_keys(f.inc[some], f.hash[some], NO_LABEL if without_left else left[some], NO_LABEL if without_right else right[some]))
    return np.concatenate(chosen), np.concatenate(keys)


def meeting_twigs(pieces: DataFrame, trees: DataFrame) -> bytes:
    """A bit for each of TWIGS numbers of twigs, set where a piece is looked up and at least two trees have nodes: no other twig brings two trees of a self-join together."""

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = np.zeros(TWIGS, np.uint8)  # how many trees: none, one, more
        for batch in batches:
            if batch.num_rows:
                f = _forest(batch)
                at, keys = _node_twigs(f)
                number = np.unique(f.tree[at] * TWIGS + (keys & (TWIGS - 1))) % TWIGS
                found, count = np.unique(number, return_counts=True)
                held[found] = np.minimum(held[found] + count, 2)
        some = np.flatnonzero(held)
        for lo in range(0, len(some), 100_000):
            part = some[lo : lo + 100_000]
            yield pa.RecordBatch.from_arrays([pa.array(part, pa.int32()), pa.array(held[part].astype(np.int32), pa.int32())], names=["number", "trees"])

    shared = trees.select("tree_id", "label", "parent").mapInArrow(rows, "number int, trees int").groupBy("number").agg(F.sum("trees").alias("trees")).filter("trees > 1")
    asked = pieces.select(F.col("twig").bitwiseAND(F.lit(TWIGS - 1)).cast("int").alias("number")).distinct()
    bits = np.zeros(TWIGS, bool)
    bits[shared.join(asked, "number", "left_semi").select("number").toArrow().column("number").to_numpy()] = True
    return np.packbits(bits).tobytes()


def _meets(meeting: bytes, keys: np.ndarray) -> np.ndarray:
    number = keys & (TWIGS - 1)
    return (np.frombuffer(meeting, np.uint8)[number >> 3] >> (7 - (number & 7)) & 1).astype(bool)


def meeting_pieces(pieces: DataFrame, meeting: bytes) -> DataFrame:
    """The pieces whose twig is set in meeting_twigs(); narrow."""
    at = pieces.columns.index("twig")

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield batch.filter(pa.array(_meets(meeting, batch.column(at).to_numpy())))

    return pieces.mapInArrow(rows, pieces.schema)


def probe_keys(trees: DataFrame, by_label: bool = True, printed: bool = False, spelled: bool = False, meeting: bytes | None = None) -> DataFrame:
    """A row per node and lookup key (with both, either or no child label; without by_label one row per node): position, incoming kind, region, signatures, and with spelled small trees' labels; narrow. meeting: keys that meeting_twigs() leaves out have no row."""
    signs = ("twig", "sign", "above", "before", "after")
    arrow = pa.schema([("tree_id", pa.int64()), *((c, pa.int32()) for c in _NODE_NUMBERS), *((c, pa.int64()) for c in signs), *([("pre", pa.string())] if spelled else [])])

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            f = _forest(batch)
            at, keys = _node_twigs(f, by_label)
            if meeting is not None:
                some = np.flatnonzero(_meets(meeting, keys))
                at, keys = at[some], keys[some]
            numbers = {"n": f.n[f.tree], "node": f.node, "spot": _binary_ranks(batch) if printed else f.node, "inc": f.inc, "depth": f.depth, "below": f.size}
            yield pa.RecordBatch.from_arrays([
                pa.array(f.tree_id[f.tree[at]], pa.int64()), *(pa.array(numbers[c][at], pa.int32()) for c in _NODE_NUMBERS),
                pa.array(keys, pa.int64()), *(pa.array(x[at], pa.int64()) for x in (signatures(f)[0], upward(f)[0], *f.sketches())),
                *([_spelled(f).take(pa.array(f.tree[at]))] if spelled else []),
            ], schema=arrow)

    return trees.select("tree_id", "label", "parent").mapInArrow(rows, ", ".join(["tree_id long", *(f"{c} int" for c in _NODE_NUMBERS), *(f"{c} long" for c in signs), *(["pre string"] if spelled else [])]))


def size_window(tau: int, both_ways: bool) -> tuple[Column, Column]:
    """Sizes that a partner of a tree of size n may have."""
    return (F.greatest(F.lit(1), F.col("n") - tau) if both_ways else F.col("n")), F.col("n") + tau


def _moved(shift: Column, more: Column) -> Column:
    """The fewest insertions and deletions that move a node by `shift` places and make its tree `more` nodes larger."""
    return F.abs(shift) + F.abs(more - shift)


def hits(pieces: DataFrame, trees: DataFrame, tau: int, select: str = "two_layer", window: str = "repaired", layout: str = "exact", region: bool = False, both_ways: bool = False, signed: bool = True, bounded: bool = False, spelled: bool = False, meeting: bytes | None = None, told: bool = False) -> DataFrame:
    """small_id, large_id, k, root, at, node, cuts: rows of piece_keys() and nodes of the trees that agree in all keys.

    In a self-join (both_ways false) pieces come from the smaller tree, ties broken by tree_id. Signatures are compared where
    the selection looks at labels, unless signed is false; "anchored" always applies the region bound too. With bounded, only hits at which both sides
    of the node can be within tau are left: an untouched piece's nodes divide both trees' preorders, and what the edits on either side change adds up. No pair within tau loses its last hit by it, except in the printed window. With spelled (pieces too), neither are hits
    of small trees whose label sequences are farther apart than tau. meeting: see meeting_twigs(); rows that meet none are left out before they are dealt. told: a column agree, whether signatures agree or aren't looked at, instead of leaving hits out.
    """
    _checked_options(select, window, layout)
    if bounded and window == "printed":
        raise ValueError("the printed window takes no bound")
    by_label, by_place = select in ("label", "two_layer", "anchored"), select in ("position", "two_layer", "anchored") and window != "none"
    low, high = size_window(tau, both_ways)
    size_cell, place_cell = (tau + 1, 2 * tau + 1) if layout == "grid" else (1, 1)
    cell = lambda c, width: F.floor(c / width).cast("int")
    p = pieces if meeting is None else meeting_pieces(pieces, meeting)
    p = p.withColumn("size_key", F.explode(F.sequence(cell(low, size_cell), cell(high, size_cell))))
    q = probe_keys(trees, by_label, window == "printed", spelled, meeting).withColumn("size_key", cell(F.col("n"), size_cell))
    keys = ["size_key"]
    if by_place:
        p = p.filter("reach >= 0").withColumn("place_key", F.explode(F.sequence(cell(F.col("place") - F.col("reach"), place_cell), cell(F.col("place") + F.col("reach"), place_cell))))
        q = q.withColumn("place_key", cell(F.col("spot"), place_cell))
        keys.append("place_key")
        if bounded and layout == "exact":
            p = p.filter(_moved(F.col("place_key") - F.col("place"), F.col("size_key") - F.col("n")) <= tau)
    if by_label:
        keys.append("twig")
    ours = ("n", "inc", "depth", "below", "sign", "sign_mask", "above", "above_mask", "before", "after", *(("pre",) if spelled else ()))
    p = p.select(*keys, F.col("tree_id").alias("small_id"), "k", "root", "at", "place", "reach", "cuts", *[F.col(c).alias(f"small_{c}") for c in ours])
    q = q.select(*keys, F.col("tree_id").alias("large_id"), F.col("n").alias("large_n"), "node", "spot", "inc", "depth", "below", "sign", "above", "before", "after", *(("pre",) if spelled else ()))
    joined = p.join(q, keys)
    near = (F.col("large_n") - F.col("small_n")).between(-tau if both_ways else 0, tau) & (F.col("inc") == F.col("small_inc"))
    if not both_ways:
        near &= (F.col("small_n") < F.col("large_n")) | (F.col("small_id") < F.col("large_id"))
    if by_place:
        near &= F.abs(F.col("spot") - F.col("place")) <= F.col("reach")
    agree = (F.col("sign").bitwiseAND(F.col("small_sign_mask")) == F.col("small_sign")) & (F.col("above").bitwiseAND(F.col("small_above_mask")) == F.col("small_above")) if by_label else F.lit(True)
    if signed and not told:
        near &= agree
    if bounded:
        moved = _moved(F.col("node") - F.col("at"), F.col("large_n") - F.col("small_n"))
        differ = sum((F.bit_count(F.col(c).bitwiseXOR(F.col(f"small_{c}"))) for c in ("before", "after")), F.lit(0))
        # a rename changes four pairs of labels, an insertion or deletion three
        near &= (moved <= tau) & (differ <= 4 * tau - moved)
    if spelled:
        near &= F.coalesce(F.levenshtein("small_pre", "pre", tau), F.lit(0)) >= 0
    if region or select == "anchored":
        # ancestors, descendants, nodes to the left and to the right can't differ by more than tau altogether
        left = lambda pre, depth: F.col(pre) - F.col(depth)
        right = lambda n, pre, below: F.col(n) - F.col(pre) - F.col(below)
        near &= (
            F.abs(F.col("depth") - F.col("small_depth")) + F.abs(F.col("below") - F.col("small_below")) + F.abs(left("node", "depth") - left("at", "small_depth"))
            + F.abs(right("large_n", "node", "below") - right("small_n", "at", "small_below"))
        ) <= tau
    return joined.filter(near).select("small_id", "large_id", "k", "root", "at", "node", "cuts", *([agree.alias("agree")] if told else []))


def size_pairs(left: DataFrame, right: DataFrame, tau: int, both_ways: bool = False, columns: tuple[str, ...] = (), spread: int = SPREAD) -> DataFrame:
    """small_id, large_id (and left's and right's columns as small_*, large_*) of trees whose sizes differ by at most tau; an equi-join, never a range join.

    Sizes are few and some hold very many trees, so the right side of a size is dealt over `spread` tasks and the left side goes to each.
    """
    low, high = size_window(tau, both_ways)
    a = left.withColumn("size_key", F.explode(F.sequence(low, high))).withColumn("part", F.explode(F.sequence(F.lit(0), F.lit(spread - 1))))
    a = a.select("size_key", "part", F.col("tree_id").alias("small_id"), F.col("n").alias("small_n"), *[F.col(c).alias(f"small_{c}") for c in columns])
    b = right.select(F.col("n").alias("size_key"), F.pmod(F.xxhash64("tree_id"), F.lit(spread)).cast("int").alias("part"), F.col("tree_id").alias("large_id"), F.col("n").alias("large_n"), *[F.col(c).alias(f"large_{c}") for c in columns])
    pairs = a.join(b, ["size_key", "part"]).drop("size_key", "part")
    return pairs if both_ways else pairs.filter((F.col("small_n") < F.col("large_n")) | (F.col("small_id") < F.col("large_id")))
