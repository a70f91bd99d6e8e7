"""Shapes of all trees of a batch at once, in numpy: nodes are numbered through, tree after tree, in preorder."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash

from .trees import INC_FROM_LEFT, INC_FROM_RIGHT, INC_ROOT

#: What stands for a label that isn't there.
NO_LABEL = np.uint64(0)


def mixed(a: np.ndarray, b: np.ndarray | np.uint64) -> np.ndarray:
    """64 bits from two times 64; order matters."""
    with np.errstate(over="ignore"):
        x = (a ^ (a >> np.uint64(31))) * np.uint64(0x9E3779B97F4A7C15) + b
        x = (x ^ (x >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
        return x ^ (x >> np.uint64(32))


def label_hashes(labels: pa.Array) -> np.ndarray:
    """64-bit hashes of labels, never NO_LABEL; equal labels of any batch have equal ones. Null is a label like others."""
    told = labels.dictionary_encode()
    if isinstance(told, pa.ChunkedArray):
        told = told.combine_chunks()
    spelled = [xxhash.xxh64_intdigest(x if isinstance(x, str) else repr(x)) | 1 for x in told.dictionary.to_pylist()]
    codes = told.indices.fill_null(len(spelled)).to_numpy(zero_copy_only=False).astype(np.int64)
    return np.array([*spelled, xxhash.xxh64_intdigest(b"null") | 1], np.uint64)[codes]


class Forest:
    """parent, lc (first child), rs (next sibling), up (the node above in the left-child/right-sibling form): global numbers, -1 for none."""

    def __init__(self, tree_id: pa.Array, label: pa.ListArray, parent: pa.ListArray):
        self.n = np.diff(label.offsets.to_numpy()).astype(np.int64)
        self.tree_id = tree_id.to_numpy(zero_copy_only=False)
        total = int(self.n.sum())
        ends = np.cumsum(self.n)
        self.start = ends - self.n
        self.tree = np.repeat(np.arange(len(self.n)), self.n)
        self.base = self.start[self.tree]
        self.node = np.arange(total) - self.base
        own = parent.flatten().to_numpy(zero_copy_only=False).astype(np.int64)
        if len(own) != total or ((own < 0) != (self.node == 0)).any() or (own >= self.node).any():
            raise ValueError("a tree has a root, and parents before their children")
        self.parent = np.where(own < 0, -1, own + self.base)
        self.hash = label_hashes(label.flatten())
        at = np.arange(total)
        self.rs = np.full(total, -1)
        order = np.argsort(self.parent, kind="stable")
        next_to = np.flatnonzero((self.parent[order[1:]] == self.parent[order[:-1]]) & (self.parent[order[1:]] >= 0))
        self.rs[order[next_to]] = order[next_to + 1]
        first = self.parent == at - 1
        first[self.node == 0] = False
        self.lc = np.full(total, -1)
        self.lc[at[first] - 1] = at[first]
        self.inc = np.where(self.node == 0, INC_ROOT, np.where(first, INC_FROM_LEFT, INC_FROM_RIGHT))
        self.up = np.full(total, -1)
        for pointer in (self.lc, self.rs):
            self.up[pointer[pointer >= 0]] = at[pointer >= 0]
        # depths by doubling; a subtree ends where the next sibling of the nearest node above with one begins
        self.depth, above = (self.parent >= 0).astype(np.int64), self.parent.copy()
        while (more := above >= 0).any():
            self.depth[more] += self.depth[above[more]]
            above[more] = above[above[more]]
        holder = np.where((self.rs >= 0) | (self.node == 0), at, self.parent)
        while (holder[holder] != holder).any():
            holder = holder[holder]
        self.size = np.where(self.rs[holder] >= 0, self.rs[holder], (self.base + self.n[self.tree])[holder]) - at

    def of(self, pointer: np.ndarray, values: np.ndarray, none) -> np.ndarray:
        """values at a pointer's ends; none where it leads nowhere."""
        return np.where(pointer >= 0, values[pointer], none)

    def follow(self, pointer: np.ndarray, then: np.ndarray) -> np.ndarray:
        return np.where(pointer >= 0, then[pointer], -1)

    @property
    def general_postorder(self) -> np.ndarray:
        """Rank in the tree: the nodes to the left, then those below."""
        return self.node - self.depth + self.size - 1

    def code_points(self) -> np.ndarray:
        """One of about a million characters per label, by hash: two labels may share one, so distances over them never come out too large."""
        return (np.uint64(0x10000) + self.hash % np.uint64(0x100000)).astype("<u4")

    def sketches(self) -> tuple[np.ndarray, np.ndarray]:
        """64 bits each of the label pairs in preorder up to each node and from it on: a pair's first, second, ... occurrence in the tree each flips a bit.

        The pairs begin with none before the root and end with none after the last node. An edit on one side of a node changes a rename's four pairs, or
        three, so no more bits of that side differ; occurrences are counted from the tree's end for what follows a node.
        """
        last = np.append(self.node[1:] == 0, True) if len(self.node) else np.zeros(0, bool)
        before = np.where(self.node == 0, NO_LABEL, np.roll(self.hash, 1))
        behind = np.where(last, NO_LABEL, np.roll(self.hash, -1))
        out = []
        for pairs, step in ((mixed(before, self.hash), 1), (mixed(self.hash, behind), -1)):
            here = slice(None, None, step)
            pairs, tree = pairs[here], self.tree[here]
            order = np.lexsort((pairs, tree))
            first = np.ones(len(order), bool)
            first[1:] = (pairs[order[1:]] != pairs[order[:-1]]) | (tree[order[1:]] != tree[order[:-1]])
            starts, nth = np.flatnonzero(first), np.empty(len(order), np.int64)
            nth[order] = np.arange(len(order)) - starts[np.cumsum(first) - 1]
            bits = np.uint64(1) << (mixed(pairs, nth.astype(np.uint64)) >> np.uint64(58))
            run = np.bitwise_xor.accumulate(bits)
            begins = np.flatnonzero(np.append(True, tree[1:] != tree[:-1])) if len(tree) else np.zeros(0, np.int64)
            old = np.where(begins > 0, run[begins - 1], np.uint64(0))
            run = run ^ np.repeat(old, np.diff(np.append(begins, len(tree))))
            out.append(run[here].view(np.int64) if step > 0 else np.ascontiguousarray(run[here]).view(np.int64))
        return out[0], out[1]

    def strings(self) -> tuple[list[str], list[str]]:
        """Label sequences of the trees in preorder and in general postorder, as strings of code_points()."""
        pre = self.code_points()
        post = np.empty_like(pre)
        post[self.base + self.general_postorder] = pre
        spell = lambda codes: [codes[a : a + n].tobytes().decode("utf-32-le") for a, n in zip(self.start.tolist(), self.n.tolist(), strict=True)]
        return spell(pre), spell(post)


def twig_keys(inc: np.ndarray, top: np.ndarray, left: np.ndarray, right: np.ndarray) -> np.ndarray:
    """Signed 64 bits of a node's incoming kind, label and children's labels, NO_LABEL where a child is left out."""
    return mixed(mixed(mixed(inc.astype(np.uint64) + np.uint64(7), top), left), right).view(np.int64)


#: The nodes two and three steps below a node, as pointers to follow; each has a field of 5 bits in a signature.
BELOW = ("LL", "LR", "RL", "RR", "LLL", "LLR", "LRL", "LRR", "RLL", "RLR", "RRL", "RRR")


def field_of(hashes: np.ndarray) -> np.ndarray:
    """1 to 31 for a label, 0 for none."""
    return np.where(hashes == NO_LABEL, 0, 1 + hashes % np.uint64(31)).astype(np.int64)


def signatures(forest: Forest, inside: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Fields of the labels around each node, and a mask of the fields that are set. inside: whether the pointer up from a node stays in its piece."""
    value, mask = np.zeros(len(forest.node), np.int64), np.zeros(len(forest.node), np.int64)
    at = np.arange(len(forest.node))
    for k, path in enumerate(BELOW):
        here = at
        for step in path:
            here = forest.follow(here, forest.lc if step == "L" else forest.rs)
            if inside is not None:
                here = np.where((here >= 0) & inside[here], here, -1)
        value |= field_of(forest.of(here, forest.hash, NO_LABEL)) << (5 * k)
        mask |= np.where(here >= 0, 31 << (5 * k), 0)
    return value, mask


def upward(forest: Forest, inside: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """The same for the two nodes above a node: label and the kind of pointer that leads down, 8 bits each."""
    value, mask, here = np.zeros(len(forest.node), np.int64), np.zeros(len(forest.node), np.int64), np.arange(len(forest.node))
    for k in range(2):
        step = here >= 0
        kind = forest.of(here, forest.inc, 0)
        if inside is not None:
            step = step & np.where(here >= 0, inside[here], False)
        here = np.where(step, forest.of(here, forest.up, -1), -1)
        told = 1 + (mixed(forest.of(here, forest.hash, NO_LABEL), kind.astype(np.uint64)) % np.uint64(255)).astype(np.int64)
        value |= np.where(here >= 0, told << (8 * k), 0)
        mask |= np.where(here >= 0, 255 << (8 * k), 0)
    return value, mask
