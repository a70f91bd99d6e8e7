"""Cutting a tree's left-child/right-sibling form into pieces, and matching pieces in other trees."""

from __future__ import annotations

import random
from collections.abc import Sequence
from dataclasses import dataclass

from .trees import INC_FROM_LEFT, Shape, binary_postorder

#: What a piece's node says of a pointer: nothing there, inside the piece, or cut off.
ABSENT, INSIDE, CUT = 0, 1, 2


class Cutter:
    """Feasibility of smallest piece sizes, with a count of the tests made."""

    def __init__(self, shape: Shape):
        self.shape = shape
        rank = binary_postorder(shape)
        self.order = sorted(range(shape.n), key=rank.__getitem__)
        self.tests = 0

    def detach(self, pieces: int, least: int) -> list[int] | None:
        """Roots of the first `pieces` parts of at least `least` nodes that a bottom-up pass takes off, or None if there aren't as many."""
        self.tests += 1
        shape, live, roots = self.shape, [0] * self.shape.n, []
        for i in self.order:
            here = 1 + (live[shape.lc[i]] if shape.lc[i] >= 0 else 0) + (live[shape.rs[i]] if shape.rs[i] >= 0 else 0)
            if here >= least:
                roots.append(i)
                if len(roots) == pieces:
                    return roots
                here = 0
            live[i] = here
        return None

    def max_min_size(self, pieces: int) -> tuple[int, list[int]]:
        """The largest smallest piece size, and the cuts (roots of all pieces but the one that holds the tree's root)."""
        n = self.shape.n
        if n < pieces:
            raise ValueError("fewer nodes than pieces")
        low, high = max(1, (n + pieces - 1) // (2 * pieces - 1)), n // pieces
        found = self.detach(pieces, low)
        while low < high:
            middle = (low + high + 1) // 2
            if (roots := self.detach(pieces, middle)) is not None:
                low, found = middle, roots
            else:
                high = middle - 1
        return low, found[: pieces - 1]


def cut_tree(shape: Shape, pieces: int, scheme: str = "balanced", seed: int = 0, tree_id: int = 0) -> list[int]:
    """Lower ends of the cut edges, by scheme: balanced (largest smallest piece), floor (the size that is always feasible), random."""
    if scheme == "random":
        return random.Random(f"{seed}:{tree_id}:{pieces}").sample(range(1, shape.n), pieces - 1)
    cutter = Cutter(shape)
    if scheme == "balanced":
        return cutter.max_min_size(pieces)[1]
    if scheme == "floor":
        return cutter.detach(pieces, max(1, (shape.n + pieces - 1) // (2 * pieces - 1)))[: pieces - 1]
    raise ValueError(f"unknown scheme {scheme}")


def gamma_subtree(shape: Shape, least: int) -> int | None:
    """A node whose binary subtree has at least `least` nodes while its children's have fewer, found from the root down."""
    size = [1] * shape.n
    for i in range(shape.n - 1, -1, -1):
        size[i] += sum(size[x] for x in (shape.lc[i], shape.rs[i]) if x >= 0)
    if size[0] < least:
        return None
    at = 0
    while True:
        heavy = [x for x in (shape.lc[at], shape.rs[at]) if x >= 0 and size[x] >= least]
        if not heavy:
            return at
        at = heavy[0]


@dataclass
class Piece:
    k: int  # 1 for the last root in preorder; the piece of the tree's root has the largest
    root: int
    root_rank: int  # in binary postorder, from 0
    k_rank: int  # by rising binary postorder, from 1
    inc: int
    codes: list  # labels of the piece's nodes in preorder
    stubs: list[int]  # 3 * left + right of each


def pieces_of(shape: Shape, cuts: Sequence[int]) -> list[Piece]:
    roots = sorted({0, *cuts}, reverse=True)
    rank = binary_postorder(shape)
    by_rank = {r: k for k, r in enumerate(sorted(roots, key=rank.__getitem__), 1)}
    cut = set(cuts)
    out = []
    for k, root in enumerate(roots, 1):
        codes, stubs, stack = [], [], [root]
        while stack:
            i = stack.pop()
            codes.append(shape.label[i])
            kinds = []
            for x in (shape.lc[i], shape.rs[i]):
                kinds.append(ABSENT if x < 0 else CUT if x in cut else INSIDE)
            stubs.append(3 * kinds[0] + kinds[1])
            if kinds[1] == INSIDE:
                stack.append(shape.rs[i])
            if kinds[0] == INSIDE:
                stack.append(shape.lc[i])
        out.append(Piece(k, root, rank[root], by_rank[root], shape.inc[root], codes, stubs))
    return out


def owners(shape: Shape, cuts: Sequence[int]) -> list[int]:
    """The root of the piece that each node lies in."""
    cut, out = {0, *cuts}, [0] * shape.n
    up = [0] * shape.n
    for i in range(shape.n):
        for x in (shape.lc[i], shape.rs[i]):
            if x >= 0:
                up[x] = i
    for i in range(shape.n):
        out[i] = i if i in cut else out[up[i]]
    return out


def touched_by(shape: Shape, cuts: Sequence[int], op: Sequence) -> set[int]:
    """Roots of the pieces that may no longer stand anywhere after one edit: two at most, as new pointers where a piece has none do no harm."""
    of, kids = owners(shape, cuts), shape.children()
    if op[0] == "rename":
        return {of[op[1]]}
    if op[0] == "insert":
        _, _, under, first, count = op
        source = under if first == 0 else kids[under][first - 1]
        out = set()
        if first < len(kids[under]):
            behind = kids[under][first]
            # the pointer that now leads to the new node lay inside a piece, or the node behind it hangs another way
            if of[behind] == of[source] or (first > 0) == (count > 0):
                out.add(of[behind])
        if count and shape.rs[kids[under][first + count - 1]] >= 0:
            out.add(of[kids[under][first + count - 1]])
        return out
    node = op[1]
    out = {of[node]}
    if node == 0:
        return out | {of[1]}
    leads = kids[node][0] if kids[node] else shape.rs[node]
    if leads < 0:  # the pointer to the node goes for good
        out.add(of[shape.parent[node] if shape.inc[node] == INC_FROM_LEFT else max(c for c in kids[shape.parent[node]] if c < node)])
    elif (shape.inc[node] == INC_FROM_LEFT) != bool(kids[node]):  # what takes its place hangs another way
        out.add(of[leads])
    return out


def piece_matches(codes: Sequence, stubs: Sequence[int], shape: Shape, node: int, counter: list[int] | None = None) -> bool:
    """Whether the piece stands at `node`: labels equal, inner pointers followed, cut pointers there; what the piece lacks may be anything."""
    stack, m = [node], 0
    while stack:
        i = stack.pop()
        if counter is not None:
            counter[0] += 1
        if shape.label[i] != codes[m]:
            return False
        left, right = divmod(stubs[m], 3)
        m += 1
        lc, rs = shape.lc[i], shape.rs[i]
        if (left and lc < 0) or (right and rs < 0):
            return False
        if right == INSIDE:
            stack.append(rs)
        if left == INSIDE:
            stack.append(lc)
    return True


def piece_stands(small: Shape, cuts: set[int], root: int, large: Shape, node: int, counter: list[int] | None = None) -> bool:
    """The same with the piece read from its own tree: the nodes under `root` that no cut lies between."""
    stack = [(root, node)]
    label_a, label_b = small.label, large.label
    while stack:
        i, j = stack.pop()
        if counter is not None:
            counter[0] += 1
        if label_a[i] != label_b[j]:
            return False
        for x, y in ((small.rs[i], large.rs[j]), (small.lc[i], large.lc[j])):
            if x >= 0:
                if y < 0:
                    return False
                if x not in cuts:
                    stack.append((x, y))
    return True


def radius(k: int, tau: int) -> int:
    """How far the root of an untouched piece may move in preorder: an edit in front of it touches no piece numbered below it."""
    return min(tau, 2 * tau + 1 - k)
