"""Exact distances of many pairs at once: pairs of the same two shapes take the same steps, so one pass of the key-root recurrence over arrays serves them all."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np

from .distance import Prepared, Sides, sides_hybrid, sides_within, strategy, ted_left, ted_right
from .trees import mirrored

#: Pairs of one pass at most, and bytes of its tables; so few pairs are taken one by one. Shapes with so many pairs of nodes are large: their labels are counted first.
PASS, PASS_BYTES, OVERHEAD, LARGE, BINS = 1 << 17, 1 << 26, 8, 10_000, 256


class Coded:
    """Label numbers that hold within one task."""

    def __init__(self):
        self.numbers: dict = {}

    def __call__(self, label: Sequence) -> list[int]:
        return [self.numbers.setdefault(x, len(self.numbers)) for x in label]


def _near_keys(a: Prepared, b: Prepared, tau: int) -> Iterator[tuple[int, int]]:
    by_first = {b.first[j]: j for j in b.keys}
    for i in a.keys:
        for j in sorted(by_first[j0] for j0 in range(max(1, a.first[i] - tau), a.first[i] + tau + 1) if j0 in by_first):
            yield i, j


def shape_distances(a: Prepared, b: Prepared, differ, tau: int) -> np.ndarray:
    """Distances of all pairs of two shapes, those above tau as tau + 1 or more. differ(x, y): an array over the pairs, 1 where the labels of the nodes of postorder x and y (from 1) differ."""
    far, fa, fb = tau + 1, a.first, b.first
    tree: dict[tuple[int, int], np.ndarray] = {}
    for i, j in _near_keys(a, b, tau):
        i0, j0 = fa[i], fb[j]
        rows, cols = i - i0 + 1, j - j0 + 1
        grid: dict[tuple[int, int], np.ndarray | int] = {(0, y): y for y in range(min(tau, cols) + 1)} | {(x, 0): x for x in range(min(tau, rows) + 1)}
        for x in range(1, rows + 1):
            ra = i0 + x - 1
            for y in range(max(1, x - tau), min(cols, x + tau) + 1):
                rb = j0 + y - 1
                whole = fa[ra] == i0 and fb[rb] == j0
                if whole:
                    best = differ(ra, rb) + grid[x - 1, y - 1]
                elif (ra, rb) in tree and (fa[ra] - i0, fb[rb] - j0) in grid:
                    best = tree[ra, rb] + grid[fa[ra] - i0, fb[rb] - j0]
                else:
                    best = None
                for other in (grid.get((x - 1, y)), grid.get((x, y - 1))):
                    if other is not None:
                        best = other + 1 if best is None else np.minimum(best, other + 1)
                # kept small, so that sums stay within a byte's numbers
                grid[x, y] = best = np.minimum(best, far)
                if whole:
                    tree[ra, rb] = best
    found = tree.get((a.n, b.n))
    return np.asarray(far) if found is None else found


def _numbers(tau: int) -> type:
    return np.int8 if tau < 60 else np.int16 if tau < 16_000 else np.int32


def pass_pairs(a: Prepared, b: Prepared, tau: int) -> int:
    """Pairs of two shapes whose tables fit a pass: the tables of whole subtrees and the grid of one pair of key roots."""
    cells = 2 * min(a.n * min(2 * tau + 1, b.n), b.n * min(2 * tau + 1, a.n))
    return max(1, min(PASS, PASS_BYTES // (cells * np.dtype(_numbers(tau)).itemsize)))


def far_by_labels(labels: np.ndarray, i: np.ndarray, more: np.ndarray, j: np.ndarray, tau: int) -> np.ndarray:
    """Whether labels[i[k]] and more[j[k]] differ in more than tau of their labels, counted in BINS bins: such trees are farther apart than tau, as a rename changes two counts by one and an insertion or deletion one."""
    counts = []
    for held in (labels, more):
        made = np.zeros((len(held), BINS), np.int32)
        np.add.at(made, (np.arange(len(held))[:, None], held % BINS), 1)
        counts.append(made)
    out = np.zeros(len(i), bool)
    for at in range(0, len(i), PASS // 32):
        some = slice(at, at + PASS // 32)
        apart = counts[0][i[some]] - counts[1][j[some]]
        out[some] = np.maximum(np.maximum(apart, 0).sum(axis=1), np.maximum(-apart, 0).sum(axis=1)) > tau
    return out


class Shapes:
    """The prepared shapes that a task has met, by their parents."""

    def __init__(self, most: int = 2000):
        self.most, self.held = most, {}

    def get(self, parent: tuple[int, ...], mirror: bool = False) -> tuple[Prepared, np.ndarray]:
        """The shape (or its mirror image), and the preorder number of each node by postorder."""
        found = self.held.get((parent, mirror))
        if found is None:
            if len(self.held) >= self.most:
                self.held.clear()
            tree = list(range(len(parent))), list(parent)
            made = Prepared(*(mirrored(*tree) if mirror else tree))
            found = self.held[parent, mirror] = made, np.array(made.labels[1:], np.int64)
        return found


def pays(pairs: int) -> bool:
    """Whether one pass over so many pairs of two shapes is cheaper than each pair's own recurrence, which visits as many cells."""
    return pairs > OVERHEAD


def banded_side(parent_a: tuple, parent_b: tuple, shapes: Shapes) -> bool:
    """Whether the mirror images of two shapes have less to visit; small shapes are taken as they are."""
    if len(parent_a) * len(parent_b) < LARGE:
        return False
    left, right = ([shapes.get(p, mirror)[0].weight for p in (parent_a, parent_b)] for mirror in (False, True))
    return right[0] * right[1] < left[0] * left[1]


def block_within(parent_a: tuple, labels_a: np.ndarray, parent_b: tuple, labels_b: np.ndarray, tau: int, shapes: Shapes) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Rows of labels_a and of labels_b (label numbers in preorder) within tau, and their distances: all pairs of two lists of trees of a shape each."""
    if abs(len(parent_a) - len(parent_b)) > tau:
        return
    mirror = banded_side(parent_a, parent_b, shapes)
    (a, order_a), (b, order_b) = shapes.get(parent_a, mirror), shapes.get(parent_b, mirror)
    small, most = _numbers(tau), pass_pairs(a, b, tau)
    for over in range(0, len(labels_b), most):
        right = np.ascontiguousarray(labels_b[over : over + most][:, order_b].T)[:, None, :]
        step = max(1, most // right.shape[2])
        for at in range(0, len(labels_a), step):
            left = np.ascontiguousarray(labels_a[at : at + step][:, order_a].T)[:, :, None]
            got = np.broadcast_to(shape_distances(a, b, lambda x, y, left=left, right=right: (left[x - 1] != right[y - 1]).astype(small), tau), (left.shape[1], right.shape[2]))
            i, j = np.nonzero(got <= tau)
            yield i + at, j + over, got[i, j].astype(np.int32)


def stacked(trees: Sequence[Sides], coded: Coded, marks: dict[int, tuple] | None = None) -> tuple[np.ndarray, np.ndarray, list[tuple[tuple, np.ndarray]]]:
    """Of each tree the number of its shape and its row there; of each shape its parents and label numbers. With marks (by a tree's place), trees of one shape must have the same mark too."""
    numbers: dict[tuple, int] = {}
    keys = (t.key for t in trees) if marks is None else ((t.key, marks.get(k)) for k, t in enumerate(trees))
    shape = np.array([numbers.setdefault(key, len(numbers)) for key in keys], np.int64)
    row, rows = np.zeros(len(trees), np.int64), [[] for _ in numbers]
    for k, (t, at) in enumerate(zip(trees, shape.tolist(), strict=True)):
        row[k] = len(rows[at])
        rows[at].append(coded(t.tree[0]))
    return shape, row, [(key, np.array(held)) for key, held in zip(numbers, rows, strict=True)]


def listed_distances(lefts: Sequence[Sides], rights: Sequence[Sides], one: np.ndarray, two: np.ndarray, tau: int, coded: Coded, shapes: Shapes, kernel: str = "within", lone: bool = True) -> np.ndarray:
    """The distance of each pair (lefts[one[k]], rights[two[k]]), tau + 1 if it is above tau: pairs of the same two shapes in one pass, others one by one, or -1 for these without lone.

    kernel is "within" (a band), or "left", "right" or "hybrid" (whole decompositions).
    """
    out = np.full(len(one), tau + 1, np.int32)
    if not len(one):
        return out
    (shape_a, row_a, held_a), (shape_b, row_b, held_b) = stacked(lefts, coded), stacked(rights, coded)
    group = shape_a[one] * len(held_b) + shape_b[two]
    order = np.argsort(group, kind="stable")
    for some in np.split(order, np.flatnonzero(np.diff(group[order])) + 1):
        i, j = one[some], two[some]
        (pa, labels), (pb, more) = held_a[shape_a[i[0]]], held_b[shape_b[j[0]]]
        if abs(len(pa) - len(pb)) > tau:
            continue
        if len(pa) * len(pb) >= LARGE:
            some = some[~far_by_labels(labels, row_a[i], more, row_b[j], tau)]
            if not len(some):
                continue
            i, j = one[some], two[some]
        how = strategy(lefts[i[0]], rights[j[0]]) if kernel == "hybrid" else ("right" if banded_side(pa, pb, shapes) else "left") if kernel == "within" else kernel
        if how == "heavy" or len(some) <= OVERHEAD:
            if not lone:
                out[some] = -1
                continue
            single = {"within": lambda a, b: sides_within(a, b, tau), "left": lambda a, b: ted_left(a.tree, b.tree), "right": lambda a, b: ted_right(a.tree, b.tree), "hybrid": sides_hybrid}[kernel]
            for k, x, y in zip(some.tolist(), i.tolist(), j.tolist(), strict=True):
                found = single(lefts[x], rights[y])
                out[k] = tau + 1 if found is None else min(found, tau + 1)
            continue
        (a, order_a), (b, order_b) = shapes.get(pa, how == "right"), shapes.get(pb, how == "right")
        band = tau if kernel == "within" else len(pa) + len(pb)
        small, step = _numbers(band), pass_pairs(a, b, band)
        for at in range(0, len(some), step):
            left, right = labels[row_a[i[at : at + step]]][:, order_a].T, more[row_b[j[at : at + step]]][:, order_b].T
            got = shape_distances(a, b, lambda x, y, left=left, right=right: (left[x - 1] != right[y - 1]).astype(small), band)
            out[some[at : at + step]] = np.minimum(got, tau + 1)
    return out
