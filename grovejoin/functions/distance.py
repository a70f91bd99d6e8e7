"""Exact tree edit distance with unit costs, and its bounds."""

from __future__ import annotations

from collections import Counter
from collections.abc import Sequence

import numpy as np

from .trees import Shape, binary_postorder, general_postorder, mirrored

FAR = 1 << 30


class Prepared:
    """Postorder arrays for the key-root recurrence."""

    __slots__ = ("first", "keys", "labels", "n", "weight")

    def __init__(self, label: Sequence, parent: Sequence[int]):
        n = len(label)
        shape = Shape(label, parent)
        rank = general_postorder(shape)
        self.n = n
        self.labels = [None] * (n + 1)
        self.first = [0] * (n + 1)  # rank of the leftmost leaf, from 1
        for i in range(n - 1, -1, -1):
            r = rank[i] + 1
            self.labels[r] = label[i]
            self.first[r] = r - shape.size[i] + 1
        # key roots: the highest node of each leftmost-leaf path
        highest = {}
        for r in range(1, n + 1):
            highest[self.first[r]] = r
        self.keys = sorted(highest.values())
        self.weight = sum(r - self.first[r] + 1 for r in self.keys)


def _by_key_roots(a: Prepared, b: Prepared) -> int:
    tree = [[FAR] * (b.n + 1) for _ in range(a.n + 1)]
    la, lb, fa, fb = a.labels, b.labels, a.first, b.first
    for i in a.keys:
        i0 = fa[i]
        rows = i - i0 + 1
        for j in b.keys:
            j0 = fb[j]
            if i0 == i and j0 == j:
                tree[i][j] = int(la[i] != lb[j])
                continue
            cols = j - j0 + 1
            before = list(range(cols + 1))
            kept = [before]
            for x in range(1, rows + 1):
                ra = i0 + x - 1
                row = [x] * (cols + 1)
                whole_a, label_a, up = fa[ra] == i0, la[ra], tree[ra]
                back = kept[fa[ra] - i0]
                left = x
                for y in range(1, cols + 1):
                    rb = j0 + y - 1
                    best = before[y] + 1
                    if left + 1 < best:
                        best = left + 1
                    if whole_a and fb[rb] == j0:
                        other = before[y - 1] + (label_a != lb[rb])
                        if other < best:
                            best = other
                        up[rb] = best
                    else:
                        other = back[fb[rb] - j0] + up[rb]
                        if other < best:
                            best = other
                    row[y] = left = best
                kept.append(row)
                before = row
    return tree[a.n][b.n]


def _banded(a: Prepared, b: Prepared, limit: int) -> int:
    """The distance if it is at most limit, else some value above it.

    Forests whose sizes differ by more than the limit can't be met on the way to such a distance, nor can subtrees with
    numbers of nodes to their left that do: each row holds 2 * limit + 1 cells, and each key root meets few others.
    """
    width = 2 * limit + 3  # a cell of an unreachable value at each end
    tree: list[dict[int, int]] = [{} for _ in range(a.n + 1)]
    la, lb, fa, fb = a.labels, b.labels, a.first, b.first
    by_first: dict[int, int] = {fb[j]: j for j in b.keys}
    for i in a.keys:
        i0 = fa[i]
        rows = i - i0 + 1
        # from the lowest on: a subtree's distances come before those of the trees that hold it
        for j in sorted(by_first[j0] for j0 in range(max(1, i0 - limit), i0 + limit + 1) if j0 in by_first):
            j0 = fb[j]
            cols = j - j0 + 1
            # cell (x, y) of forest sizes stands at y - x + limit + 1
            before = [FAR] * width
            for y in range(min(limit, cols) + 1):
                before[y + limit + 1] = y
            kept = [before]
            for x in range(1, rows + 1):
                ra = i0 + x - 1
                row = [FAR] * width
                shift = limit + 1 - x
                lo, hi = max(0, x - limit), min(cols, x + limit)
                if lo == 0:
                    row[shift] = x
                    lo = 1
                xs = fa[ra] - i0
                whole_a, label_a, up, back, far_back = xs == 0, la[ra], tree[ra], kept[xs], limit + 1 - xs
                for y in range(lo, hi + 1):
                    rb = j0 + y - 1
                    at = y + shift
                    best = before[at + 1]
                    if row[at - 1] < best:
                        best = row[at - 1]
                    best += 1
                    ys = fb[rb] - j0
                    if whole_a and not ys:
                        other = before[at] + (label_a != lb[rb])
                        if other < best:
                            best = other
                        up[rb] = best
                    else:
                        cell = ys + far_back
                        if 0 < cell < width:
                            other = back[cell] + up.get(rb, FAR)
                            if other < best:
                                best = other
                    row[at] = best
                kept.append(row)
                before = row
    return tree[a.n].get(b.n, FAR)


def ted_left(a: tuple, b: tuple) -> int:
    """a, b: (label, parent). Leftmost paths decompose both trees."""
    return _by_key_roots(Prepared(*a), Prepared(*b))


def ted_right(a: tuple, b: tuple) -> int:
    """Rightmost paths: the same on mirrored trees."""
    return _by_key_roots(Prepared(*mirrored(*a)), Prepared(*mirrored(*b)))


def _forests(a: tuple, b: tuple, from_left) -> int:
    """Memoised recursion over forests. A forest is (i, j): the nodes from preorder rank i on that also come from rank j on in the
    mirrored preorder. from_left(i, j) says on which side of the first tree's forest to take a root off."""
    sides = []
    for label, parent in (a, b):
        shape = Shape(label, parent)
        n = shape.n
        post = general_postorder(shape)
        mirror = [n - 1 - p for p in post]
        at_mirror = [0] * n
        for i, m in enumerate(mirror):
            at_mirror[m] = i
        sides.append((shape, mirror, at_mirror))
    (sa, ma, ama), (sb, mb, amb) = sides

    def left(side: tuple, i: int, j: int) -> int | None:
        shape, mirror, _ = side
        while i < shape.n and mirror[i] < j:
            i += 1
        return i if i < shape.n else None

    def right(side: tuple, i: int, j: int) -> int | None:
        shape, _, at = side
        while j < shape.n and at[j] < i:
            j += 1
        return at[j] if j < shape.n else None

    def count(side: tuple, i: int, j: int) -> int:
        return sum(1 for v in range(i, side[0].n) if side[1][v] >= j)

    memo: dict[tuple, int] = {}

    def solve(i: int, j: int, k: int, m: int) -> int:
        key = (i, j, k, m)
        if key in memo:
            return memo[key]
        va, vb = left(sides[0], i, j), left(sides[1], k, m)
        if va is None or vb is None:
            out = count(sides[1], k, m) if va is None else count(sides[0], i, j)
        else:
            if from_left(sa, va, right(sides[0], i, j)):
                gone_a, gone_b = (va + 1, j), (vb + 1, m)
                rest_a, rest_b = (va + sa.size[va], j), (vb + sb.size[vb], m)
            else:
                va, vb = right(sides[0], i, j), right(sides[1], k, m)
                gone_a, gone_b = (i, ma[va] + 1), (k, mb[vb] + 1)
                rest_a, rest_b = (i, ma[va] + sa.size[va]), (k, mb[vb] + sb.size[vb])
            under_a, under_b = (va + 1, ma[va] + 1), (vb + 1, mb[vb] + 1)
            out = min(
                solve(*gone_a, k, m) + 1,
                solve(i, j, *gone_b) + 1,
                solve(*under_a, *under_b) + solve(*rest_a, *rest_b) + (sa.label[va] != sb.label[vb]),
            )
        memo[key] = out
        return out

    return solve(0, 0, 0, 0)


def ted_forest(a: tuple, b: tuple) -> int:
    """The definition, for tiny trees: roots are taken off on the right. Shares nothing with the key-root recurrence."""
    return _forests(a, b, lambda shape, left, right: False)


def _heavy_child(shape: Shape, kids: list[list[int]], v: int) -> int:
    return max(kids[v], key=lambda c: (shape.size[c], -c))


def heavy_rows(shape: Shape) -> int:
    """Forests of the tree that the heavy decomposition meets: the sizes of the subtrees above which a heavy path begins, at most n log n."""
    kids, rows, todo = shape.children(), 0, [0]
    while todo:
        v = todo.pop()
        rows += shape.size[v]
        while kids[v]:
            heavy = _heavy_child(shape, kids, v)
            todo += [c for c in kids[v] if c != heavy]
            v = heavy
    return rows


def ted_heavy(a: tuple, b: tuple) -> int:
    """Heavy paths decompose the first tree: of its forests only those along heavy paths are met, against all of the second's.

    O(n log n * m * m) cells at worst, all of a row's cells with one root in one numpy operation. A forest of b is told by (i, j): its nodes from
    preorder rank i on that come from rank j on in the mirrored preorder. Along a path, roots to the left of the heavy child
    are taken off on the left, then those to its right on the right; tables are kept while a later one refers to them.
    """
    sa, sb = Shape(*a), Shape(*b)
    m = sb.n
    mirror = [m - 1 - p for p in general_postorder(sb)]
    at_mirror = [0] * m
    for i, r in enumerate(mirror):
        at_mirror[r] = i
    nodes = np.zeros((m + 1, m + 1), np.int32)
    nodes[np.arange(m), mirror] = 1
    empty = nodes[::-1, ::-1].cumsum(0).cumsum(1)[::-1, ::-1].astype(np.int32)  # nodes of each forest of b
    tree = np.zeros((sa.n, m), np.int32)
    kids = sa.children()
    sizes = sb.size

    def taken_left(u: int, less: np.ndarray, without: np.ndarray, nodes_left: int) -> np.ndarray:
        """The table of a forest whose leftmost root is u, from those without u and without u's subtree."""
        now = np.full((m + 1, m + 1), nodes_left, np.int32)
        row = tree[u].tolist()
        for w in range(m - 1, -1, -1):
            j = mirror[w] + 1
            best = np.minimum(less[w, :j], now[w + 1, :j])
            best += 1
            now[w, :j] = np.minimum(best, without[w + sizes[w], :j] + row[w])
            now[w, j:] = now[w + 1, j:]
        return now

    def taken_right(u: int, less: np.ndarray, without: np.ndarray, nodes_left: int) -> np.ndarray:
        now = np.full((m + 1, m + 1), nodes_left, np.int32)  # transposed: [j, i]
        row = tree[u].tolist()
        less, without = less.T, without.T
        for j in range(m - 1, -1, -1):
            w = at_mirror[j]
            best = np.minimum(less[j, : w + 1], now[j + 1, : w + 1])
            best += 1
            now[j, : w + 1] = np.minimum(best, without[j + sizes[w], : w + 1] + row[w])
            now[j, w + 1 :] = now[j + 1, w + 1 :]
        return now.T

    def rooted(u: int, less: np.ndarray) -> np.ndarray:
        """The table of the tree of u, from that of the forest under u; fills u's row of tree distances."""
        now = np.full((m + 1, m + 1), sa.size[u], np.int32)
        for w in range(m - 1, -1, -1):
            j = mirror[w]
            same = int(less[w + 1, j + 1]) + (sa.label[u] != sb.label[w])
            tree[u, w] = found = min(int(less[w, j]) + 1, int(now[w + 1, j]) + 1, same)
            j += 1
            best = np.minimum(less[w, :j], now[w + 1, :j])
            best += 1
            now[w, :j] = np.minimum(best, empty[w + sizes[w], :j] + found)
            now[w, j:] = now[w + 1, j:]
        return now

    def grown(base: np.ndarray, held: int, roots: list[int], order: list[int], take) -> tuple[np.ndarray, int]:
        """base with the nodes of `order` (a preorder of the subtrees of roots, plain or mirrored) put on, the last first."""
        tables, last_use = {len(order): base}, {}
        for t in range(len(order) - 1, -1, -1):
            last_use[t + sa.size[order[t]]] = t
            last_use[t + 1] = min(t, last_use.get(t + 1, t))
        for t in range(len(order) - 1, -1, -1):
            held += 1
            u = order[t]
            tables[t] = take(u, tables[t + 1], tables[t + sa.size[u]], held)
            for old in (t + 1, t + sa.size[u]):
                if last_use[old] >= t:
                    tables.pop(old, None)
        return tables[0], held

    def preorder(roots: list[int], mirrored_too: bool) -> list[int]:
        if not mirrored_too:
            return [x for r in roots for x in range(r, r + sa.size[r])]
        out, stack = [], list(roots)
        while stack:
            v = stack.pop()
            out.append(v)
            stack += kids[v]
        return out

    tops, todo = [], [0]
    while todo:
        v = todo.pop()
        tops.append(v)
        while kids[v]:
            heavy = _heavy_child(sa, kids, v)
            todo += [c for c in kids[v] if c != heavy]
            v = heavy
    for top in sorted(tops, reverse=True):  # subtrees off a path come before it
        path = [top]
        while kids[path[-1]]:
            path.append(_heavy_child(sa, kids, path[-1]))
        table, held = empty, 0
        for k in range(len(path) - 1, -1, -1):
            v = path[k]
            if kids[v]:
                place = kids[v].index(path[k + 1])
                table, held = grown(table, held, kids[v][place + 1 :], preorder(kids[v][place + 1 :], True), taken_right)
                table, held = grown(table, held, kids[v][:place], preorder(kids[v][:place], False), taken_left)
            table, held = rooted(v, table), held + 1
    return int(tree[0, 0])


#: Trees of fewer nodes always take the left decomposition: choosing costs more than it saves.
CHOOSE_FROM = 24
#: Seconds of a cell of the key-root recurrence, and of a row and a cell of the heavy one; only their ratios matter.
CELL, HEAVY_ROW, HEAVY_CELL = 1.6e-7, 6e-6, 2e-9


class Sides:
    """A tree prepared for the decompositions and for matching, each part when it is first needed."""

    __slots__ = ("_heavy", "_key", "_left", "_right", "_shape", "_up", "tree")

    def __init__(self, label: Sequence, parent: Sequence[int]):
        self.tree, self._left, self._right, self._shape, self._up, self._heavy, self._key = (label, parent), None, None, None, None, None, None

    @property
    def key(self) -> tuple[int, ...]:
        """Trees of one shape have one key."""
        if self._key is None:
            self._key = tuple(self.tree[1])
        return self._key

    @property
    def left(self) -> Prepared:
        if self._left is None:
            self._left = Prepared(*self.tree)
        return self._left

    @property
    def right(self) -> Prepared:
        if self._right is None:
            self._right = Prepared(*mirrored(*self.tree))
        return self._right

    @property
    def shape(self) -> Shape:
        if self._shape is None:
            self._shape = Shape(*self.tree)
        return self._shape

    @property
    def up(self) -> list[int]:
        """The node above each in the left-child/right-sibling form, -1 at the root."""
        if self._up is None:
            self._up = up = [-1] * self.shape.n
            for pointer in (self.shape.lc, self.shape.rs):
                for i, x in enumerate(pointer):
                    if x >= 0:
                        up[x] = i
        return self._up

    @property
    def heavy(self) -> int:
        if self._heavy is None:
            self._heavy = heavy_rows(self.shape)
        return self._heavy


def cheaper_side(a: Sides, b: Sides) -> tuple[Prepared, Prepared]:
    """Of the left and the right decomposition, the one with fewer relevant subproblems."""
    if min(a.left.n, b.left.n) < CHOOSE_FROM or a.left.weight * b.left.weight <= a.right.weight * b.right.weight:
        return a.left, b.left
    return a.right, b.right


def strategy(a: Sides, b: Sides) -> str:
    """left, right or heavy: the decomposition whose subproblems, counted for both shapes, cost least."""
    n, m = len(a.tree[0]), len(b.tree[0])
    if min(n, m) < CHOOSE_FROM:
        return "left"
    cost = {
        "left": CELL * a.left.weight * b.left.weight, "right": CELL * a.right.weight * b.right.weight,
        "heavy": min(a.heavy * m * (HEAVY_ROW + HEAVY_CELL * m), b.heavy * n * (HEAVY_ROW + HEAVY_CELL * n)),
    }
    return min(cost, key=cost.get)


def sides_hybrid(a: Sides, b: Sides) -> int:
    chosen = strategy(a, b)
    if chosen == "heavy":
        n, m = len(a.tree[0]), len(b.tree[0])
        swap = b.heavy * n * (HEAVY_ROW + HEAVY_CELL * n) < a.heavy * m * (HEAVY_ROW + HEAVY_CELL * m)
        return ted_heavy(b.tree, a.tree) if swap else ted_heavy(a.tree, b.tree)
    return _by_key_roots(a.left, b.left) if chosen == "left" else _by_key_roots(a.right, b.right)


def ted_hybrid(a: tuple, b: tuple) -> int:
    return sides_hybrid(Sides(*a), Sides(*b))


def sides_within(a: Sides, b: Sides, tau: int) -> int | None:
    """The distance if it is at most tau, else None; its time and memory grow with the trees' sizes, not with their product."""
    if abs(len(a.tree[0]) - len(b.tree[0])) > tau:
        return None
    if a.tree == b.tree:
        return 0
    found = _banded(*cheaper_side(a, b), tau)
    return found if found <= tau else None


def ted_within(a: tuple, b: tuple, tau: int) -> int | None:
    return sides_within(Sides(*a), Sides(*b), tau)


def branches(shape: Shape) -> list[tuple]:
    """The binary branch of each node: label, left label, right label (None where there is none)."""
    lab = shape.label
    return [(lab[i], lab[shape.lc[i]] if shape.lc[i] >= 0 else None, lab[shape.rs[i]] if shape.rs[i] >= 0 else None) for i in range(shape.n)]


def branch_distance(a: tuple, b: tuple) -> int:
    """At most 5 times the edit distance."""
    x, y = Counter(branches(Shape(*a))), Counter(branches(Shape(*b)))
    return len(a[0]) + len(b[0]) - 2 * sum((x & y).values())


def sequence_distance(a: Sequence, b: Sequence, limit: int | None = None) -> int:
    """String edit distance; above a limit, some value above it."""
    if limit is not None and abs(len(a) - len(b)) > limit:
        return limit + 1
    before = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        row = [i]
        lo, hi = (1, len(b)) if limit is None else (max(1, i - limit), min(len(b), i + limit))
        if limit is not None and lo > 1:
            row += [limit + 1] * (lo - 1)
        for j in range(lo, hi + 1):
            row.append(min(before[j] + 1, row[j - 1] + 1, before[j - 1] + (x != b[j - 1])))
        row += [(limit or 0) + 1] * (len(b) - hi)
        before = row
    return before[-1]


def orders(label: Sequence, parent: Sequence[int]) -> dict[str, list[int]]:
    shape = Shape(label, parent)
    return {"general_postorder": general_postorder(shape), "binary_postorder": binary_postorder(shape)}
