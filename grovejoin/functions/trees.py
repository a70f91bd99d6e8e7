"""Tree arrays and what follows from them, in plain Python.

A tree is `label` and `parent`, both in preorder, parent[0] = -1. Everything else is derived: children's
order is preorder, and the left-child/right-sibling form has the same preorder. No function recurses:
a chain or a star of any size is a legal tree.
"""

from __future__ import annotations

from collections.abc import Sequence
from typing import Any

#: How a node hangs in the left-child/right-sibling form.
INC_ROOT, INC_FROM_LEFT, INC_FROM_RIGHT = 0, 1, 2

Label = Any


class Shape:
    """Derived arrays of one tree."""

    __slots__ = ("depth", "inc", "label", "lc", "n", "parent", "rs", "size")

    def __init__(self, label: Sequence[Label], parent: Sequence[int]):
        n = len(label)
        if n == 0 or len(parent) != n or parent[0] != -1 or any(not 0 <= parent[i] < i for i in range(1, n)):
            raise ValueError("a tree has a root, and parents before their children")
        self.n, self.label, self.parent = n, list(label), list(parent)
        self.size = size = [1] * n
        for i in range(n - 1, 0, -1):
            size[parent[i]] += size[i]
        self.depth = depth = [0] * n
        self.lc, self.rs, self.inc = [-1] * n, [-1] * n, [INC_ROOT] * n
        for i in range(n):
            if i:
                depth[i] = depth[parent[i]] + 1
                self.inc[i] = INC_FROM_LEFT if parent[i] == i - 1 else INC_FROM_RIGHT
                after = i + size[i]
                if after < n and parent[after] == parent[i]:
                    self.rs[i] = after
            if size[i] > 1:
                self.lc[i] = i + 1
        for i in range(1, n):  # preorder: the node before is the parent, or the last of a finished sibling's subtree
            if parent[i] != i - 1 and not _ends_at(parent, size, i):
                raise ValueError("labels and parents aren't in preorder")

    def children(self) -> list[list[int]]:
        out: list[list[int]] = [[] for _ in range(self.n)]
        for i in range(1, self.n):
            out[self.parent[i]].append(i)
        return out


def _ends_at(parent: Sequence[int], size: Sequence[int], i: int) -> bool:
    return i < parent[i] + size[parent[i]]


def general_postorder(shape: Shape) -> list[int]:
    """Rank of each node, by preorder id."""
    out, rank = [0] * shape.n, 0
    stack = [0]
    done = [False] * shape.n
    kids = shape.children()
    while stack:
        i = stack[-1]
        if done[i] or not kids[i]:
            out[i] = rank
            rank += 1
            stack.pop()
        else:
            done[i] = True
            stack.extend(reversed(kids[i]))
    return out


def binary_postorder(shape: Shape) -> list[int]:
    """Rank of each node in the postorder of the left-child/right-sibling form."""
    visit, stack = [], [0]
    while stack:  # node, right, left; reversed
        i = stack.pop()
        visit.append(i)
        stack += [x for x in (shape.lc[i], shape.rs[i]) if x >= 0]
    out = [0] * shape.n
    for rank, i in enumerate(reversed(visit)):
        out[i] = rank
    return out


def binary_sizes(shape: Shape) -> list[int]:
    """Nodes below and at each node in the left-child/right-sibling form."""
    out = [1] * shape.n
    for i in range(shape.n - 1, -1, -1):
        out[i] += sum(out[x] for x in (shape.lc[i], shape.rs[i]) if x >= 0)
    return out


def from_binary(label: Sequence[Label], lc: Sequence[int], rs: Sequence[int]) -> tuple[list[Label], list[int]]:
    """Label and parent arrays of the general tree with this left-child/right-sibling form (root 0, any numbering)."""
    labels, parents = [], []
    stack = [(0, -1)]
    while stack:
        i, parent = stack.pop()
        labels.append(label[i])
        parents.append(parent)
        here = len(labels) - 1
        if rs[i] >= 0:
            stack.append((rs[i], parent))
        if lc[i] >= 0:
            stack.append((lc[i], here))
    return labels, parents


def mirrored(label: Sequence[Label], parent: Sequence[int]) -> tuple[list[Label], list[int]]:
    """The tree with every list of children reversed."""
    kids = Shape(label, parent).children()
    labels, parents, stack = [], [], [(0, -1)]
    while stack:
        i, p = stack.pop()
        labels.append(label[i])
        parents.append(p)
        here = len(labels) - 1
        stack += [(c, here) for c in kids[i]]
    return labels, parents


def edge_kinds(shape: Shape) -> list[tuple[int, bool, bool]]:
    """Of each node: how it is reached, whether it has a left and a right pointer."""
    return [(shape.inc[i], shape.lc[i] >= 0, shape.rs[i] >= 0) for i in range(shape.n)]


def format_bracket(label: Sequence[Label], parent: Sequence[int]) -> str:
    """label(child,child); a backslash stands before (, ), comma and backslash inside labels."""
    shape = Shape(label, parent)
    kids = shape.children()
    out: list[str] = []
    stack: list[Any] = [0]
    while stack:
        x = stack.pop()
        if isinstance(x, str):
            out.append(x)
            continue
        out.append("".join("\\" + c if c in "\\(,)" else c for c in str(label[x])))
        if kids[x]:
            inner: list[Any] = ["("]
            for k, c in enumerate(kids[x]):
                inner += [","] * bool(k) + [c]
            stack += reversed([*inner, ")"])
    return "".join(out)


def parse_bracket(text: str) -> tuple[list[str], list[int]]:
    labels, parents, word, open_nodes = [], [], [], []
    fresh, i = True, 0

    def close() -> None:
        nonlocal fresh, word
        if fresh:
            labels.append("".join(word))
            parents.append(open_nodes[-1] if open_nodes else -1)
            fresh, word = False, []

    while i < len(text):
        c = text[i]
        if c == "\\" and i + 1 < len(text):
            i += 1
            word.append(text[i])
        elif c == "(":
            close()
            open_nodes.append(len(labels) - 1)
            fresh = True
        elif c == ",":
            close()
            fresh = True
        elif c == ")":
            close()
            if not open_nodes:
                raise ValueError("a bracket closes that isn't open")
            open_nodes.pop()
        elif fresh:
            word.append(c)
        else:
            raise ValueError(f"text behind a closed node at {i}")
        i += 1
    close()
    if open_nodes or parents.count(-1) != 1:
        raise ValueError("not one tree")
    return labels, parents


def insert(label: Sequence[Label], parent: Sequence[int], new: Label, under: int, first: int, count: int) -> tuple[list[Label], list[int]]:
    """A new node under `under` that adopts `count` of its children from the first-th on."""
    kids = Shape(label, parent).children()[under]
    if not 0 <= first <= len(kids) or first + count > len(kids):
        raise ValueError("no such run of children")
    adopted = set(kids[first : first + count])
    size = Shape(label, parent).size
    at = kids[first] if first < len(kids) else under + size[under]
    moved = lambda p: p + (p >= at)
    labels = [*label[:at], new, *label[at:]]
    parents = [*parent[:at], under, *(at if i in adopted else moved(parent[i]) for i in range(at, len(label)))]
    return labels, parents


def delete(label: Sequence[Label], parent: Sequence[int], node: int) -> tuple[list[Label], list[int]]:
    """Remove a node; its children take its place. The root can go only if it has one child."""
    if node == 0 and Shape(label, parent).children()[0] != [1]:
        raise ValueError("the root goes only if one child can take its place")
    up = parent[node]
    parents = [up if p == node else p - (p > node) for i, p in enumerate(parent) if i != node]
    return [x for i, x in enumerate(label) if i != node], parents


def rename(label: Sequence[Label], parent: Sequence[int], node: int, new: Label) -> tuple[list[Label], list[int]]:
    return [new if i == node else x for i, x in enumerate(label)], list(parent)


def apply_edits(label: Sequence[Label], parent: Sequence[int], script: Sequence[tuple]) -> tuple[list[Label], list[int]]:
    """script: ("insert", label, under, first, count), ("delete", node), ("rename", node, label), one after another."""
    now = list(label), list(parent)
    for op, *args in script:
        now = insert(*now, *args) if op == "insert" else delete(*now, *args) if op == "delete" else rename(*now, *args)
    return now
