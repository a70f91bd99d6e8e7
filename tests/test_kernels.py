"""Shapes, edits, distances and cuts against definitions."""

import itertools
import random

import pytest

from grovejoin.functions import cuts as C
from grovejoin.functions import distance as D
from grovejoin.functions import trees as T


def random_tree(n, r, letters="abc"):
    label, parent, path = [r.choice(letters)], [-1], [0]
    for i in range(1, n):
        path = path[: r.randrange(len(path)) + 1]
        parent.append(path[-1])
        path.append(i)
        label.append(r.choice(letters))
    return label, parent


def random_edit(tree, r):
    label, parent = tree
    shape = T.Shape(label, parent)
    kind = r.randrange(3)
    if kind == 0:
        under = r.randrange(shape.n)
        kids = len(shape.children()[under])
        first = r.randint(0, kids)
        return ("insert", r.choice("abc"), under, first, r.randint(0, kids - first))
    if kind == 1 and shape.n > 1:
        return ("delete", r.randrange(1, shape.n))
    return ("rename", r.randrange(shape.n), r.choice("abc"))


def all_trees(n, letters="ab"):
    def parents(k):
        if k == 1:
            yield (-1,)
            return
        for p in parents(k - 1):
            at = k - 2
            while at >= 0:
                yield (*p, at)
                at = p[at]

    for p in parents(n):
        for x in itertools.product(letters, repeat=n):
            yield list(x), list(p)


def test_distances_agree_and_bound():
    r = random.Random(1)
    for _ in range(250):
        a, b = random_tree(r.randint(1, 7), r), random_tree(r.randint(1, 7), r)
        true = D.ted_forest(a, b)
        assert {D.ted_left(a, b), D.ted_right(a, b), D.ted_heavy(a, b), D.ted_hybrid(a, b)} == {true}
        assert true == D.ted_left(b, a) and (true == 0) == (a == b)
        assert true >= abs(len(a[0]) - len(b[0])) and D.branch_distance(a, b) <= 5 * true
        assert D.sequence_distance(a[0], b[0]) <= true
        for tau in range(6):
            assert D.ted_within(a, b, tau) == (true if true <= tau else None)


def test_within_agrees_on_larger_trees():
    r = random.Random(2)
    for _ in range(60):
        a = random_tree(r.randint(24, 40), r)
        b = a
        for _ in range(r.randint(0, 6)):
            b = T.apply_edits(*b, [random_edit(b, r)])
        true = D.ted_left(a, b)
        assert D.ted_right(a, b) == true
        assert D.ted_within(a, b, 5) == (true if true <= 5 else None)


def test_large_trees_by_the_heavy_and_the_banded_kernel():
    """520 nodes: two kernels that share nothing agree; chains and stars of 5,000 nodes take the band's time and memory."""
    r = random.Random(5)
    a = random_tree(520, r)
    b = T.apply_edits(*a, [random_edit(a, r)])
    for _ in range(4):
        b = T.apply_edits(*b, [random_edit(b, r)])
    found = D.ted_within(a, b, 6)
    assert found is not None and 0 < found <= 5 and D.ted_heavy(a, b) == found
    labels = [r.choice("abc") for _ in range(5000)]
    for parent in ([-1, *range(4999)], [-1] + [0] * 4999):
        tree = labels, parent
        other = T.apply_edits(*tree, [("rename", 77, "x"), ("delete", 4000)])
        assert D.ted_within(tree, other, 3) == 2 and D.ted_within(tree, other, 1) is None


def test_the_shape_decides_the_decomposition():
    left = T.parse_bracket("a(" * 60 + "b" + ",c)" * 60)
    right = T.mirrored(*left)
    zigzag = ["x"] * 121, [-1] + [i - 1 if i % 2 else i - 2 for i in range(1, 121)]
    chosen = {name: D.strategy(D.Sides(*a), D.Sides(*b)) for name, a, b in (("left", left, left), ("right", right, right), ("mixed", left, right), ("zigzag", zigzag, T.mirrored(*zigzag)))}
    assert {chosen["left"], chosen["right"]} == {"left", "right"}
    for a, b in ((left, right), (zigzag, T.mirrored(*zigzag)), (left, zigzag)):
        assert D.ted_hybrid(a, b) == D.ted_heavy(a, b) == D.ted_heavy(b, a) == D.ted_left(a, b)
    assert D.strategy(D.Sides(["x"] * 601, [-1] + [i - 1 if i % 2 else i - 2 for i in range(1, 601)]), D.Sides(*T.mirrored(["x"] * 601, [-1] + [i - 1 if i % 2 else i - 2 for i in range(1, 601)]))) == "heavy"


def test_forests_hold_the_shapes_of_their_trees():
    import numpy as np
    import pyarrow as pa

    from grovejoin.functions.forest import Forest

    r = random.Random(6)
    trees = [random_tree(r.randint(1, 30), r) for _ in range(80)] + [(["a"] * 300, [-1, *range(299)]), (["a"] * 300, [-1] + [0] * 299)]
    f = Forest(pa.array(range(len(trees))), pa.array([t[0] for t in trees]), pa.array([t[1] for t in trees], pa.list_(pa.int32())))
    local = lambda pointer: np.where(pointer >= 0, pointer - f.base, -1)
    shapes = [T.Shape(*t) for t in trees]
    for got, want in ((local(f.lc), "lc"), (local(f.rs), "rs"), (f.inc, "inc"), (f.depth, "depth"), (f.size, "size")):
        assert got.tolist() == [x for s in shapes for x in getattr(s, want)]
    assert f.general_postorder.tolist() == [x for s in shapes for x in T.general_postorder(s)]
    assert all((f.hash[i] == f.hash[j]) == (x == y) for i, x in enumerate("".join("".join(t[0]) for t in trees[:3])) for j, y in enumerate("".join("".join(t[0]) for t in trees[:3])))


def test_pieces_stand_alike_read_from_codes_and_from_the_tree():
    r = random.Random(7)
    for _ in range(150):
        a, b = T.Shape(*random_tree(r.randint(5, 14), r, "ab")), T.Shape(*random_tree(r.randint(3, 14), r, "ab"))
        cuts = C.cut_tree(a, 3)
        for p in C.pieces_of(a, cuts):
            for node in range(b.n):
                assert C.piece_matches(p.codes, p.stubs, b, node) == C.piece_stands(a, set(cuts), p.root, b, node)


def test_triangle_inequality():
    r = random.Random(3)
    for _ in range(100):
        a, b, c = (random_tree(r.randint(1, 6), r) for _ in range(3))
        assert D.ted_left(a, c) <= D.ted_left(a, b) + D.ted_left(b, c)


def test_edits_bound_the_distance_and_invert():
    r = random.Random(4)
    for _ in range(200):
        a = random_tree(r.randint(2, 8), r)
        b, m = a, r.randint(1, 3)
        for _ in range(m):
            b = T.apply_edits(*b, [random_edit(b, r)])
        assert D.ted_left(a, b) <= m
    tree = T.parse_bracket("a(b,c(d,e),f)")
    grown = T.insert(*tree, "x", 0, 1, 2)
    assert T.format_bracket(*grown) == "a(b,x(c(d,e),f))"
    assert T.delete(*grown, 2) == tree


def test_worked_pairs():
    a, b = T.parse_bracket("1(2,1(3))"), T.parse_bracket("1(2(1,3))")
    assert D.ted_left(a, b) == 3 and D.branch_distance(a, b) == 4
    assert D.ted_left(T.parse_bracket("a"), T.parse_bracket("b")) == 1
    assert D.ted_left(T.parse_bracket("a(b)"), T.parse_bracket("c(d,e)")) == 3 and D.branch_distance(T.parse_bracket("a(b)"), T.parse_bracket("c(d,e)")) == 5


def test_codecs_and_binary_form():
    r = random.Random(5)
    for _ in range(100):
        a = random_tree(r.randint(1, 12), r)
        s = T.Shape(*a)
        assert T.from_binary(s.label, s.lc, s.rs) == a
        assert T.mirrored(*T.mirrored(*a)) == a
        assert T.parse_bracket(T.format_bracket(*a)) == a
    odd = (["a(b", "c,d", 'e"\\)', "😀"], [-1, 0, 0, 2])
    assert T.parse_bracket(T.format_bracket(*odd)) == odd
    for bad in ("a(b", "a)b", "a,b", "a(b)c"):
        with pytest.raises(ValueError):
            T.parse_bracket(bad)
    with pytest.raises(ValueError):
        T.Shape(["a", "b"], [-1, 1])


def test_deep_and_wide_trees_need_no_recursion():
    n = 5000
    for parent in (list(range(-1, n - 1)), [-1] + [0] * (n - 1)):
        s = T.Shape(["x"] * n, parent)
        assert sorted(T.binary_postorder(s)) == list(range(n)) == sorted(T.general_postorder(s))
        least, cuts = C.Cutter(s).max_min_size(7)
        assert least == n // 7 and len(C.pieces_of(s, cuts)) == 7
        assert T.parse_bracket(T.format_bracket(s.label, parent)) == (["x"] * n, parent)


def test_cuts_are_the_best_of_all():
    r = random.Random(6)
    for _ in range(120):
        s = T.Shape(*random_tree(r.randint(3, 10), r))
        for delta in (2, 3, 5):
            if s.n < delta:
                continue
            cutter = C.Cutter(s)
            least, cuts = cutter.max_min_size(delta)
            assert least == max(min(len(p.codes) for p in C.pieces_of(s, x)) for x in itertools.combinations(range(1, s.n), delta - 1))
            for scheme in ("balanced", "floor", "random"):
                pieces = C.pieces_of(s, C.cut_tree(s, delta, scheme))
                assert len(pieces) == delta and sum(len(p.codes) for p in pieces) == s.n
                assert all(C.piece_matches(p.codes, p.stubs, s, p.root) for p in pieces)
            feasible = [C.Cutter(s).detach(delta, g) is not None for g in range(1, s.n + 1)]
            assert feasible == sorted(feasible, reverse=True)
            found = C.gamma_subtree(s, least)
            assert found is not None


def test_an_edit_touches_two_pieces_at_most():
    r = random.Random(7)
    for _ in range(300):
        tree = random_tree(r.randint(5, 12), r)
        s = T.Shape(*tree)
        cuts = C.cut_tree(s, 5)
        op = random_edit(tree, r)
        touched = C.touched_by(s, cuts, op)
        assert len(touched) <= 2
        after = T.Shape(*T.apply_edits(*tree, [op]))
        for p in C.pieces_of(s, cuts):
            if p.root not in touched:
                assert any(after.inc[v] == p.inc and C.piece_matches(p.codes, p.stubs, after, v) for v in range(after.n)), (tree, cuts, op, p)


def keeps(x, y, tau, window="repaired", cuts=None):
    sx, sy = T.Shape(*x), T.Shape(*y)
    rank = T.binary_postorder(sy)
    for p in C.pieces_of(sx, C.cut_tree(sx, 2 * tau + 1) if cuts is None else cuts):
        for v in range(sy.n):
            near = abs(v - p.root) <= C.radius(p.k, tau) if window == "repaired" else abs(rank[v] - p.root_rank) <= tau - p.k_rank // 2
            if near and p.inc == sy.inc[v] and C.piece_matches(p.codes, p.stubs, sy, v):
                return True
    return False


@pytest.mark.parametrize(("small", "large", "printed_keeps"), [("a(b(c))", "a(b(x,c))", False), ("a(b(c(d)),e,f)", "a(x(b(c(d)),e),f)", None), ("r(a,b,c(d),e,f)", "r(x(a,b,c(d),e),f)", None), ("r(a,c,d,b)", "r(a,x(c,d),b)", None)])
def test_counterexamples_to_the_printed_window(small, large, printed_keeps):
    x, y = T.parse_bracket(small), T.parse_bracket(large)
    assert D.ted_left(x, y) == 1 and keeps(x, y, 1)
    if printed_keeps is not None:
        assert keeps(x, y, 1, "printed") == printed_keeps


def test_repaired_window_loses_nothing_in_a_small_universe():
    small = [t for n in (3, 4) for t in all_trees(n)]
    large = [t for n in (3, 4, 5) for t in all_trees(n)]
    pairs = 0
    for x in small:
        for y in large:
            if 0 <= len(y[0]) - len(x[0]) <= 1 and D.ted_within(x, y, 1) is not None:
                pairs += 1
                for cuts in itertools.combinations(range(1, len(x[0])), 2):
                    assert keeps(x, y, 1, cuts=cuts), (x, y, cuts)
    assert pairs > 500


def test_repaired_window_on_random_edits():
    r = random.Random(8)
    for _ in range(1500):
        tau = r.choice((1, 2, 3))
        a = random_tree(r.randint(2 * tau + 1, 14), r)
        b = a
        for _ in range(tau):
            b = T.apply_edits(*b, [random_edit(b, r)])
        x, y = sorted((a, b), key=lambda t: len(t[0]))
        if len(x[0]) > 2 * tau:
            assert keeps(x, y, tau), (x, y, tau)
