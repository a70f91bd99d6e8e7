"""Bounds that hits carry as numbers, and pairs that are joined without travelling."""

import random

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from grovejoin.functions import trees as T
from grovejoin.functions.distance import Sides, sides_within
from grovejoin.functions.forest import Forest
from grovejoin.operators import join as J
from grovejoin.operators.index import hits, piece_keys

from .test_kernels import random_tree

TREE = "tree_id long, n int, label array<string>, parent array<int>"


def sketched(trees):
    forest = Forest(pa.array(range(len(trees))), pa.array([x for x, _ in trees], pa.list_(pa.string())), pa.array([p for _, p in trees], pa.list_(pa.int32())))
    before, after = forest.sketches()
    return [(before[a : a + n].tolist(), after[a : a + n].tolist()) for a, n in zip(forest.start.tolist(), forest.n.tolist(), strict=True)]


def bits(a, b):
    return ((a ^ b) & (1 << 64) - 1).bit_count()


def test_an_edit_changes_few_bits_on_its_side_of_a_node_and_none_on_the_other():
    r = random.Random(3)
    for _ in range(150):
        label, parent = random_tree(r.randint(3, 30), r, "ab")
        at, node = r.randrange(1, len(label)), r.randrange(len(label))
        renamed, deleted = T.rename(label, parent, at, "z"), T.delete(label, parent, at)
        under = r.randrange(len(label))
        kids = len(T.Shape(label, parent).children()[under])
        first = r.randint(0, kids)
        inserted = T.insert(label, parent, "z", under, first, r.randint(0, kids - first))
        new = inserted[0].index("z")
        was, one, two, three = sketched([(label, parent), renamed, deleted, inserted])
        for now, place, moved, most in ((one, at, 0, 4), (two, at, -1, 3), (three, new, 1, 3)):
            if node == place and moved <= 0:
                continue
            there = node + moved * (node >= place)
            front, back = bits(was[0][node], now[0][there]), bits(was[1][node], now[1][there])
            assert (front <= most and back == 0) if there > place or node > place else (front == 0 and back <= most)
    alone, beside = sketched([(["c", "v"], [-1, 0])])[0], sketched([(["x"], [-1]), (["c", "v"], [-1, 0])])[1]
    assert alone == beside


def neighbours(seed):
    r = random.Random(seed)
    base = [random_tree(r.randint(3, 12), r, "abc") for _ in range(12)] + [([r.choice("abc") for _ in range(n)], list(range(-1, n - 1))) for n in (3, 6, 7, 9) for _ in range(3)]
    out = list(base)
    for label, parent in base:
        for k in (1, 2, 3):
            now = (label, parent)
            for _ in range(k):
                kind, at = r.randrange(3), r.randrange(len(now[0]))
                now = T.rename(*now, at, r.choice("abc")) if kind == 0 or (kind == 1 and at == 0) else T.delete(*now, at) if kind == 1 else T.insert(*now, r.choice("abc"), at, 0, 0)
            out.append(now)
    return [(i, len(x), x, p) for i, (x, p) in enumerate(out)]


@pytest.mark.parametrize(("tau", "options"), [
    (1, {"kernel": "left"}), (1, {"select": "label", "layout": "grid"}), (2, {"scheme": "random", "kernel": "hybrid"}), (2, {"scheme": "floor", "window": "none", "kernel": "right"}), (3, {"prefilters": ("string",)}),
])
def test_bounded_hits_lose_no_pair(spark, tau, options):
    rows = neighbours(tau)
    trees = spark.createDataFrame(rows, TREE)
    want = {(a[0], b[0], d) for a in rows for b in rows if a[0] < b[0] and (d := sides_within(Sides(*a[2:]), Sides(*b[2:]), tau)) is not None}
    assert set(map(tuple, J.partition_join(trees, tau, **options).collect())) == want and len(want) > 20


def test_hits_of_far_trees_are_not_dealt(spark):
    r = random.Random(1)
    texts = sorted({"".join(r.choice("cepsv") for _ in range(7)) for _ in range(300)})
    trees = spark.createDataFrame([(i, 7, list(t), list(range(-1, 6))) for i, t in enumerate(texts)], TREE).cache()
    pieces = piece_keys(trees, 1).cache()
    every, some = (hits(pieces, trees, 1, bounded=b).count() for b in (False, True))
    assert 0 < some < every / 20
    with pytest.raises(ValueError):
        hits(pieces, trees, 1, window="printed", bounded=True)


def test_small_trees_are_joined_in_blocks(spark):
    rows = neighbours(7)
    trees = spark.createDataFrame(rows, TREE)
    got = J.small_join(trees, 3, prefilters=("string",))
    assert "FlatMapCoGroupsInArrow" in got._jdf.queryExecution().toString()
    slow = J.small_join(trees, 3, "left")
    want = {(a[0], b[0], d) for a in rows for b in rows if a[0] < b[0] and min(a[1], b[1]) < 7 and (d := sides_within(Sides(*a[2:]), Sides(*b[2:]), 3)) is not None}
    assert sorted(map(tuple, got.collect())) == sorted(want) == sorted(map(tuple, slow.collect())) and want


def test_spelled_hits_are_of_near_strings_or_large_trees(spark):
    rows = [*neighbours(2), (900, 40, ["a"] * 40, list(range(-1, 39))), (901, 40, ["b", *["a"] * 39], list(range(-1, 39)))]
    trees = spark.createDataFrame(rows, TREE).cache()
    every, some = ({tuple(x) for x in hits(piece_keys(trees, 1, spelled=s), trees, 1, spelled=s).select("small_id", "large_id").distinct().collect()} for s in (False, True))
    label = {i: "".join(x) for i, _, x, _ in rows}
    near = {(a, b) for a, b in every if spark.sql(f"SELECT levenshtein('{label[a]}', '{label[b]}', 1) >= 0").first()[0]}
    assert some == near | {(900, 901)} & every and some < every
