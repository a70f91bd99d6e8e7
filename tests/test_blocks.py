"""Distances of many pairs at once, and trees that a query builds once."""

import itertools
import random

import numpy as np
import pyarrow as pa

from grovejoin.functions import blocks
from grovejoin.functions.blocks import Coded, Shapes, block_within, listed_distances
from grovejoin.functions.distance import Sides, sides_within, ted_left
from grovejoin.functions.runs import whole_runs
from grovejoin.operators import baselines as L
from grovejoin.operators import join as J
from grovejoin.plans import catalog
from grovejoin.sources import builders as B

from .conftest import TINY


def _shape(n, rng):
    parent, stack = [-1], [0]
    for i in range(1, n):
        stack = stack[: rng.randrange(len(stack)) + 1]
        parent.append(stack[-1])
        stack.append(i)
    return parent


def test_passes_over_shapes_give_the_distances_of_single_pairs():
    rng = random.Random(3)
    for _ in range(40):
        n = rng.randint(1, 9)
        m = max(1, n + rng.randint(-2, 2))
        pa, pb = _shape(n, rng), _shape(m, rng)
        a, b = ([[rng.randrange(3) for _ in range(k)] for _ in range(held)] for k, held in ((n, 12), (m, 7)))
        one, two = np.repeat(np.arange(12), 7), np.tile(np.arange(7), 12)
        whole = [ted_left((a[i], pa), (b[j], pb)) for i, j in zip(one, two, strict=True)]
        for tau in (1, 3):
            want = {(i, j, d) for i, j, d in zip(one.tolist(), two.tolist(), whole, strict=True) if d <= tau}
            got = {(int(i), int(j), int(d)) for block in block_within(tuple(pa), np.array(a), tuple(pb), np.array(b), tau, Shapes()) for i, j, d in zip(*block, strict=True)}
            assert got == want
            for kernel in ("within", "left", "right", "hybrid"):
                listed = listed_distances([Sides(x, pa) for x in a], [Sides(y, pb) for y in b], one, two, tau, Coded(), Shapes(), kernel)
                assert listed.tolist() == [min(d, tau + 1) for d in whole]


def test_the_classes_of_a_query_are_built_once(spark):
    holders, held = catalog._classes(B.session_trees(spark, TINY))
    for frame in (holders, held):
        assert "events.parquet" not in frame._jdf.queryExecution().toString()
    trees = B.session_trees(spark, TINY)
    assert held.agg({"held": "sum"}).first()[0] == trees.count() and holders.count() == trees.select("label", "parent").distinct().count()


def test_the_exact_join_makes_no_row_for_a_pair_that_is_far(spark):
    trees = B.session_trees(spark, TINY).limit(60).localCheckpoint()
    fast, plain = L.exact_join(trees, 2), L.exact_join(trees, 2, kernel="left")
    assert sorted(map(tuple, fast.collect())) == sorted(map(tuple, plain.collect()))
    assert "Join" not in fast._jdf.queryExecution().executedPlan().toString()


def test_family_queries_read_the_customers(spark):
    from grovejoin.sources.synthetic import customer_families

    trees = customer_families(spark, TINY, 4)
    assert "customer.parquet" in trees._jdf.queryExecution().toString()
    assert trees.count() == 4 * spark.read.parquet(f"{TINY}/customer.parquet").select("c_nationkey").distinct().count()
    assert catalog.QUERIES["decayed_family_recall"](spark, TINY).first().recall == 1.0


def test_links_of_documents_count_their_pairs(spark):
    from collections import Counter

    from grovejoin.operators import join as J

    rows = catalog.QUERIES["partition_join_documents_t2"](spark, TINY).collect()
    pairs = J.partition_join(B.document_trees(spark, TINY), 2, prefilters=("string",)).collect()
    degree = Counter(x for p in pairs for x in (p.left_id, p.right_id))
    assert {r.tree_id: r.links for r in rows} == {r.tree_id: degree[r.tree_id] for r in rows}
    assert len(rows) == B.document_trees(spark, TINY).count() and all(r.class_id <= r.tree_id for r in rows)


def test_pieces_of_many_spots_at_once_stand_where_single_ones_do():
    import pyarrow as pa

    from grovejoin.functions.cuts import cut_tree
    from grovejoin.functions.trees import Shape
    from grovejoin.operators.verify import _stands, stood_rows

    rng = random.Random(5)
    spot_type = pa.list_(pa.struct([(c, pa.int32()) for c in ("k", "root", "at", "node")]))
    seen = set()
    for _ in range(30):
        n, m = rng.randint(3, 8), rng.randint(3, 9)
        pa_, pb = _shape(n, rng), _shape(m, rng)
        lefts, rights = ([Sides([rng.randrange(2) for _ in p], p) for _ in range(15)] for p in (pa_, pb))
        cuts = sorted(cut_tree(Shape(*lefts[0].tree), 3, "balanced", 0, 0))
        one, two = np.repeat(np.arange(15), 15), np.tile(np.arange(15), 15)
        spots = [{"k": 3 - x, "root": r, "at": r, "node": y} for x, r in enumerate(cuts) for y in range(m)]
        listed = [spots if rng.random() < 0.7 else rng.sample(spots, 2) for _ in one]
        batch = pa.RecordBatch.from_arrays([pa.array(one), pa.array(two), pa.array(listed, spot_type), pa.array([cuts] * len(one), pa.list_(pa.int32()))], names=["a", "b", "spots", "cuts"])
        for window in ("none", "repaired"):
            rows = np.flatnonzero(np.arange(len(one)) % 7 > 0)
            want = [r for r in rows.tolist() if any(_stands(lefts[one[r]].shape, lefts[one[r]].up, set(cuts), s, rights[two[r]].shape, rights[two[r]].up, 1, window) for s in listed[r])]
            assert stood_rows(batch, rows, lefts, rights, one, two, 1, window, Coded()).tolist() == want
            seen |= {0 < len(want) < len(rows)}
    assert True in seen


def test_a_funnel_takes_its_candidates_once(spark):
    from grovejoin.operators import metrics as M

    trees = B.session_chains(spark, TINY).limit(80).localCheckpoint()
    for method in ("partition", "branch"):
        got = M.funnel(method, trees, 1)
        assert got._jdf.queryExecution().optimizedPlan().toString().count("MapInArrow") == 1  # the exact distances alone
        first = got.first()
        assert (first.candidates, first.results) == (M.method_candidates(method, trees, 1).count(), L.exact_join(trees, 1).count())


def test_a_comparison_works_each_side_out_once(spark):
    from grovejoin.plans.relations import _difference

    truth = spark.createDataFrame([(1, 2, 0), (1, 3, 1), (1, 3, 1), (2, 3, 1)], "left_id long, right_id long, dist int")
    found = spark.createDataFrame([(1, 2, 0), (1, 3, 1), (2, 3, 2)], "left_id long, right_id long, dist int")
    row = _difference("x", truth, 1, found, truth).first()
    assert (row.collection, row.tau, row.missing, row.extra) == ("x", 1, 2, 1)
    none = _difference("x", truth, 1, found.limit(0), truth.limit(0)).first()
    assert (none.missing, none.extra) == (0, 0)
    trees = B.session_chains(spark, TINY)
    plan = _difference("x", trees, 1, L.string_join(trees, 1), L.string_join(trees, 1))._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("levenshtein") == 2 * L.string_join(trees, 1)._jdf.queryExecution().optimizedPlan().toString().count("levenshtein")


def test_hits_are_dealt_as_numbers_and_put_together_by_pair(spark):
    trees = B.session_chains(spark, TINY).limit(80).localCheckpoint()
    want = sorted(map(tuple, L.exact_join(trees, 2).collect()))
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "3")
    try:
        joined = J.partition_join(trees, 2, select="anchored", prefilters=("string",))
        assert "collect_" not in joined._jdf.queryExecution().optimizedPlan().toString()
        assert sorted(map(tuple, joined.collect())) == want
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")


def test_many_pairs_of_large_shapes_are_taken_together(monkeypatch):
    rng = random.Random(8)
    n = 120
    for parent in ([-1, *range(n - 1)], [-1] + [0] * (n - 1)):
        trees = [[rng.randrange(3) for _ in range(n)] for _ in range(5)]
        trees += [[*t[:40], 9, *t[41:]] for t in trees] + [[*t[1:], t[0]] for t in trees]
        sides = [Sides(t, parent) for t in trees]
        one, two = (x.ravel() for x in np.indices((len(trees), len(trees))))
        for tau in (1, 2):
            want = [tau + 1 if (d := sides_within(sides[i], sides[j], tau)) is None else d for i, j in zip(one, two, strict=True)]
            assert listed_distances(sides, sides, one, two, tau, Coded(), Shapes(), "within", lone=False).tolist() == want
            monkeypatch.setattr(blocks, "PASS_BYTES", 5_000)
            got = {(int(i), int(j)): int(d) for block in block_within(tuple(parent), np.array(trees), tuple(parent), np.array(trees), tau, Shapes()) for i, j, d in zip(*block, strict=True)}
            assert got == {(int(i), int(j)): d for i, j, d in zip(one, two, want, strict=True) if d <= tau}
            monkeypatch.undo()


def test_label_counts_tell_only_far_trees():
    rng = np.random.default_rng(5)
    a, b = rng.integers(0, 3, (6, 7)), rng.integers(0, 3, (5, 6))
    one, two = (x.ravel() for x in np.indices((6, 5)))
    far = blocks.far_by_labels(a, one, b, two, 2)
    assert far.any() and all(ted_left((a[i].tolist(), [-1, *range(6)]), (b[j].tolist(), [-1, *range(5)])) > 2 for i, j in zip(one[far], two[far], strict=True))


def test_the_exact_join_of_long_chains_equals_another_kernel(spark):
    rng = random.Random(2)
    base = [rng.choice("ab") for _ in range(110)]
    rows = [(k, 110, [*base[:k], "c", *base[k + 1 :]], list(range(-1, 109))) for k in range(0, 100, 9)] + [(200, 109, base[1:], list(range(-1, 108)))]
    trees = spark.createDataFrame(rows, "tree_id long, n int, label array<string>, parent array<int>")
    got = sorted(map(tuple, L.exact_join(trees, 2).collect()))
    assert got and got == sorted((a[0], b[0], d) for a in rows for b in rows if a[0] < b[0] and (d := sides_within(Sides(*a[2:]), Sides(*b[2:]), 2)) is not None)


def test_a_run_of_equal_keys_is_never_torn():
    rng = random.Random(6)
    keys = sorted(rng.choices([2**60 + k for k in range(9)], k=60))
    rows = pa.RecordBatch.from_arrays([pa.array([None, None, *keys], pa.int64()), pa.array(range(62))], names=["key", "value"])
    for size in (1, 3, 50, 70):
        got = [(key, whole.column(1)[int(at) : int(end)].to_pylist()) for whole, first in whole_runs(rows.slice(k, size) for k in range(0, 62, size)) for at, end in itertools.pairwise([*first, whole.num_rows]) for key in [whole.column(0)[int(at)].as_py()]]
        assert got == [(None, [0, 1]), *((k, [2 + i for i, x in enumerate(keys) if x == k]) for k in sorted(set(keys)))]


def test_sessions_are_whole_when_batches_end_inside_them(spark, duck):
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "2")
    try:
        for trees in (B.session_trees, B.session_chains):
            made = trees(spark, TINY)
            assert "collect_list" not in made._jdf.queryExecution().optimizedPlan().toString()
            got = {r.tree_id: (r.n, "".join(x[0] for x in r.label if x != "session"), r.parent) for r in made.collect()}
            want = dict(duck.sql("WITH " + catalog._SESSIONS + " SELECT * FROM sess").fetchall())
            star = trees is B.session_trees
            assert got == {t: (len(s) + star, s, [-1] + ([0] * len(s) if star else list(range(len(s) - 1)))) for t, s in want.items()}
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
