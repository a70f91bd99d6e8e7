"""Hits matched together against hits matched one by one."""

from pyspark.sql import functions as F

from grovejoin.operators import metrics as M
from grovejoin.operators.baselines import exact_join
from grovejoin.operators.blockwise import block_join
from grovejoin.operators.index import hits, piece_keys, size_pairs
from grovejoin.operators.join import piece_candidates
from grovejoin.operators.verify import Prepared, _stands, match_counts

from .test_segments import TREE, families

CASES = (("label", "none"), ("two_layer", "repaired"), ("two_layer", "printed"), ("anchored", "repaired"))


def test_hits_matched_together_take_the_same_steps(spark):
    trees = spark.createDataFrame(families(3), TREE).cache()
    held = {r["tree_id"]: r for r in trees.collect()}
    for select, window in CASES:
        pieces = piece_keys(trees, 2, select, window).cache()
        met = hits(pieces, trees, 2, select, window, signed=False).cache()
        want = {}
        prepared = Prepared()
        for r in met.collect():
            (a, b) = (prepared.get(i, *(_Scalar(held[i][c]) for c in ("label", "parent"))) for i in (r["small_id"], r["large_id"]))
            counter = [0]
            stood = _stands(a.shape, a.up, set(r["cuts"]), r.asDict(), b.shape, b.up, 2, window, counter)
            calls, compared, good = want.get((r["small_id"], r["large_id"]), (0, 0, 0))
            want[r["small_id"], r["large_id"]] = (calls + 1, compared + counter[0], good + stood)
        got = {(r["small_id"], r["large_id"]): (r["calls"], r["comparisons"], r["stood"]) for r in match_counts(met, trees, trees, 2, pieces, window).collect()}
        assert got == want and len(want) > 50
        assert M.match_work(trees, 2, select, window).first().asDict() == dict(zip(("calls", "comparisons", "stood"), (sum(x[c] for x in want.values()) for c in range(3)), strict=True))


def test_one_pass_over_the_hits_has_all_counts(spark):
    trees = spark.createDataFrame(families(4), TREE).cache()
    for select, window in CASES:
        row = M.index_funnel(trees, 2, select, window).first()
        pieces = piece_keys(trees, 2, select, window)
        met = hits(pieces, trees, 2, select, window, signed=False)
        assert row["index_hits"] == met.count() and row["signed_hits"] == hits(pieces, trees, 2, select, window).count()
        assert row["selected_pairs"] == met.select("small_id", "large_id").distinct().count() == M.hit_counts(met.withColumn("agree", F.lit(True)), trees, trees, 2, pieces, window).agg(F.sum("selected_pairs")).first()[0]
        assert 0 < row["matched_pairs"] <= row["selected_pairs"]
        if window != "none":
            assert row["matched_pairs"] >= piece_candidates(trees, trees, 2, window, select=select).count()


class _Scalar:
    def __init__(self, value):
        self.value = value

    def as_py(self):
        return self.value


def test_exact_funnel_counts_pairs_in_blocks(spark):
    """Every pair of the size window is checked once, and none is stored."""
    trees = spark.createDataFrame(families(6), TREE).cache()
    row = M.funnel("exact", trees, 2).first()
    slim = trees.select("tree_id", "n")
    assert row["candidates"] == size_pairs(slim, slim, 2).count() == row["pairs_size"] and row["results"] == exact_join(trees, 2).count()
    taken = block_join(trees, 2, counted=True)
    assert taken.columns == ["checked", "near"] and taken.agg(F.sum("checked")).first()[0] == row["candidates"]


def test_spanning_links_have_the_components_of_the_pairs(spark):
    """A dense group of pairs leaves a link a tree and task at most; chains and lone pairs keep their components."""
    dense = [(a, b) for a in range(60) for b in range(a + 1, 60)]
    chain = [(100 + i, 101 + i) for i in range(40)]
    pairs = spark.createDataFrame([*dense, *reversed(chain), (500, 400), (10**12, -5)], "left_id long, right_id long").repartition(3)
    links = M.spanning_links(pairs).cache()
    assert links.count() <= 3 * 103 < len(dense)
    got, want = ({r["tree_id"]: r["cluster"] for r in M.clusters(x).collect()} for x in (links, pairs))
    assert got == want == {i: 0 for i in range(60)} | {i: 100 for i in range(100, 141)} | {400: 400, 500: 400, 10**12: -5, -5: -5}
