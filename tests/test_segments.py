"""String and branch candidates by lookup against all pairs."""

import random
from collections import Counter

from grovejoin.operators import baselines as L
from grovejoin.operators import join as J
from grovejoin.operators.index import meeting_pieces, meeting_twigs, piece_keys, probe_keys
from grovejoin.operators.segments import segment_pairs
from grovejoin.operators.verify import traversal_strings

TREE = "tree_id long, n int, label array<string>, parent array<int>"


def grown(rng, n, letters):
    parent, line = [-1], [0]
    for i in range(1, n):
        line = line[: rng.randint(1, len(line))] if rng.random() < 0.3 else line
        parent.append(line[-1])
        line = [*line, i]
    return [rng.choice(letters) for _ in range(n)], parent


def families(seed=5):
    """Small and long trees of few labels, each with copies of changed labels and appended leaves."""
    rng, out = random.Random(seed), []
    for n, letters, count in ((1, "ab", 2), (2, "ab", 3), (5, "abc", 8), (9, "abc", 10), (14, "abcd", 10), (35, "abcdef", 8)):
        for _ in range(count):
            label, parent = grown(rng, n, letters)
            for _ in range(3):
                changed = list(label)
                for _ in range(rng.randint(0, 3)):
                    changed[rng.randrange(n)] = rng.choice(letters)
                more = rng.randint(0, 2)
                out.append((len(out) + 1, n + more, changed + [rng.choice(letters) for _ in range(more)], parent + [0] * more))
    return out


def apart(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        new = [i]
        for j, y in enumerate(b, 1):
            new.append(min(row[j] + 1, new[-1] + 1, row[j - 1] + (x != y)))
        row = new
    return row[-1]


def test_string_candidates_are_all_pairs_within_tau(spark):
    trees = spark.createDataFrame(families(), TREE).cache()
    told = {r.tree_id: (r.pre, r.post) for r in traversal_strings(trees).collect()}
    for tau, orders in ((1, ("pre", "post")), (2, ("post",)), (3, ("pre",)), (4, ("pre", "post"))):
        at = [("pre", "post").index(o) for o in orders]
        want = {(a, b) for a, x in told.items() for b, y in told.items() if a < b and abs(len(x[0]) - len(y[0])) <= tau and all(apart(x[k], y[k]) <= tau for k in at)}
        got = [tuple(r) for r in L.string_candidates(trees, tau, orders).collect()]
        assert len(got) == len(set(got)) and set(got) == want


def test_sizes_alone_bring_no_strings_together(spark):
    """Trees of one size whose sequences share no third: the index compares none of them, where a join of sizes compared all."""
    trees = spark.createDataFrame([(t, 9, [f"{t}-{i}" for i in range(9)], [-1, *[0] * 8]) for t in range(300)], TREE)
    assert segment_pairs(trees, 2, ("pre", "post")).count() == 0
    plan = L.string_candidates(trees, 2)._jdf.queryExecution().optimizedPlan().toString()
    assert any("Join Inner" in line and "key#" in line for line in plan.splitlines())


def test_branch_candidates_are_all_pairs_of_near_bags(spark):
    trees = spark.createDataFrame(families(7), TREE).cache()
    bags = {}
    for r in L.branch_rows(trees).collect():
        bags.setdefault(r.tree_id, Counter())[r.branch] = r.cnt
    for tau in (1, 2, 3):
        want = {(a, b) for a, x in bags.items() for b, y in bags.items() if a < b and abs(x.total() - y.total()) <= tau and x.total() + y.total() - 2 * (x & y).total() <= 5 * tau}
        got = [tuple(r) for r in L.branch_candidates(trees, tau).collect()]
        assert len(got) == len(set(got)) and set(got) == want


def test_common_branches_bring_no_trees_together(spark):
    """Trees that share most of a template, but too little to be near: few meet by their rarest branches, where all met by the template's."""
    trees = spark.createDataFrame([(t, 33, [*(f"p{i}" for i in range(21)), *(f"{t}-{i}" for i in range(12))], list(range(-1, 32))) for t in range(200)], TREE)
    rarity = L.branch_rarity(trees)
    one, two = (L.rare_branches(trees, 3, rarity, probing).select("key", "tree_id") for probing in (False, True))
    assert L.branch_overlaps(trees, 3).count() == 200 * 199 // 2
    assert one.join(two.withColumnRenamed("tree_id", "other"), "key").filter("tree_id < other").count() < 200
    assert L.branch_candidates(trees, 3).count() == 0


def test_twigs_of_one_tree_are_left_out_of_the_index(spark, monkeypatch):
    """Trees of own labels but for one pair: of a large collection only that pair's twigs are dealt, and it is found by every selection by labels."""
    rows = [(t, 12, [f"{t}-{i}" for i in range(12)], list(range(-1, 11))) for t in range(60)]
    rows.append((99, 12, [*rows[5][2][:11], "other"], rows[5][3]))
    trees = spark.createDataFrame(rows, TREE).cache()
    pieces = piece_keys(trees, 1).cache()
    meeting = meeting_twigs(pieces, trees)
    assert meeting_pieces(pieces, meeting).count() <= 8 < pieces.count() == 61 * 3
    assert probe_keys(trees, meeting=meeting).count() < 60 < probe_keys(trees).count()
    monkeypatch.setattr(J, "SENT_NODES", 0)
    assert all([tuple(r) for r in J.partition_join(trees, 1, select=s).collect()] == [(5, 99, 1)] for s in ("label", "two_layer", "anchored"))


def test_pruned_joins_find_what_all_pairs_have(spark, monkeypatch):
    monkeypatch.setattr(J, "SENT_NODES", 0)
    trees = spark.createDataFrame(families(11), TREE).cache()
    want = sorted(tuple(r) for r in L.exact_join(trees, 2).collect())
    for select in ("two_layer", "anchored"):
        assert sorted(tuple(r) for r in J.partition_join(trees, 2, select=select).collect()) == want
    assert sorted(tuple(r) for r in L.branch_join(trees, 2).collect()) == want == sorted(tuple(r) for r in L.string_join(trees, 2).collect())
