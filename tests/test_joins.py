"""Joins, measures, search and streams over real tables, against the exact join and SQL."""

import re

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from grovejoin.functions import distance as D
from grovejoin.functions import trees as T
from grovejoin.operators import baselines as L
from grovejoin.operators import join as J
from grovejoin.operators import metrics as M
from grovejoin.operators import search as S
from grovejoin.plans import catalog, relations
from grovejoin.sources import builders as B
from grovejoin.sources import sinks
from grovejoin.sources import synthetic as Y
from grovejoin.sources.sinks import stream_trees
from grovejoin.streaming.incremental import TreeStore, incremental_join, probe_static, user_trees

from .conftest import TINY, same_as_sql

TREE = "tree_id long, n int, label array<string>, parent array<int>"


def made(spark, texts):
    return spark.createDataFrame([(i, len(x), x, p) for i, (x, p) in ((k, T.parse_bracket(t)) for k, t in enumerate(texts))], TREE)


def pairs(df):
    return set(map(tuple, df.select("left_id", "right_id", "dist").collect()))


@pytest.fixture(scope="module")
def orders(spark):
    ids = [r[0] for r in B.order_trees(spark, TINY).select("tree_id").orderBy("tree_id").limit(60).collect()]
    return B.order_trees(spark, TINY).filter(F.col("tree_id") <= ids[-1]).cache()


@pytest.fixture(scope="module")
def truth(orders):
    return pairs(L.exact_join(orders, 3))


@pytest.mark.parametrize("options", [
    {}, {"select": "brute", "scheme": "floor"}, {"select": "label", "scheme": "random"}, {"select": "position", "window": "repaired"}, {"region": True, "layout": "grid"},
    {"select": "anchored"}, {"select": "anchored", "layout": "grid", "prefilters": ("string",)}, {"select": "anchored", "window": "none", "scheme": "random"},
    {"window": "none", "prefilters": ("hash", "histogram", "string", "branch"), "kernel": "hybrid", "collapse": True},
])
def test_every_option_is_complete(orders, truth, options):
    assert pairs(J.partition_join(orders, 3, **options)) == truth and len(truth) == 7


def test_baselines_and_two_tables_agree(orders, truth):
    assert pairs(L.string_join(orders, 3)) == truth == pairs(L.branch_join(orders, 3))
    both = {(min(a, b), max(a, b), d) for a, b, d in pairs(J.partition_join_rs(orders, orders, 3)) if a != b}
    assert both == truth


def test_branch_bags_against_the_definition(spark, orders):
    from collections import Counter

    want = {r["tree_id"]: sorted(Counter(D.branches(T.Shape(r["label"], r["parent"]))).values()) for r in orders.collect()}
    got = {}
    for r in L.branch_rows(orders).collect():
        got.setdefault(r["tree_id"], []).append(r["cnt"])
    assert {k: sorted(v) for k, v in got.items()} == want
    pair = made(spark, ["1(2,1(3))", "1(2(1,3))"])
    common = {t: L.branch_overlaps(pair, 0, t).first() for t in ("siblings", "binary")}
    assert {t: 8 - 2 * (r["common"] if r else 0) for t, r in common.items()} == {"siblings": 4, "binary": 6}
    with pytest.raises(Exception, match="more than two children"):
        L.branch_rows(made(spark, ["a(b,c,d)"]), "binary").collect()


def test_distances_against_the_definition(orders, truth):
    held = {r["tree_id"]: (r["label"], r["parent"]) for r in orders.collect()}
    assert all(D.ted_left(held[a], held[b]) == d == D.ted_right(held[a], held[b]) for a, b, d in truth)


def test_funnel_orders_the_bounds(orders):
    rows = {m: M.funnel(m, orders, 3).first() for m in M.METHODS}
    assert {r["results"] for r in rows.values()} == {7}
    assert rows["exact"]["candidates"] == rows["exact"]["pairs_size"] == 226
    assert rows["string"]["candidates"] <= rows["branch"]["candidates"] <= 226
    inner = M.index_funnel(orders, 3).first()
    assert inner["index_hits"] >= inner["selected_pairs"] >= inner["matched_pairs"]
    assert M.index_funnel(orders, 3, layout="grid").first() == inner
    assert M.recall(J.partition_join(orders, 3), L.exact_join(orders, 3)).first()["recall"] == 1.0


def test_balanced_cuts_have_the_largest_least_piece(orders):
    got = {s: M.piece_stats(orders, 2, s).first() for s in ("balanced", "floor", "random")}
    assert got["balanced"]["avg_least"] >= got["floor"]["avg_least"] >= got["random"]["avg_least"]
    assert got["balanced"]["pieces"] == 5 * got["balanced"]["trees"]


def test_edge_inputs(spark):
    empty = spark.createDataFrame([], TREE)
    assert J.partition_join(empty, 2).columns == ["left_id", "right_id", "dist"] and pairs(J.partition_join(empty, 2)) == set()
    few = made(spark, ["a", "b", "a(b)", "a(b)", "c(d,e)", "a(b(c))", "a(b(x,c))"])
    for tau in (0, 1, 9):
        want = pairs(L.exact_join(few, tau)) if tau else {(2, 3, 0)}
        assert pairs(J.partition_join(few, tau)) == want == pairs(J.partition_join(few, tau, collapse=True))
    assert (5, 6, 1) in pairs(J.partition_join(few, 1))
    assert (5, 6, 1) not in pairs(J.verify(J.ordered(J.piece_candidates(few, few, 1, window="printed")), few, few, 1))
    assert pairs(L.branch_join(few, 3)) == pairs(L.exact_join(few, 3))
    for bad in (-1, 1.5, True):
        with pytest.raises(ValueError):
            J.partition_join(few, bad)
    for option in ({"select": "x"}, {"window": "x"}, {"scheme": "x"}, {"layout": "x"}, {"kernel": "x"}, {"prefilters": ("x",)}):
        with pytest.raises(ValueError):
            J.partition_join(few, 1, **option)
    nameless = few.withColumn("tree_id", F.when(F.col("tree_id") > 0, F.col("tree_id")))
    with pytest.raises(Exception, match="tree_id is null"):
        J.partition_join(nameless, 1).collect()


def test_whole_number_labels_and_shared_characters(spark, orders, truth, monkeypatch):
    coded, dictionary = B.encode_labels(orders)
    assert pairs(J.partition_join(coded, 3)) == truth and dictionary.count() == orders.select(F.explode("label")).distinct().count()
    assert pairs(L.string_join(coded, 3)) == truth
    # characters are by hash: were all labels to share three of them, pairs would only come in
    from grovejoin.functions.forest import Forest

    exact = set(map(tuple, L.string_candidates(orders, 3).collect()))
    monkeypatch.setattr(Forest, "code_points", lambda self: (np.uint64(0x10000) + self.hash % np.uint64(3)).astype("<u4"))
    forest = Forest(*(pa.array([r[c] for r in orders.collect()], t) for c, t in (("tree_id", pa.int64()), ("label", pa.list_(pa.string())), ("parent", pa.list_(pa.int32())))))
    strings = dict(zip(forest.tree_id.tolist(), zip(*forest.strings(), strict=True), strict=True))
    assert all(D.sequence_distance(strings[a][k], strings[b][k], 3) <= 3 for a, b in exact for k in (0, 1))


def test_search_methods_agree(spark, orders):
    row = orders.first()
    query = (row["label"], row["parent"])
    want = {(r["tree_id"], D.ted_left(query, (r["label"], r["parent"]))) for r in orders.collect()}
    want = {x for x in want if x[1] <= 4}
    for method in S.METHODS:
        assert set(map(tuple, S.tree_search(orders, query, 4, method).collect())) == want
    assert [tuple(r) for r in S.nearest(orders, query, 2, 6).collect()][0] == (row["tree_id"], 0)


def test_html_is_read_tolerantly():
    label, parent = B.parse_html("<!DOCTYPE html><p>a<br>b<script>x='</p>'</script><!-- c --><b>d</p></i>e", True)
    assert label == ["#doc", "p", "a", "br", "b", "script", "b", "d", "e"] and parent == [-1, 0, 1, 1, 1, 1, 1, 6, 0]


def test_readers_round_trip(spark, orders):
    text = B.bracket_text(orders)
    assert sorted(B.bracket_trees(text).collect()) == sorted(orders.collect())
    assert sorted(B.nodes_to_trees(B.trees_to_nodes(orders)).collect()) == sorted(orders.collect())
    docs = spark.createDataFrame([(1, '{"b": [1, null], "a": "x"}'), (2, "{"), (3, None)], "id long, value string")
    assert [(r["tree_id"], r["label"]) for r in B.json_trees(docs, "id", "value").collect()] == [(1, ["$", "a", '"x"', "b", "[]", "1", "[]", "null"])]
    xml = spark.createDataFrame([(1, "<a>t<b/>u</a>"), (2, "<a>")], "id long, value string")
    assert [r["label"] for r in B.xml_trees(xml, "id", "value").collect()] == [["a", "t", "b", "u"]]


def test_synthetic_trees_repeat_and_obey(spark):
    one = sorted(Y.synthetic_trees(spark, 60, fanout=3, depth=5, labels=7, size=40, partitions=2).collect())
    assert one == sorted(Y.synthetic_trees(spark, 60, fanout=3, depth=5, labels=7, size=40, partitions=5).collect())
    base = Y.grow(0, 1, 3, 5, 7, 40)
    shape = T.Shape(*base)
    assert max(map(len, shape.children())) <= 3 and max(shape.depth) <= 5 and shape.n <= 40 and set(base[0]) <= {f"l{k}" for k in range(7)}
    trees = Y.synthetic_trees(spark, 60, size=25, partitions=4)
    want = pairs(L.exact_join(trees, 2))
    assert want and pairs(J.partition_join(trees, 2)) == want


def test_incremental_equals_bulk_in_any_order(spark, tmp_path):
    trees = B.binary_session_trees(spark, TINY).unionByName(made(spark, ["view", "view(view,click)", "view(view,view)"])).cache()
    want = pairs(J.partition_join(trees, 2))
    assert want
    for order in ((0, 1, 2), (2, 0, 1)):
        store = TreeStore(spark, str(tmp_path / f"s{order[0]}"), 2)
        for batch, part in enumerate(order):
            store.add(trees.filter(F.pmod(F.xxhash64("tree_id"), F.lit(3)) == part), batch)
        store.add(trees.filter(F.pmod(F.xxhash64("tree_id"), F.lit(3)) == order[2]), 2)  # replayed
        assert pairs(store.pairs()) == want
        gone = next(iter(want))[0]
        assert pairs(store.without(spark.createDataFrame([(gone,)], "tree_id long"))) == {p for p in want if gone not in p[:2]}


def test_stream_of_trees(spark, tmp_path):
    trees = made(spark, ["a(b(c))", "a(b(x,c))", "a(b,c)", "q(r,s,t)"])
    for k in range(2):
        trees.filter(F.col("tree_id") % 2 == k).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    store = TreeStore(spark, str(tmp_path / "store"), 1)
    stream = spark.readStream.schema(trees.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    incremental_join(stream, store, str(tmp_path / "checkpoint")).awaitTermination(120)
    assert pairs(store.pairs()) == pairs(J.partition_join(trees, 1)) == {(0, 1, 1)} | ({(0, 2, 1)} if D.ted_left(T.parse_bracket("a(b(c))"), T.parse_bracket("a(b,c)")) <= 1 else set()) | ({(1, 2, 1)} if D.ted_left(T.parse_bracket("a(b(x,c))"), T.parse_bracket("a(b,c)")) <= 1 else set())


def test_clusters_follow_links(spark):
    links = spark.createDataFrame([(1, 2), (2, 3), (3, 4), (4, 5), (9, 10)], "left_id long, right_id long")
    assert {tuple(r) for r in M.clusters(links).collect()} == {(k, 1) for k in range(1, 6)} | {(9, 9), (10, 9)}


@pytest.mark.parametrize("name", sorted(catalog.SQL))
def test_query_equals_its_sql(spark, duck, name):
    same_as_sql(spark, duck, catalog.QUERIES[name], catalog.SQL[name])


def test_general_trees_against_the_exact_join(spark):
    for trees, tau in ((B.page_trees(spark, TINY), 1), (B.conversation_trees(spark, TINY), 3), (B.document_trees(spark, TINY), 2)):
        trees = trees.filter("n < 60").cache()
        assert pairs(J.partition_join(trees, tau, collapse=True)) == pairs(L.exact_join(trees, tau))


def test_classes_and_their_pairs_tell_every_pair(spark):
    trees = B.document_trees(spark, TINY).filter("n < 60")
    copies = trees.unionByName(trees.filter("tree_id % 3 = 0").withColumn("tree_id", F.col("tree_id") + 1_000_000)).cache()
    classes = dict(map(tuple, J.tree_classes(copies).collect()))
    assert classes == {r.tree_id: classes[r.tree_id % 1_000_000] for r in copies.select("tree_id").collect()}
    assert pairs(J.equal_links(copies)) <= pairs(J.equal_trees(copies))
    near = {(a, b): d for a, b, d in pairs(J.class_join(copies, 2))}
    ids = sorted(classes)
    told = {(a, b, 0 if classes[a] == classes[b] else near[tuple(sorted((classes[a], classes[b])))]) for k, a in enumerate(ids) for b in ids[k + 1:] if classes[a] == classes[b] or tuple(sorted((classes[a], classes[b]))) in near}
    assert told == pairs(L.exact_join(copies, 2))


def test_joins_hold_the_short_sessions(spark):
    """No query leaves sessions out: classes tell all pairs of all sessions, those of 1 to 3 events too."""
    assert not [n for n, sql in catalog.SQL.items() if re.search(r"length\(s\) >= 4", sql)]
    trees = B.session_chains(spark, TINY).filter("tree_id % 5 = 0").cache()
    short = {r["tree_id"] for r in trees.filter("n < 4").collect()}
    want = pairs(L.exact_join(trees, 1))
    class_of = dict(map(tuple, J.tree_classes(trees).collect()))
    counts = {}
    for a, b, dist in want:
        key = (*sorted((class_of[a], class_of[b])), dist)
        counts[key] = counts.get(key, 0) + 1
    got = catalog.class_pairs_join(trees, 1, catalog.JOINS["partition_join_chains_t1"][2]).collect()
    assert {(r["left_id"], r["right_id"], r["dist"]): r["pairs"] for r in got} == counts and len(got) == len(counts)
    assert any(a in short and b in short for a, b, _ in want)


def test_near_duplicate_clusters(spark):
    trees = B.document_trees(spark, TINY).filter("n < 40").cache()
    near = pairs(L.exact_join(trees, 2))
    ids = [r[0] for r in trees.select("tree_id").collect()]
    low = {i: i for i in ids}
    while True:
        after = dict(low)
        for a, b, _ in near:
            after[a] = after[b] = min(after[a], after[b])
        if after == low:
            break
        low = after
    assert dict(map(tuple, relations.near_duplicate_clusters(trees, 2).collect())) == low


def test_a_stream_meets_a_fixed_collection(spark, tmp_path):
    fixed = made(spark, ["a(b(c))", "a(b(x,c))", "a", "r(s,t,u,v,w)"])
    fresh = made(spark, ["a(b(y,c))", "a(b)", "r(s,t,u,v)", "z(z(z(z)))"])
    fresh.coalesce(1).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(fresh.schema).parquet(str(tmp_path / "in"))
    probe_static(stream, fixed, str(tmp_path / "pieces"), 1, str(tmp_path / "out"), str(tmp_path / "checkpoint")).awaitTermination(120)
    assert pairs(spark.read.parquet(str(tmp_path / "out"))) == pairs(J.partition_join_rs(fixed, fresh, 1))


def test_sessions_of_users_are_closed_by_a_gap(spark, tmp_path):
    rows = [(1, "2026-01-01 00:00:00", 1, "view"), (1, "2026-01-01 00:10:00", 2, "click"), (1, "2026-01-01 02:00:00", 3, "error"), (2, "2026-01-01 00:05:00", 4, "view"), (3, "2026-01-03 00:00:00", 5, "view")]
    events = spark.createDataFrame(rows, "user_id long, ts string, event_id long, event_type string").withColumn("ts", F.to_timestamp("ts"))
    events.filter("event_id < 5").coalesce(1).write.parquet(str(tmp_path / "in"))
    for round_ in range(2):
        stream = spark.readStream.schema(events.schema).parquet(str(tmp_path / "in"))
        stream_trees(user_trees(stream, 1800), str(tmp_path / "out"), str(tmp_path / "checkpoint")).awaitTermination(120)
        if not round_:  # what comes later moves the watermark past the open sessions
            events.filter("event_id = 5").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    got = {(r["user_id"], tuple(r["label"]), tuple(r["parent"])) for r in spark.read.parquet(str(tmp_path / "out")).collect()}
    assert got == {(1, ("session", "view", "click"), (-1, 0, 0)), (1, ("session", "error"), (-1, 0)), (2, ("session", "view"), (-1, 0))}


def test_cells_and_buckets_are_used(spark, orders, tmp_path):
    sinks.write_trees_by_size(orders, str(tmp_path / "cells"), 2)
    window = sinks.read_size_window(spark, str(tmp_path / "cells"), 18, 2)
    assert {r["tree_id"] for r in window.collect()} == {r["tree_id"] for r in orders.filter("n between 16 and 20").collect()}
    assert "PartitionFilters: [isnotnull(size_cell" in window._jdf.queryExecution().toString()


def test_work_is_counted(orders):
    from grovejoin.functions.cuts import Cutter
    from grovejoin.functions.trees import Shape

    held = {r["tree_id"]: Cutter(Shape(r["label"], r["parent"])) for r in orders.collect() if r["n"] >= 5}
    want = {i: (c.max_min_size(5)[0], c.tests) for i, c in held.items()}
    assert {r["tree_id"]: (r["least"], r["tests"]) for r in M.cut_work(orders, 2).collect()} == want
    by = {s: M.match_work(orders, 2, s, w).first() for s, w in (("label", "none"), ("two_layer", "repaired"))}
    assert by["label"]["calls"] >= by["two_layer"]["calls"] >= by["two_layer"]["stood"] > 0 and by["label"]["comparisons"] >= by["label"]["calls"]


def test_text_labels_are_whole(spark):
    """Texts that differ behind character 40 are different labels, in HTML and in XML."""
    a, b = "x" * 60 + " one", "x" * 60 + " two"
    assert B.parse_html(f"<p>{a}</p><p>{b}</p>")[0] == ["#doc", "p", a, "p", b]
    xml = spark.createDataFrame([(1, f"<r><c>{a}</c>{b}</r>")], "id long, value string")
    assert B.xml_trees(xml, "id", "value").first()["label"] == ["r", "c", a, b]
    pages = spark.createDataFrame([(1, f"<p>{a}</p>"), (2, f"<p>{b}</p>")], "page_id long, html string")
    assert pairs(J.partition_join(B.html_trees(pages, "full"), 1)) == {(1, 2, 1)}
