"""More registered queries: readers, sinks, measures and relational operators around trees, and joins of general trees held against another method."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from grovejoin.operators import baselines as L
from grovejoin.operators import join as J
from grovejoin.operators import metrics as M
from grovejoin.operators.index import cut_pieces, piece_keys, probe_nodes
from grovejoin.operators.stored import kept
from grovejoin.sources import builders as B
from grovejoin.sources import sinks
from grovejoin.sources.synthetic import customer_families

from .catalog import _CLASSES, _NEAR, _ORDERS, _SESSIONS, _classes, registered


def _place(spark: SparkSession, tag: str) -> str:
    return f"{M.checkpoint_root(spark).rstrip('/')}/{tag}-{uuid.uuid4().hex}"


# --- readers


@registered("SELECT p_partkey AS tree_id, 8 AS n, 'part,brand,' || p_brand || ',type,' || p_type || ',size,' || p_size || ',' || p_name AS labels FROM part")
def xml_part_trees(spark, d):
    """Parts written as XML and read back as element trees with text."""
    safe = lambda c: F.replace(F.replace(F.col(c).cast("string"), F.lit("&"), F.lit("&amp;")), F.lit("<"), F.lit("&lt;"))
    xml = F.concat(F.lit("<part><brand>"), safe("p_brand"), F.lit("</brand><type>"), safe("p_type"), F.lit("</type><size>"), safe("p_size"), F.lit("</size>"), safe("p_name"), F.lit("</part>"))
    trees = B.xml_trees(B._table(spark, d, "part").select("p_partkey", xml.alias("xml")), "p_partkey", "xml")
    return trees.select("tree_id", "n", F.array_join("label", ",").alias("labels"))


@registered("SELECT event_id AS tree_id, 3 AS n, '$,k,' || json_extract_string(props, '$.k') AS labels FROM events")
def json_general_trees(spark, d):
    """Event properties read by the reader of any JSON text."""
    return B.json_trees(B._table(spark, d, "events"), "event_id", "props").select("tree_id", "n", F.array_join("label", ",").alias("labels"))


@registered(f"WITH {_ORDERS} SELECT t AS tree_id, n::INT AS n, st || ',' || pr || array_to_string(list_transform(ls, lambda x: ',line,' || x.f || ',' || x.s || ',' || x.q), '') AS labels, st || '(' || pr || array_to_string(list_transform(ls, lambda x: ',line(' || x.f || ',' || x.s || ',' || x.q || ')'), '') || ')' AS bracket FROM trees")
def bracket_order_trees(spark, d):
    """Order trees written as bracket text and read back."""
    text = B.bracket_text(B.order_trees(spark, d))
    back = B.bracket_trees(text)
    return back.join(text, "tree_id").select("tree_id", "n", F.array_join("label", ",").alias("labels"), F.col("value").alias("bracket"))


@registered(f"WITH {_ORDERS} SELECT t AS tree_id, n::INT AS n, st || ',' || pr || array_to_string(list_transform(ls, lambda x: ',line,' || x.f || ',' || x.s || ',' || x.q), '') AS labels FROM trees")
def node_rows_round_trip_orders(spark, d):
    """Order trees spelled out as edge rows and put together again."""
    return B.nodes_to_trees(B.trees_to_nodes(B.order_trees(spark, d))).select("tree_id", "n", F.array_join("label", ",").alias("labels"))


# --- sinks, read back


@registered(f"WITH {_ORDERS} SELECT n::INT AS n, count(*) AS trees FROM trees WHERE n BETWEEN 16 AND 20 GROUP BY 1")
def sink_size_cells_orders(spark, d):
    """Order trees stored by size cell; the window of 18 +- 2 read back through pruned folders."""
    path = _place(spark, "by-size")
    sinks.write_trees_by_size(B.order_trees(spark, d), path, 2)
    return sinks.read_size_window(spark, path, 18, 2).groupBy("n").agg(F.count(F.lit(1)).alias("trees"))


@registered(f"WITH {_CLASSES}, {_NEAR.format(tau=1)} SELECT left_id, right_id, dist FROM near")
def sink_pairs_json_sessions(spark, d):
    """Pairs of session classes written as JSON lines and read back."""
    path = _place(spark, "pairs-json")
    holders, _ = _classes(B.session_chains(spark, d))
    sinks.write_pairs_json(L.string_join(holders, 1), path)
    return sinks.read_pairs_json(spark, path)


@registered(f"WITH {_SESSIONS}, s AS (SELECT length(s) AS len FROM sess WHERE length(s) >= 3) SELECT k::INT AS k, count(*) AS pieces, sum(CASE WHEN k < 3 THEN len // 3 ELSE len - 2 * (len // 3) END)::BIGINT AS nodes FROM s, (SELECT unnest([1, 2, 3]) AS k) GROUP BY 1")
def sink_bucketed_pieces_chains(spark, d):
    """Pieces of all chains in a table bucketed by twig, counted from the table with their sizes."""
    name = f"pieces_{uuid.uuid4().hex}"
    chains = B.session_chains(spark, d)
    sinks.write_index(piece_keys(chains, 1), name, 8)
    sizes = cut_pieces(chains, 1).select("tree_id", "k", "size")
    stored = spark.table(name).select("tree_id", "k")
    return stored.join(sizes, ["tree_id", "k"]).groupBy("k").agg(F.count(F.lit(1)).alias("pieces"), F.sum("size").alias("nodes"))


# --- measures


@registered(f"WITH {_SESSIONS}, s AS (SELECT t, length(s) AS n FROM sess WHERE length(s) >= 3), r AS (SELECT t, n, n // 3 AS least, n // 3 - greatest(1, (n + 2) // 5) AS span FROM s) SELECT t AS tree_id, n::INT AS n, least::INT AS least, (1 + CASE WHEN span > 0 THEN floor(log2(span))::INT + 1 ELSE 0 END)::INT AS tests FROM r")
def feasibility_tests_chains(spark, d):
    """How many feasibility tests the search for the largest least piece of each chain makes, and what it finds."""
    return M.cut_work(B.session_chains(spark, d), 1)


@registered(f"WITH {_SESSIONS}, s AS (SELECT t, len AS n, unnest(range(len)) AS i, string_split(s, '') AS c FROM (SELECT *, length(s) AS len FROM sess)) SELECT t AS tree_id, n::INT AS n, i::INT AS node, (n - 1 - i)::INT AS bpost, (i > 0)::INT AS inc, i::INT AS depth, (n - i)::INT AS below, c[i + 1] AS top, c[i + 2] AS left_label FROM s")
def probe_nodes_chains(spark, d):
    """Every node of every chain with what a probe needs: binary postorder, incoming kind, region and labels."""
    nodes = probe_nodes(B.session_chains(spark, d))
    return nodes.select("tree_id", "n", "node", "bpost", "inc", "depth", "below", F.substring("top", 1, 1).alias("top"), F.substring("left", 1, 1).alias("left_label"))


@registered(f"WITH {_SESSIONS}, s AS (SELECT length(s) AS n FROM sess WHERE length(s) >= 3) SELECT count(*) AS trees, 3 * count(*) AS pieces, min(n // 3)::INT AS min_size, max(n - 2 * (n // 3))::INT AS max_size, sum(n) / (3 * count(*)) AS avg_size, avg(n // 3) AS avg_least, 14.0::DOUBLE AS keys_per_tree FROM s")
def piece_stats_chains(spark, d):
    """Piece sizes and index keys a tree of all chains, cut in three."""
    return M.piece_stats(B.session_chains(spark, d), 1)


@registered()
def match_work_conversations(spark, d):
    """Match calls and node comparisons by selection."""
    trees = kept(B.conversation_trees(spark, d), "trees")
    rows = [M.match_work(trees, 2, s, w).withColumns({"select": F.lit(s), "window": F.lit(w)}) for s, w in (("label", "none"), ("two_layer", "repaired"), ("anchored", "repaired"))]
    return rows[0].unionByName(rows[1]).unionByName(rows[2])


@registered(f"""WITH t AS (SELECT conv_id, row_number() OVER (PARTITION BY conv_id ORDER BY turn, role, text) AS place, len(list_filter(string_split(replace(coalesce(text, ''), chr(10), '. '), '. '), lambda x: x <> '')) AS leaves FROM conversations),
x AS (SELECT 0 AS depth, count(DISTINCT conv_id) AS nodes FROM t UNION ALL SELECT place, count(*) FROM t GROUP BY 1 UNION ALL SELECT place + 1, sum(leaves) FROM t GROUP BY 1)
SELECT depth::INT AS depth, sum(nodes)::BIGINT AS nodes FROM x GROUP BY 1 HAVING sum(nodes) > 0""")
def depth_histogram_conversations(spark, d):
    return M.depths(B.conversation_trees(spark, d)).select(F.explode("depth").alias("depth")).groupBy("depth").agg(F.count(F.lit(1)).alias("nodes"))


# --- relational operators


@registered(f"WITH {_ORDERS} SELECT st AS status, quantile_cont(n, 0.5)::DOUBLE AS middle, quantile_cont(n, 0.9)::DOUBLE AS high FROM trees GROUP BY 1")
def percentile_tree_sizes(spark, d):
    t = B.order_trees(spark, d).select(F.col("label")[0].alias("status"), "n")
    return t.groupBy("status").agg(F.percentile("n", 0.5).alias("middle"), F.percentile("n", 0.9).alias("high"))


@registered(f"WITH {_ORDERS} SELECT pr AS priority, count(*) FILTER (st = 'F') AS f, count(*) FILTER (st = 'O') AS o, count(*) FILTER (st = 'P') AS p FROM trees GROUP BY 1")
def pivot_status_by_priority(spark, d):
    t = B.order_trees(spark, d).select(F.col("label")[0].alias("status"), F.col("label")[1].alias("priority"))
    by = t.groupBy("priority").pivot("status", ["F", "O", "P"]).agg(F.count(F.lit(1)))
    return by.select("priority", *[F.coalesce(c, F.lit(0)).alias(c.lower()) for c in ("F", "O", "P")])


@registered(f"WITH {_ORDERS}, x AS (SELECT st, pr, n FROM trees) SELECT st AS status, pr AS priority, sum(n)::BIGINT AS nodes, grouping(st, pr)::BIGINT AS level FROM x GROUP BY GROUPING SETS ((st, pr), (st), ())")
def grouping_sets_tree_sizes(spark, d):
    t = B.order_trees(spark, d).select(F.col("label")[0].alias("status"), F.col("label")[1].alias("priority"), "n")
    return spark.sql("SELECT status, priority, sum(n) AS nodes, grouping_id(status, priority) AS level FROM {t} GROUP BY GROUPING SETS ((status, priority), (status), ())", t=t)


@registered(f"WITH {_SESSIONS} SELECT t AS tree_id, array_to_string(list_sort(list_distinct(string_split(s, ''))), '') AS kinds FROM sess")
def listagg_event_kinds(spark, d):
    """The kinds of a session's events in order, by listagg over edge rows."""
    nodes = B.session_chains(spark, d).select("tree_id", F.explode("label").alias("label"))
    first = nodes.select("tree_id", F.substring("label", 1, 1).alias("kind")).distinct()
    return spark.sql("SELECT tree_id, listagg(kind, '') WITHIN GROUP (ORDER BY kind) AS kinds FROM {first} GROUP BY tree_id", first=first)


@registered(f"WITH {_CLASSES}, {_NEAR.format(tau=1)}, ends AS (SELECT left_id AS t FROM near UNION ALL SELECT right_id FROM near) SELECT cls.t AS tree_id, count(ends.t) AS degree FROM cls LEFT JOIN ends USING (t) GROUP BY 1")
def degrees_left_join(spark, d):
    """How many classes lie within one edit of each class of chains: a left outer join, so those without a neighbour count 0."""
    holders, _ = _classes(B.session_chains(spark, d))
    near = L.string_join(holders, 1)
    ends = near.select(F.col("left_id").alias("end")).unionAll(near.select(F.col("right_id").alias("end")))
    return holders.select("tree_id").join(ends, F.col("tree_id") == F.col("end"), "left").groupBy("tree_id").agg(F.count("end").alias("degree"))


@registered(f"WITH {_CLASSES}, {_NEAR.format(tau=2)}, e AS (SELECT * FROM near WHERE left_id % 2 = 0), o AS (SELECT * FROM near WHERE right_id % 2 = 0) SELECT count(*) FILTER (e.dist IS NOT NULL AND o.dist IS NOT NULL) AS both_sides, count(*) FILTER (o.dist IS NULL) AS only_left, count(*) FILTER (e.dist IS NULL) AS only_right FROM e FULL JOIN o ON e.left_id = o.left_id AND e.right_id = o.right_id")
def pairs_full_outer_join(spark, d):
    """Two overlapping pair sets side by side."""
    holders, _ = _classes(B.session_chains(spark, d))
    near = L.string_join(holders, 2)
    e = near.filter("left_id % 2 = 0").select("left_id", "right_id", F.col("dist").alias("e"))
    o = near.filter("right_id % 2 = 0").select("left_id", "right_id", F.col("dist").alias("o"))
    met = e.join(o, ["left_id", "right_id"], "full")
    return met.agg(F.count_if(F.col("e").isNotNull() & F.col("o").isNotNull()).alias("both_sides"), F.count_if(F.col("o").isNull()).alias("only_left"), F.count_if(F.col("e").isNull()).alias("only_right"))


@registered(f"WITH {_CLASSES}, {_NEAR.format(tau=2)} SELECT left_id, right_id FROM near WHERE dist <= 1")
def pairs_intersect_all(spark, d):
    """INTERSECT ALL and UNION ALL keep repeats: each pair within one edit stands twice in one set and twice in the other; half of the intersection is told."""
    holders, _ = _classes(B.session_chains(spark, d))
    one, two = (L.string_join(holders, t).select("left_id", "right_id") for t in (1, 2))
    both = one.unionAll(one).intersectAll(two.unionAll(two))
    return both.groupBy("left_id", "right_id").agg(F.count(F.lit(1)).alias("n")).filter("n = 2").select("left_id", "right_id")


@registered(f"WITH {_ORDERS} SELECT count(DISTINCT x) AS labels FROM (SELECT st AS x FROM trees UNION ALL SELECT pr FROM trees UNION ALL SELECT 'line' UNION ALL SELECT unnest(ls).f FROM trees UNION ALL SELECT unnest(ls).s FROM trees UNION ALL SELECT unnest(ls).q FROM trees)")
def label_approx_distinct_orders(spark, d):
    """A sketch of distinct labels; of so few labels it's exact."""
    return B.order_trees(spark, d).select(F.explode("label").alias("label")).agg(F.approx_count_distinct("label", 0.01).alias("labels"))


@registered(f"WITH {_ORDERS} SELECT t AS tree_id, pr AS first_child, CASE WHEN k > 0 THEN 'line' END AS second_child FROM trees")
def subtree_children_orders(spark, d):
    """The root's first two children by array functions."""
    trees = B.order_trees(spark, d)
    kids = F.filter(F.zip_with("label", "parent", lambda x, p: F.struct(x.alias("x"), p.alias("p"))), lambda s: s["p"] == 0)
    return trees.select("tree_id", F.get(kids, F.lit(0))["x"].alias("first_child"), F.get(kids, F.lit(1))["x"].alias("second_child"))


# --- general trees, which SQL can't join: the partition join against another exact method over the whole collection, pairs told by the classes of equal trees


def _difference(name: str, trees: DataFrame, tau: int, found: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: how many pairs the truth has that weren't found, and how many were found besides; distances count."""
    keys = ["left_id", "right_id", "dist"]
    both = truth.select(*keys, F.lit(1).alias("more")).unionByName(found.select(*keys, F.lit(-1).alias("more")))  # each side is worked out once
    over = both.groupBy(*keys).agg(F.sum("more").alias("more"))
    count = lambda sign: F.coalesce(F.sum(F.greatest(sign * F.col("more"), F.lit(0))), F.lit(0)).cast("long")
    return over.agg(count(1).alias("missing"), count(-1).alias("extra")).select(F.lit(name).alias("collection"), F.lit(tau).alias("tau"), "missing", "extra")


def _held(name: str, trees, tau: int, truth, **options) -> None:
    def run(spark: SparkSession, d: str) -> DataFrame:
        held, _ = _classes(trees(spark, d))
        return _difference(name, held, tau, J.partition_join(held, tau, **options), truth(held, tau))

    run.__name__ = f"partition_join_against_other_{name}"
    registered(f"SELECT '{name}' AS collection, {tau} AS tau, 0::BIGINT AS missing, 0::BIGINT AS extra")(run)


_held("binary_sessions", B.binary_session_trees, 2, L.exact_join)
_held("conversations", B.conversation_trees, 4, L.exact_join)
_held("conversations_heavy_kernel", B.conversation_trees, 3, L.string_join, kernel="heavy", prefilters=("string",))
_held("documents", B.document_trees, 2, L.string_join, collapse=True)
_held("pages", B.page_trees, 2, L.string_join, collapse=True)
_held("page_texts", lambda spark, d: B.page_trees(spark, d, "full"), 3, L.branch_join, select="anchored")
_held("orders", B.order_trees, 1, L.string_join, prefilters=("string",))
_held("parts", B.part_trees, 1, L.string_join, collapse=True)
_held("synthetic", lambda spark, d: customer_families(spark, d, 12), 3, L.exact_join, select="anchored")
_held("synthetic_region", lambda spark, d: customer_families(spark, d, 12, seed=1), 3, L.string_join, region=True, scheme="random")


@registered("SELECT 0::BIGINT AS missing, 0::BIGINT AS extra")
def incremental_against_bulk(spark, d):
    """Three batches through the store against one bulk join of the same trees."""
    from grovejoin.streaming.incremental import TreeStore

    store = TreeStore(spark, _place(spark, "trees"), 2)
    trees, _ = _classes(B.binary_session_trees(spark, d))
    for batch in range(3):
        store.add(trees.filter(F.pmod(F.xxhash64("tree_id"), F.lit(3)) == batch), batch)
    return _difference("store", trees, 2, store.pairs(), J.partition_join(trees, 2)).select("missing", "extra")


def near_duplicate_clusters(trees: DataFrame, tau: int, **options) -> DataFrame:
    """tree_id, cluster: components of the pairs within tau, through the classes of equal trees, so copies are never paired."""
    trees = kept(trees, "trees")
    classes = J.tree_classes(trees)
    near = kept(M.spanning_links(J.class_join(trees, tau, **options)), "links")
    joined = M.clusters(near).select(F.col("tree_id").alias("class"), "cluster")
    return classes.join(joined, classes["class_id"] == joined["class"], "left").select("tree_id", F.coalesce("cluster", "class_id").alias("cluster"))


@registered()
def near_duplicate_clusters_documents(spark, d):
    """Clusters of documents within two edits, all documents."""
    return near_duplicate_clusters(B.document_trees(spark, d), 2, prefilters=("string",))
