"""The registered queries and, where SQL can say the same, their DuckDB texts.

Sessions give closed forms: the distance of two stars over equal roots is the string edit distance of their
leaves, that of two chains of their labels, so the joins have complete SQL oracles.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from grovejoin.functions.trees import Shape
from grovejoin.operators import baselines as L
from grovejoin.operators import join as J
from grovejoin.operators import metrics as M
from grovejoin.operators import search as S
from grovejoin.operators.index import cut_pieces, size_pairs
from grovejoin.operators.stored import kept
from grovejoin.sources import builders as B
from grovejoin.sources.synthetic import customer_families
from grovejoin.streaming.incremental import first_of_each, windowed_counts

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}

_SESSIONS = """sess AS (
  SELECT user_id * 100000 + datediff('day', DATE '1970-01-01', ts::DATE) AS t, string_agg(event_type[1], '' ORDER BY ts, event_id) AS s FROM events GROUP BY 1
)"""
_ORDERS = """lines AS (
  SELECT l_orderkey AS t, list({'f': l_returnflag, 's': l_linestatus, 'q': 'q' || floor(l_quantity / 10)::INT} ORDER BY l_linenumber, l_returnflag, l_linestatus, 'q' || floor(l_quantity / 10)::INT) AS ls FROM lineitem GROUP BY 1
), trees AS (SELECT t, o_orderstatus AS st, o_orderpriority AS pr, ls, len(ls) AS k, 2 + 4 * len(ls) AS n FROM lines JOIN orders ON o_orderkey = t)"""


def registered(sql: str | None = None):
    def put(f: Query) -> Query:
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return put


# --- collections and shapes


@registered(f"WITH {_ORDERS} SELECT count(*) AS trees, sum(n)::BIGINT AS nodes, avg(n) AS avg_n, min(n)::INT AS min_n, max(n)::INT AS max_n, (SELECT count(DISTINCT x) FROM (SELECT st AS x FROM trees UNION ALL SELECT pr FROM trees UNION ALL SELECT 'line' UNION ALL SELECT unnest(ls).f FROM trees UNION ALL SELECT unnest(ls).s FROM trees UNION ALL SELECT unnest(ls).q FROM trees)) AS labels, greatest(max(k) + 1, 3)::BIGINT AS max_fanout, sum(1 + 7 * k) / sum(n) AS avg_depth, 2.0::DOUBLE AS avg_height, 2 AS max_depth FROM trees")
def tree_stats_orders(spark, d):
    return M.collection_stats(B.order_trees(spark, d))


@registered(f"""WITH {_ORDERS}, nodes AS (SELECT t, n, unnest(range(n)) AS i FROM trees)
SELECT t AS tree_id, i::INT AS node, CASE WHEN i = 0 THEN 1 WHEN i > 1 AND (i - 2) % 4 = 0 THEN i + 1 ELSE -1 END::INT AS lc,
  CASE WHEN i = 0 THEN -1 WHEN i = 1 THEN 2 WHEN (i - 2) % 4 = 0 THEN CASE WHEN i + 4 < n THEN i + 4 ELSE -1 END WHEN (i - 2) % 4 = 3 THEN -1 ELSE i + 1 END::INT AS rs,
  CASE WHEN i = 0 THEN 0 WHEN i = 1 OR (i - 2) % 4 = 1 THEN 1 ELSE 2 END::INT AS inc FROM nodes""")
def lcrs_orders(spark, d):
    """Left child, right sibling and incoming kind of every node."""
    import pyarrow as pa

    def rows(batches):
        for batch in batches:
            out = [(t, i, s.lc[i], s.rs[i], s.inc[i]) for t, s in ((t, Shape(x, p)) for t, x, p in zip(*(c.to_pylist() for c in batch.columns), strict=True)) for i in range(s.n)]
            yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in out], pa.int64()), *(pa.array([r[c] for r in out], pa.int32()) for c in range(1, 5))], names=["tree_id", "node", "lc", "rs", "inc"])

    return B.order_trees(spark, d).select("tree_id", "label", "parent").mapInArrow(rows, "tree_id long, node int, lc int, rs int, inc int")


@registered(f"WITH {_ORDERS} SELECT t AS tree_id, st || ',' || pr || array_to_string(list_transform(ls, lambda x: ',line,' || x.f || ',' || x.s || ',' || x.q), '') AS pre FROM trees")
def preorder_strings_orders(spark, d):
    return L.traversal_sequences(B.order_trees(spark, d)).select("tree_id", F.array_join("pre", ",").alias("pre"))


@registered(f"WITH {_ORDERS} SELECT t AS tree_id, pr || array_to_string(list_transform(ls, lambda x: ',' || x.f || ',' || x.s || ',' || x.q || ',line'), '') || ',' || st AS post FROM trees")
def postorder_strings_orders(spark, d):
    return L.traversal_sequences(B.order_trees(spark, d)).select("tree_id", F.array_join("post", ",").alias("post"))


@registered(f"WITH {_ORDERS} SELECT depth, nodes FROM (SELECT 0 AS depth, count(*)::BIGINT AS nodes FROM trees UNION ALL SELECT 1, sum(1 + k)::BIGINT FROM trees UNION ALL SELECT 2, sum(3 * k)::BIGINT FROM trees)")
def depth_histogram_orders(spark, d):
    return M.depths(B.order_trees(spark, d)).select(F.explode("depth").alias("depth")).groupBy("depth").agg(F.count(F.lit(1)).alias("nodes"))


@registered(f"WITH {_ORDERS}, c AS (SELECT n, count(*) AS cnt FROM trees GROUP BY n) SELECT (sum(CASE WHEN a.n = b.n THEN a.cnt * (a.cnt - 1) // 2 ELSE a.cnt * b.cnt END))::BIGINT AS pairs_size FROM c a JOIN c b ON b.n BETWEEN a.n AND a.n + 4")
def size_window_pairs_orders(spark, d):
    return M.window_pairs(B.order_trees(spark, d), 4)


@registered(f"""WITH {_ORDERS}, twigs AS (
  SELECT t, st AS a, pr AS b, NULL AS c FROM trees UNION ALL SELECT t, pr, NULL, 'line' FROM trees
  UNION ALL SELECT t, 'line', unnest(ls).f, unnest(list_transform(range(k), lambda i: CASE WHEN i + 1 < k THEN 'line' END)) FROM trees
  UNION ALL SELECT t, unnest(ls).f, NULL, unnest(ls).s FROM trees UNION ALL SELECT t, unnest(ls).s, NULL, unnest(ls).q FROM trees UNION ALL SELECT t, unnest(ls).q, NULL, NULL FROM trees)
SELECT t AS tree_id, count(*) AS branches, count(DISTINCT coalesce(a, '-') || '|' || coalesce(b, '-') || '|' || coalesce(c, '-')) AS distinct_branches FROM twigs GROUP BY t""")
def branch_bag_rows_orders(spark, d):
    return L.branch_rows(B.order_trees(spark, d)).groupBy("tree_id").agg(F.sum("cnt").alias("branches"), F.count(F.lit(1)).alias("distinct_branches"))


# --- joins with closed forms

# All sessions are joined, short ones too. Very many are equal, so pairs are told by the classes of equal trees, with the number of tree pairs that each stands for.

_CLASSES = _SESSIONS + ", cls AS (SELECT s, length(s) AS len, min(t) AS t, count(*) AS held FROM sess GROUP BY s)"
_NEAR = "near AS (SELECT least(a.t, b.t) AS left_id, greatest(a.t, b.t) AS right_id, levenshtein(a.s, b.s)::INT AS dist, a.held * b.held AS pairs FROM cls a JOIN cls b ON a.t < b.t WHERE abs(a.len - b.len) <= {tau} AND levenshtein(a.s, b.s) <= {tau})"


def _classes(trees: DataFrame) -> tuple[DataFrame, DataFrame]:
    """The tree of smallest id of each class of equal trees, and class_id, held: how many trees are in the class. Both are read from one stored table."""
    holders = kept(J.class_holders(trees), "classes")
    return holders.drop("held"), holders.select(F.col("tree_id").alias("class_id"), "held")


#: Up to so many classes their counts, two numbers each, are sent to every task; pairs are many more and stay where they are. Beyond it both are dealt.
SENT_CLASSES = 500_000


def _told(pairs: DataFrame, left: DataFrame, right: DataFrame) -> DataFrame:
    """pairs of class representatives with the number of pairs of trees behind each."""
    a, b = (held.select(F.col("class_id").alias(f"{side}_id"), F.col("held").alias(f"{side}_held")) for held, side in ((left, "left"), (right, "right")))
    if left.count() <= SENT_CLASSES and (right is left or right.count() <= SENT_CLASSES):
        a, b = F.broadcast(a), F.broadcast(b)
    counted = pairs.join(a, "left_id").join(b, "right_id")
    return counted.select(*pairs.columns, (F.col("left_held") * F.col("right_held")).alias("pairs"))


def class_pairs_join(trees: DataFrame, tau: int, join: Callable[[DataFrame, int], DataFrame]) -> DataFrame:
    """left_id, right_id, dist, pairs: every pair of trees within tau, told by the classes of its trees. A class beside itself stands for the pairs of its copies."""
    holders, held = _classes(trees)
    copies = held.filter("held > 1").select(F.col("class_id").alias("left_id"), F.col("class_id").alias("right_id"), F.lit(0).alias("dist"), F.expr("held * (held - 1) div 2").alias("pairs"))
    return _told(join(holders, tau), held, held).unionByName(copies)


def _whole_sql(tau: int) -> str:
    return f"WITH {_CLASSES}, {_NEAR.format(tau=tau)} SELECT * FROM near UNION ALL SELECT t, t, 0, held * (held - 1) // 2 FROM cls WHERE held > 1"


#: What each join query joins, at which threshold and how.
JOINS: dict[str, tuple[Query, int, Callable[[DataFrame, int], DataFrame]]] = {}


def _join_query(name: str, trees: Query, tau: int, join: Callable[[DataFrame, int], DataFrame]) -> None:
    def run(spark: SparkSession, d: str) -> DataFrame:
        return class_pairs_join(trees(spark, d), tau, join)

    QUERIES[name], SQL[name] = run, _whole_sql(tau)
    JOINS[name] = trees, tau, join


_with = lambda **o: lambda t, tau: J.partition_join(t, tau, **o)
_join_query("exact_join_stars_t1", B.session_trees, 1, L.exact_join)
_join_query("exact_join_chains_t1", B.session_chains, 1, L.exact_join)
_join_query("string_join_stars_t2", B.session_trees, 2, L.string_join)
_join_query("branch_join_chains_t1", B.session_chains, 1, L.branch_join)
_join_query("partition_join_stars_t1", B.session_trees, 1, _with())
_join_query("partition_join_stars_t3", B.session_trees, 3, _with(prefilters=("string",)))
_join_query("partition_join_chains_t1", B.session_chains, 1, _with())
_join_query("partition_join_chains_t2", B.session_chains, 2, _with())
_join_query("partition_join_grid_layout", B.session_chains, 1, _with(layout="grid"))
_join_query("partition_join_label_keys", B.session_chains, 1, _with(select="label"))
_join_query("partition_join_position_keys", B.session_chains, 1, _with(select="position"))
_join_query("partition_join_brute", B.session_chains, 1, _with(select="brute"))
_join_query("partition_join_random_cuts", B.session_chains, 1, _with(scheme="random"))
_join_query("partition_join_floor_cuts", B.session_chains, 1, _with(scheme="floor"))
_join_query("partition_join_region", B.session_chains, 1, _with(region=True))
_join_query("partition_join_prefilters", B.session_chains, 1, _with(prefilters=("hash", "histogram", "string", "branch")))
_join_query("partition_join_left_kernel", B.session_chains, 1, _with(kernel="left"))
_join_query("partition_join_right_kernel", B.session_chains, 1, _with(kernel="right"))
_join_query("partition_join_heavy_kernel", B.session_trees, 1, _with(kernel="heavy", prefilters=("string",)))
_join_query("partition_join_hybrid_kernel", B.session_trees, 1, _with(kernel="hybrid"))
_join_query("partition_join_anchored_stars", B.session_trees, 2, _with(select="anchored", prefilters=("string",)))
_join_query("partition_join_anchored_chains", B.session_chains, 2, _with(select="anchored", layout="grid"))
_join_query("exact_join_stars_t2", B.session_trees, 2, L.exact_join)
_join_query("partition_join_chains_t3", B.session_chains, 3, _with(prefilters=("string",)))


@registered(f"""WITH {_SESSIONS}, c AS (SELECT len AS n, count(*) AS cnt, count(*) FILTER (length(s) <= 4) AS few FROM (SELECT length(s) AS len, s FROM sess) GROUP BY 1)
SELECT sum(CASE WHEN a.n = b.n THEN a.cnt * (a.cnt - 1) // 2 ELSE a.cnt * b.cnt END)::BIGINT AS pairs FROM c a JOIN c b ON b.n BETWEEN a.n AND a.n + 2 WHERE a.n <= 4""")
def small_tree_pairs_sessions(spark, d):
    slim = B.session_chains(spark, d).select("tree_id", "n")
    return J.small_trees(slim, slim, 2).agg(F.count(F.lit(1)).alias("pairs"))


def _search_sql(tau: int) -> str:
    return f"WITH {_SESSIONS} SELECT t AS tree_id, levenshtein(s, 'cvvp')::INT AS dist FROM sess WHERE levenshtein(s, 'cvvp') <= {tau}"


_ASKED = (["session", "click", "view", "view", "purchase"], [-1, 0, 0, 0, 0])


@registered(_search_sql(2))
def search_partition_session(spark, d):
    return S.tree_search(B.session_trees(spark, d), _ASKED, 2, "partition")


@registered(_search_sql(2))
def search_string_session(spark, d):
    return S.tree_search(B.session_trees(spark, d), _ASKED, 2, "string")


@registered(_search_sql(2))
def search_branch_session(spark, d):
    return S.tree_search(B.session_trees(spark, d), _ASKED, 2, "branch")


@registered(_search_sql(3) + " ORDER BY dist, tree_id LIMIT 10")
def topk_nearest_session(spark, d):
    return S.nearest(B.session_trees(spark, d), _ASKED, 10, 3, "exact")


_EQUAL = f"{_ORDERS}, keyed AS (SELECT t, st || ',' || pr || array_to_string(list_transform(ls, lambda x: ',line,' || x.f || ',' || x.s || ',' || x.q), '') AS k FROM trees)"


@registered(f"WITH {_EQUAL} SELECT a.t AS left_id, b.t AS right_id, 0 AS dist FROM keyed a JOIN keyed b ON a.k = b.k AND a.t < b.t")
def equal_trees_orders(spark, d):
    return J.partition_join(B.order_trees(spark, d), 0)


def _twins(trees: DataFrame) -> tuple[DataFrame, DataFrame]:
    keyed = trees.select("tree_id", "n", F.xxhash64("label", "parent").alias("hash"), "label", "parent")
    other = keyed.select(F.col("tree_id").alias("other"), F.col("hash").alias("h"), F.col("label").alias("l"), F.col("parent").alias("p"))
    return keyed, other


@registered(f"WITH {_EQUAL} SELECT t AS tree_id FROM keyed a WHERE EXISTS (SELECT 1 FROM keyed b WHERE a.k = b.k AND a.t <> b.t)")
def semi_trees_with_twin(spark, d):
    a, b = _twins(B.order_trees(spark, d))
    return a.join(b, (a["hash"] == b["h"]) & (a["label"] == b["l"]) & (a["parent"] == b["p"]) & (a["tree_id"] != b["other"]), "left_semi").select("tree_id")


@registered(f"WITH {_EQUAL} SELECT t AS tree_id FROM keyed a WHERE NOT EXISTS (SELECT 1 FROM keyed b WHERE a.k = b.k AND a.t <> b.t)")
def anti_trees_without_twin(spark, d):
    a, b = _twins(B.order_trees(spark, d))
    return a.join(b, (a["hash"] == b["h"]) & (a["label"] == b["l"]) & (a["parent"] == b["p"]) & (a["tree_id"] != b["other"]), "left_anti").select("tree_id")


@registered("""WITH docs AS (SELECT doc_id, list_transform(string_split(text, chr(10)), lambda x: list_filter(string_split(x, '. '), lambda y: y <> '')) AS k FROM documents WHERE text IS NOT NULL),
g AS (SELECT k, min(doc_id) AS c, count(*) AS n FROM docs GROUP BY k) SELECT doc_id AS tree_id, c AS cluster FROM docs JOIN g USING (k) WHERE n > 1""")
def duplicate_clusters_documents(spark, d):
    return M.clusters(J.equal_links(B.document_trees(spark, d)))


@registered("""WITH docs AS (SELECT doc_id, list_transform(string_split(text, chr(10)), lambda x: list_filter(string_split(x, '. '), lambda y: y <> '')) AS k FROM documents WHERE text IS NOT NULL)
SELECT doc_id AS tree_id, min(doc_id) OVER (PARTITION BY k) AS class_id FROM docs""")
def tree_classes_documents(spark, d):
    return J.tree_classes(B.document_trees(spark, d))


@registered(f"WITH {_CLASSES} SELECT sess.t AS tree_id, cls.t AS class_id FROM sess JOIN cls USING (s)")
def tree_classes_chains(spark, d):
    return J.tree_classes(B.session_chains(spark, d))


@registered(f"WITH {_SESSIONS} SELECT t AS tree_id, k::INT AS k, CASE WHEN k < 3 THEN len - k * g ELSE 0 END::INT AS root_pre, CASE WHEN k < 3 THEN g ELSE len - 2 * g END::INT AS size FROM (SELECT t, length(s) AS len, length(s) // 3 AS g FROM sess WHERE length(s) >= 3), (SELECT unnest([1, 2, 3]) AS k)")
def partition_pieces_chains(spark, d):
    """Pieces of all chains; one or two nodes can't be cut in three and have none."""
    return cut_pieces(B.session_chains(spark, d), 1).select("tree_id", "k", "root_pre", "size")


_WHOLE_STRINGS = f"WITH {_CLASSES}, {_NEAR.format(tau=2)} SELECT left_id, right_id, pairs FROM near"


@registered(_WHOLE_STRINGS)
def string_candidates_pre_sessions(spark, d):
    holders, held = _classes(B.session_trees(spark, d))
    return _told(L.string_candidates(holders, 2, ("pre",)).select("left_id", "right_id"), held, held)


@registered(_WHOLE_STRINGS)
def string_candidates_post_sessions(spark, d):
    holders, held = _classes(B.session_trees(spark, d))
    return _told(L.string_candidates(holders, 2, ("post",)).select("left_id", "right_id"), held, held)


@registered(_WHOLE_STRINGS)
def string_candidates_both_sessions(spark, d):
    holders, held = _classes(B.session_chains(spark, d))
    return _told(L.string_candidates(holders, 2).select("left_id", "right_id"), held, held)


_GRAMS = f"WITH {_CLASSES}, grams AS (SELECT t, len, held, substr(s || '.', i, 2) AS g, count(*) AS c FROM (SELECT *, unnest(range(1, len + 1)) AS i FROM cls) GROUP BY ALL)"


@registered(f"""{_GRAMS},
met AS (SELECT a.t AS x, b.t AS y, a.held * b.held AS pairs, a.len + b.len AS total, sum(least(a.c, b.c)) AS common FROM grams a JOIN grams b ON a.g = b.g AND a.t < b.t WHERE abs(a.len - b.len) <= 1 GROUP BY ALL),
apart AS (SELECT a.t AS x, b.t AS y, a.held * b.held AS pairs FROM cls a JOIN cls b ON a.t < b.t WHERE abs(a.len - b.len) <= 1 AND a.len + b.len <= 5)
SELECT x AS left_id, y AS right_id, pairs FROM met WHERE total - 2 * common <= 5 UNION SELECT x, y, pairs FROM apart""")
def branch_candidates_sessions(spark, d):
    holders, held = _classes(B.session_chains(spark, d))
    return _told(L.branch_candidates(holders, 1).select("left_id", "right_id"), held, held)


@registered(f"""{_GRAMS}
SELECT a.t AS left_id, b.t AS right_id, (a.len + b.len - 2 * sum(least(a.c, b.c)))::BIGINT AS branch_dist, a.held * b.held AS pairs FROM grams a JOIN grams b ON a.g = b.g AND a.t < b.t WHERE a.len = b.len GROUP BY a.t, b.t, a.len, b.len, a.held, b.held""")
def branch_distance_pairs_sessions(spark, d):
    holders, held = _classes(B.session_chains(spark, d))
    return _told(L.branch_distances(holders, 0), held, held)


@registered(f"""WITH {_SESSIONS}, cls AS (SELECT t % 2 AS half, s, length(s) AS len, min(t) AS t, count(*) AS held FROM sess GROUP BY ALL)
SELECT a.t AS left_id, b.t AS right_id, levenshtein(a.s, b.s)::INT AS dist, a.held * b.held AS pairs FROM cls a JOIN cls b ON a.half = 0 AND b.half = 1 WHERE abs(a.len - b.len) <= 1 AND levenshtein(a.s, b.s) <= 1""")
def rs_join_sessions_even_odd_days(spark, d):
    trees = B.session_chains(spark, d)
    (even, even_held), (odd, odd_held) = (_classes(trees.filter(F.col("tree_id") % 2 == k)) for k in (0, 1))
    return _told(J.partition_join_rs(even, odd, 1), even_held, odd_held)


#: Candidates of the partition join of chains at tau = 1, in closed form: pieces of len // 3 nodes from the deep end and the rest on top.
_CHAIN_HITS = """hit AS (SELECT DISTINCT a.t AS x, b.t AS y FROM (
    SELECT *, CASE k WHEN 1 THEN len - len // 3 WHEN 2 THEN len - 2 * (len // 3) ELSE 0 END AS start, CASE WHEN k < 3 THEN len // 3 ELSE len - 2 * (len // 3) END AS size FROM cls, (SELECT unnest([1, 2, 3]) AS k) WHERE len >= 3
  ) a, (SELECT unnest([-1, 0, 1]) AS shift) d JOIN cls b ON b.len - a.len BETWEEN 0 AND 1 AND (a.len < b.len OR a.t < b.t)
  WHERE abs(shift) <= (a.k < 3)::INT AND a.start + shift >= 0 AND (a.start = 0) = (a.start + shift = 0)
    AND a.start + shift + a.size + (a.k > 1)::INT <= b.len AND substr(a.s, a.start + 1, a.size) = substr(b.s, a.start + shift + 1, a.size)),
few AS (SELECT a.t AS x, b.t AS y FROM cls a JOIN cls b ON b.len - a.len BETWEEN 0 AND 1 AND (a.len < b.len OR a.t < b.t) WHERE a.len < 3),
partitioned AS (SELECT x, y FROM hit UNION ALL SELECT x, y FROM few)"""


@registered(f"WITH {_CLASSES}, {_CHAIN_HITS} SELECT least(x, y) AS left_id, greatest(x, y) AS right_id FROM partitioned")
def partition_candidates_chains(spark, d):
    """Pairs of class representatives that the partition join checks exactly at tau = 1, those of short chains too."""
    holders, _ = _classes(B.session_chains(spark, d))
    return J.candidates(holders, 1)


_BRANCHED = """grams AS (SELECT t, len, held, substr(s || '.', i, 2) AS g, count(*) AS c FROM (SELECT *, unnest(range(1, len + 1)) AS i FROM cls) GROUP BY ALL),
met AS (SELECT a.t AS x, b.t AS y, a.len + b.len AS total, sum(least(a.c, b.c)) AS common FROM grams a JOIN grams b ON a.g = b.g AND a.t < b.t WHERE abs(a.len - b.len) <= 1 GROUP BY ALL),
branched AS (SELECT x, y FROM met WHERE total - 2 * common <= 5 UNION SELECT a.t, b.t FROM cls a JOIN cls b ON a.t < b.t WHERE abs(a.len - b.len) <= 1 AND a.len + b.len <= 5)"""


@registered(f"""WITH {_CLASSES}, {_CHAIN_HITS}, {_BRANCHED}, m AS (SELECT count(*) AS trees FROM cls), w AS (SELECT count(*) AS c FROM cls a JOIN cls b ON a.t < b.t WHERE abs(a.len - b.len) <= 1), {_NEAR.format(tau=1)}, r AS (SELECT count(*) AS c FROM near),
by_method AS (SELECT 'string' AS method, c AS candidates FROM r UNION ALL SELECT 'exact', c FROM w UNION ALL SELECT 'branch', (SELECT count(*) FROM branched) UNION ALL SELECT 'partition', (SELECT count(*) FROM partitioned))
SELECT method, 1 AS tau, (trees * (trees - 1) // 2)::BIGINT AS pairs_all, w.c::BIGINT AS pairs_size, candidates, r.c AS results, candidates - r.c AS false_candidates, r.c / candidates AS precision FROM m, w, r, by_method""")
def funnel_by_method(spark, d):
    """The funnel of all four methods over the representatives of all classes, precision included."""
    holders, _ = _classes(B.session_chains(spark, d))
    rows = [M.funnel(m, holders, 1) for m in ("string", "exact", "branch", "partition")]
    return rows[0].unionByName(rows[1]).unionByName(rows[2]).unionByName(rows[3])


def _whole_set_sql(op: str) -> str:
    return f"WITH {_CLASSES}, {_NEAR.format(tau=2)}, one AS (SELECT left_id, right_id, pairs FROM near WHERE dist <= 1), two AS (SELECT left_id, right_id, pairs FROM near) {op}"


def _whole_sets(spark: SparkSession, d: str, combine: Callable[[DataFrame, DataFrame], DataFrame]) -> DataFrame:
    holders, held = _classes(B.session_chains(spark, d))
    return _told(combine(*(L.string_candidates(holders, t).select("left_id", "right_id") for t in (1, 2))), held, held)


@registered(_whole_set_sql("SELECT * FROM one UNION SELECT * FROM two"))
def pairs_union(spark, d):
    return _whole_sets(spark, d, lambda one, two: one.union(two).distinct())


@registered(_whole_set_sql("SELECT * FROM one INTERSECT SELECT * FROM two"))
def pairs_intersect(spark, d):
    return _whole_sets(spark, d, lambda one, two: one.intersect(two))


@registered(_whole_set_sql("SELECT * FROM two EXCEPT SELECT * FROM one"))
def pairs_except(spark, d):
    return _whole_sets(spark, d, lambda one, two: two.exceptAll(one))


# --- relational operators around trees


@registered(f"WITH {_ORDERS}, x AS (SELECT st AS label FROM trees UNION ALL SELECT pr FROM trees UNION ALL SELECT 'line' FROM trees, unnest(range(k)) UNION ALL SELECT unnest(ls).f FROM trees UNION ALL SELECT unnest(ls).s FROM trees UNION ALL SELECT unnest(ls).q FROM trees) SELECT label, count(*) AS nodes FROM x GROUP BY label ORDER BY nodes DESC, label LIMIT 5")
def label_topk(spark, d):
    labels = B.order_trees(spark, d).select(F.explode("label").alias("label"))
    return labels.groupBy("label").agg(F.count(F.lit(1)).alias("nodes")).orderBy(F.desc("nodes"), "label").limit(5)


@registered("""SELECT o.o_orderkey, e.event_id FROM (SELECT o_orderkey, o_custkey, o_orderdate FROM orders) o LEFT JOIN LATERAL (SELECT max({'ts': ts, 'event_id': event_id}).event_id AS event_id FROM events WHERE user_id = o.o_custkey AND ts <= o.o_orderdate) e ON TRUE""")
def asof_event_before_order(spark, d):
    """The customer's last event at or before each order's date: one union, one window, no range join."""
    orders = B._table(spark, d, "orders").select(F.col("o_custkey").alias("who"), F.col("o_orderdate").alias("ts"), F.lit(None).cast("long").alias("event_id"), "o_orderkey")
    events = B._table(spark, d, "events").select(F.col("user_id").cast("long").alias("who"), "ts", F.col("event_id").cast("long"), F.lit(None).cast("long").alias("o_orderkey"))
    line = Window.partitionBy("who").orderBy("ts", F.col("o_orderkey").isNotNull(), "event_id").rowsBetween(Window.unboundedPreceding, 0)
    both = orders.unionByName(events).withColumn("last", F.last("event_id", ignorenulls=True).over(line))
    return both.filter("o_orderkey is not null").select("o_orderkey", F.col("last").alias("event_id"))


@registered(f"WITH {_ORDERS}, z AS (SELECT DISTINCT n FROM trees) SELECT a.n::INT AS n, count(*) AS partners FROM z a JOIN z b ON b.n BETWEEN a.n AND a.n + 8 GROUP BY 1")
def band_join_sizes(spark, d):
    sizes = B.order_trees(spark, d).select(F.col("n").cast("long").alias("tree_id"), "n").distinct()
    got = size_pairs(sizes, sizes, 8, both_ways=True).filter("large_n >= small_n")
    return got.groupBy(F.col("small_n").alias("n")).agg(F.count(F.lit(1)).alias("partners"))


@registered(f"WITH {_ORDERS} SELECT st AS status, pr AS priority, count(*) AS trees, sum(n)::BIGINT AS nodes FROM trees GROUP BY ROLLUP (st, pr)")
def rollup_tree_sizes(spark, d):
    t = B.order_trees(spark, d).select(F.col("label")[0].alias("status"), F.col("label")[1].alias("priority"), "n")
    return t.rollup("status", "priority").agg(F.count(F.lit(1)).alias("trees"), F.sum("n").alias("nodes"))


@registered(f"WITH {_ORDERS} SELECT st AS status, pr AS priority, count(*) AS trees FROM trees GROUP BY CUBE (st, pr)")
def cube_tree_counts(spark, d):
    t = B.order_trees(spark, d).select(F.col("label")[0].alias("status"), F.col("label")[1].alias("priority"))
    return t.cube("status", "priority").agg(F.count(F.lit(1)).alias("trees"))


@registered(f"WITH {_ORDERS}, r AS (SELECT t, st, n, row_number() OVER (PARTITION BY st ORDER BY n DESC, t) AS place, dense_rank() OVER (PARTITION BY st ORDER BY n DESC) AS level FROM trees) SELECT t AS tree_id, st AS status, place::INT AS place, level::INT AS level FROM r WHERE place <= 20")
def window_rank_trees(spark, d):
    t = B.order_trees(spark, d).select("tree_id", F.col("label")[0].alias("status"), "n")
    w = Window.partitionBy("status").orderBy(F.desc("n"), "tree_id")
    return t.select("tree_id", "status", F.row_number().over(w).alias("place"), F.dense_rank().over(Window.partitionBy("status").orderBy(F.desc("n"))).alias("level")).filter("place <= 20")


@registered(f"WITH {_ORDERS} SELECT t AS tree_id, sum(n) OVER (PARTITION BY o_custkey ORDER BY t ROWS UNBOUNDED PRECEDING)::BIGINT AS running FROM trees JOIN orders ON o_orderkey = t")
def running_sizes(spark, d):
    who = B._table(spark, d, "orders").select("o_orderkey", "o_custkey")
    t = B.order_trees(spark, d).join(who, F.col("tree_id") == F.col("o_orderkey"))
    w = Window.partitionBy("o_custkey").orderBy("tree_id").rowsBetween(Window.unboundedPreceding, 0)
    return t.select("tree_id", F.sum("n").over(w).alias("running"))


@registered("SELECT event_id AS tree_id, 3 AS n, 'props,k,' || json_extract_string(props, '$.k') AS labels FROM events")
def json_props_trees(spark, d):
    return B.props_trees(spark, d).select("tree_id", "n", F.array_join("label", ",").alias("labels"))


@registered("""WITH e AS (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 12 HOUR THEN 0 ELSE 1 END AS fresh FROM events),
g AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM e),
s AS (SELECT user_id, k, count(*) AS c FROM g GROUP BY ALL) SELECT (c + 1)::INT AS n, count(*) AS trees FROM s GROUP BY 1""")
def session_window_trees(spark, d):
    from grovejoin.streaming.incremental import session_trees_from_events

    return session_trees_from_events(B._table(spark, d, "events"), "12 hours").groupBy("n").agg(F.count(F.lit(1)).alias("trees"))


@registered("SELECT date_trunc('day', ts)::TIMESTAMP AS start, event_type, count(*) AS events FROM events GROUP BY ALL")
def tumbling_event_counts(spark, d):
    return windowed_counts(B._table(spark, d, "events"))


@registered("SELECT (date_trunc('day', ts) - k * INTERVAL 1 DAY)::TIMESTAMP AS start, event_type, count(*) AS events FROM events, (SELECT unnest([0, 1]) AS k) GROUP BY ALL")
def sliding_event_counts(spark, d):
    return windowed_counts(B._table(spark, d, "events"), "2 days", "1 day")


@registered("SELECT count(*) AS events, min(event_id) AS least FROM (SELECT DISTINCT event_id FROM events)")
def deduplicated_events(spark, d):
    twice = B._table(spark, d, "events")
    return first_of_each(twice.unionByName(twice)).agg(F.count(F.lit(1)).alias("events"), F.min("event_id").alias("least"))


# --- general trees: compared with brute force in the tests


@registered()
def partition_join_documents_t2(spark, d):
    """A row per document: its class of equal trees, and how many documents lie within two edits of it, copies included. No pair of copies is spelled out."""
    trees = kept(B.document_trees(spark, d), "trees")
    holders, held = _classes(trees)
    near = kept(J.partition_join(holders, 2, prefilters=("string",)), "pairs")
    ends = near.select(F.col("left_id").alias("class_id"), F.col("right_id").alias("other")).unionByName(near.select(F.col("right_id").alias("class_id"), F.col("left_id").alias("other")))
    theirs = held.select(F.col("class_id").alias("other"), F.col("held").alias("more"))
    beyond = ends.join(theirs, "other").groupBy("class_id").agg(F.sum("more").alias("beyond"))
    links = held.join(beyond, "class_id", "left").select("class_id", (F.col("held") - 1 + F.coalesce("beyond", F.lit(0))).alias("links"))
    return J.tree_classes(trees).join(links, "class_id").select("tree_id", "class_id", "links")


@registered()
def html_dom_nodes(spark, d):
    return B.trees_to_nodes(B.page_trees(spark, d, "full")).groupBy("label").agg(F.count(F.lit(1)).alias("nodes"), F.max("ord").alias("widest"))


@registered()
def random_vs_balanced_pieces(spark, d):
    trees = B.conversation_trees(spark, d)
    rows = [M.piece_stats(trees, 2, s).withColumn("scheme", F.lit(s)) for s in ("balanced", "floor", "random")]
    return rows[0].unionByName(rows[1]).unionByName(rows[2])


@registered()
def index_funnel_conversations(spark, d):
    trees = kept(B.conversation_trees(spark, d), "trees")
    rows = [M.index_funnel(trees, 2, select=s, window=w).withColumns({"select": F.lit(s), "window": F.lit(w)}) for s, w in (("label", "none"), ("two_layer", "repaired"), ("two_layer", "printed"))]
    return rows[0].unionByName(rows[1]).unionByName(rows[2])


@registered("SELECT * FROM (VALUES ('repaired', 1.0::DOUBLE)) AS t(win, recall)")
def decayed_family_recall(spark, d):
    """Recall of the partition join against the exact join on decayed families of all nations' customers."""
    trees = kept(customer_families(spark, d, 4), "families")
    return M.recall(J.partition_join(trees, 3), L.exact_join(trees, 3)).select(F.lit("repaired").alias("win"), "recall")


def entry(spark: SparkSession, d: str) -> DataFrame:
    """The flagship: the partition join of all order trees at two edits."""
    return J.partition_join(B.order_trees(spark, d), 2, select="anchored", layout="grid", prefilters=("string",), collapse=True)
