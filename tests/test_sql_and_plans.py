"""SQL names, the planner and the workloads on small collections."""

from pyspark.sql import functions as F

from grovejoin.functions import sql
from grovejoin.operators import baselines as L
from grovejoin.plans import planner, workloads
from grovejoin.sources import builders as B
from grovejoin.sources.synthetic import synthetic_trees

from .conftest import TINY


def test_sql_functions(spark):
    trees = B.order_trees(spark, TINY).filter("tree_id < 40")
    sql.register(spark, trees)
    same = spark.sql("SELECT max(ted(label, parent, label, parent)) AS d, max(branch_distance(label, parent, label, parent)) AS b, count(ted_within(label, parent, label, parent, 1)) AS w, count(*) AS c FROM trees").first()
    assert (same["d"], same["b"]) == (0, 0) and same["w"] == same["c"]
    nodes = spark.sql("SELECT t.tree_id, count(*) AS n FROM trees t, LATERAL tree_nodes(label, parent) GROUP BY 1").collect()
    assert {r["tree_id"]: r["n"] for r in nodes} == {r["tree_id"]: r["n"] for r in trees.collect()}
    assert spark.sql("SELECT p.* FROM trees, LATERAL tree_pieces(label, parent, 1) p").count() == 3 * trees.count()
    assert spark.sql("SELECT * FROM html_nodes('<p>x</p>')").count() == 3
    B.trees_to_nodes(trees).createOrReplaceTempView("edge_rows")
    back = spark.sql("SELECT tree_id, tree_of(node, parent, ord, label) AS t FROM edge_rows GROUP BY tree_id").collect()
    spelled = spark.sql("SELECT tree_id, bracket(label, parent) AS t, canon(label, parent) AS c FROM trees").collect()
    assert {r["tree_id"]: r["t"] for r in back} == {r["tree_id"]: r["t"] for r in spelled}
    assert len({r["c"] for r in spelled}) == len({r["t"] for r in spelled})


def test_planned_join_is_complete(spark):
    trees = synthetic_trees(spark, 60, size=25, partitions=4).cache()
    want = set(map(tuple, L.exact_join(trees, 2).collect()))
    assert set(map(tuple, planner.planned_join(trees, 2, 0.5).collect())) == want
    assert "size window" in planner.estimate(trees, 2, 0.5).explain()


def test_workloads_report(spark):
    trees = synthetic_trees(spark, 40, size=20, partitions=4).cache()
    rows = list(workloads.by_threshold(trees, "synthetic", taus=(2,)))
    assert len({r["results"] for r in rows}) == 1 and {r["method"] for r in rows} == set(workloads.METHODS)
    assert workloads.share(trees, 5).count() == 40 and workloads.share(trees, 1).count() < 40
    ablation = list(workloads.index_ablation(trees, 1))
    assert all(r["recall"] == 1.0 for r in ablation if r["window"] != "printed")
    assert trees.filter(F.col("n") > 0).count() == 40


def test_every_experiment_runs(spark):
    trees = synthetic_trees(spark, 60, size=20, partitions=4).cache()
    steps = list(workloads.by_cardinality(trees, "synthetic", tau=1))
    assert len(steps) == 15 and all(len({r["results"] for r in steps if r["percent"] == p}) == 1 for p in (20, 60, 100))
    swept = list(workloads.sensitivity(spark, 30, tau=2, parameters=("labels",)))
    assert [r["value"] for r in swept[::3]] == list(workloads.SWEEPS["labels"]) and all(len({r["results"] for r in swept if r["value"] == v}) == 1 for v in (3, 50))
    cuts = list(workloads.partitioning(trees, 2))
    assert {r["scheme"] for r in cuts} == {"balanced", "floor", "random"} and len({r["results"] for r in cuts}) == 1
    found = {r["set"]: r for r in workloads.applications(spark, TINY)}
    assert found["documents"]["pairs"] > 0 and set(found) == {"documents", "conversations", "parts", "page refreshes"} and found["page refreshes"]["extra"] == found["page refreshes"]["missing"] == 0
