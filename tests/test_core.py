import pytest
from pyspark.sql import functions as F

from claimgraph.functions import similarity as sim
from claimgraph.operators import baselines, cluster, graph, metrics, softmatch
from claimgraph.operators.components import connected_components
from tests.example import IDEAL, wide_rows


@pytest.fixture(autouse=True)
def workers(spark):
    from claimgraph.plans.workers import reach_workers

    reach_workers(spark)


@pytest.fixture(scope="module")
def wide(spark):
    return spark.createDataFrame(wide_rows(), "block long, source int, n string, p string, a string")


@pytest.fixture(scope="module")
def wedges(spark, wide):
    asg = spark.createDataFrame([(0, r[0].lower(), r, f"c{c}" if r not in ("P1", "P2", "P3", "P4", "A1", "A2", "A3") else f"{r[0]}{c}") for r, c in IDEAL.items()], "block long, attr string, rep string, cluster string")
    return softmatch.collapse(asg, graph.asserted(wide, ("n", "p", "a"), ["block"])).where("attr = 'p'")


def test_weights_and_alpha_of_the_example(wedges):
    assert sorted((r["key_cl"], r["val_cl"], r["w"]) for r in wedges.collect()) == [("c1", "P1", 7), ("c1", "P2", 1), ("c1", "P3", 5), ("c1", "P4", 1), ("c4", "P4", 9)]
    assert softmatch.alpha(wedges).first()["alpha"] == pytest.approx(2.9142, abs=1e-3)


def test_soft_match_of_the_example(wedges):
    got = softmatch.soft_match(wedges, 0.5, 0.5).collect()
    assert sorted((r["key_cl"], r["val_cl"]) for r in got) == [("c1", "P1"), ("c1", "P3"), ("c4", "P4")]
    edges = [(r["key_cl"], r["val_cl"], float(r["w"])) for r in wedges.collect()]
    limits = {("k", "c1"): 2, ("v", "P4"): 2}
    scores = [s for _, s in softmatch.greedy(edges, 2.9142, limits)]
    assert scores == pytest.approx([3.088, 5.490, 5.530], abs=0.01)
    best, chosen = softmatch.optimum(edges, 2.9142, 0.5, 0.5)
    assert best >= scores[-1] - 1e-9


def test_score_adds_over_components(wedges):
    twice = wedges.union(wedges.select("block", "attr", F.concat(F.lit("x"), "key_cl").alias("key_cl"), F.concat(F.lit("x"), "val_cl").alias("val_cl"), "w"))
    al = softmatch.alpha(wedges)
    assert softmatch.score(twice, al).first()["score"] == pytest.approx(2 * softmatch.score(wedges, al).first()["score"])


def test_local_score_stops_at_the_first_dip(spark):
    w = spark.createDataFrame([("p", "k", f"v{i}", x) for i, x in enumerate((7, 5, 1, 1))], "attr string, key_cl string, val_cl string, w long")
    al = spark.createDataFrame([("p", 2.9142)], "attr string, alpha double")
    chosen = spark.createDataFrame([("p", "key", "k")], "attr string, side string, node string")
    assert softmatch.degrees(w, chosen, al).first()["deg"] == 2


def test_components(spark):
    edges = [(1, 2), (2, 3), (9, 8), (8, 7), (7, 1), (20, 21), (5, 5)]
    got = dict(connected_components(spark.createDataFrame(edges, "u long, v long")).collect())
    assert got == {1: 1, 2: 1, 3: 1, 7: 1, 8: 1, 9: 1, 20: 20, 21: 20}
    chain = spark.createDataFrame([(i, i + 1) for i in range(200)], "u long, v long")
    assert {r[1] for r in connected_components(chain).collect()} == {0}
    assert connected_components(chain.limit(0)).count() == 0


def test_graph_edges_count_a_source_once(wide):
    got = {(r["u"], r["v"]): r["n_src"] for r in graph.edges(wide.union(wide), ("n", "p", "a"), ["block"]).collect()}
    assert got["N1", "P3"] == 2 and got["N2", "P1"] == 4 and got["N4", "P4"] == 9


def test_null_values_are_no_claims(spark):
    w = spark.createDataFrame([(0, 1, "x", None), (0, 2, None, "y"), (0, 1, "x", None)], "block long, source int, n string, p string")
    assert graph.nodes(w, ("n", "p")).count() == 2 and graph.edges(w, ("n", "p")).count() == 0


def test_joint_clustering_in_blocks(spark, wide):
    from claimgraph.spec import AttributeSpec, Schema

    schema = Schema((AttributeSpec("n", similarity="string", cut=0.5), AttributeSpec("p", similarity="exact", rule=True), AttributeSpec("a", similarity="exact")))
    both = wide.union(wide.withColumn("block", F.lit(1).cast("long")))
    got = cluster.cluster_blocks(both, schema)
    assert got.count() == 22 and got.select("block", "attr", "rep").distinct().count() == 22
    assert cluster.cluster_blocks(both.limit(0), schema).count() == 0
    assert cluster.entities(got).where("attr = 'n'").count() >= 2


def test_jaro_winkler_values():
    assert sim.jaro_winkler_value("martha", "marhta") == pytest.approx(0.9611, abs=1e-4)
    assert sim.jaro_winkler_value("dwayne", "duane") == pytest.approx(0.84, abs=1e-2)
    assert sim.soft_tfidf_value({"a": 1.0}, {"a": 1.0}) == 1.0


def test_metrics(spark):
    mine = spark.createDataFrame([(0, "e", "n", "1"), (0, "e", "p", "x"), (0, "f", "n", "2"), (0, "f", "p", "y")], "block long, entity string, attr string, rep string")
    gold = spark.createDataFrame([(0, "e", "n", "1"), (0, "e", "p", "x"), (0, "f", "n", "2"), (0, "f", "p", "z")], "block long, entity string, attr string, rep string")
    assert tuple(metrics.matching(mine, gold).first()) == (0.5, 0.5, 0.5)
    assert metrics.matching(mine.limit(0), gold).first()["p"] is None


def test_fusion_takes_the_best_supported_value(spark):
    r = spark.createDataFrame([(0, 1, 10, 100, 5), (0, 2, 10, 100, 5), (0, 3, 10, 900, 6)], "block long, source int, n long, p long, a long")
    got = {r["attr"]: r["rep"] for r in baselines.support_fuse(r).collect()}
    assert got == {"p": "100", "a": "5"}
