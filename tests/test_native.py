import numpy as np
import pytest
from pyspark.sql import functions as F

from claimgraph.operators import cluster, kernel, native
from claimgraph.sources import claims
from claimgraph.spec import LISTINGS

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def records(spark):
    return claims.listings(spark, SF).where("block < 3").cache()


def test_the_jvm_gives_every_move_its_objective(spark, records):
    native.register(spark)
    rng, jobs = np.random.default_rng(1), []
    for block, rows in records.toPandas().groupby("block"):
        g, nodes = cluster.build(rows, LISTINGS, p_violate=0.3, weights={s: rng.random() for s in range(20)} if block else None)
        for penalty, missing, over, fixed in [("none", "literal", "key", False), ("strict", "skip", "all", False), ("relaxed", "literal", "all", True), ("relaxed", "skip", "key", False)]:
            for start in (kernel.initial(g), rng.integers(0, 8, len(nodes)), np.zeros(len(nodes), int)):
                how = {"penalty": penalty, "missing": missing, "phi_over": over, "fixed": fixed}
                jobs.append((kernel.Climb(g, start, **how), native.packed(g, table=start, **how)))
    asked = spark.createDataFrame([(i, bytearray(code)) for i, (_, code) in enumerate(jobs)], "i int, code binary")
    for i, f in asked.select("i", native.climb(F.col("code"))).collect():
        climb = jobs[i][0]
        n = len(climb.cl)
        assert f[0] == pytest.approx(climb.phi)
        for a in range(3):
            nodes = np.flatnonzero(climb.g.attr == a)
            np.testing.assert_allclose(np.array(f[1:]).reshape(n, n + 1)[nodes, : climb.c], climb.moves(nodes), atol=1e-11)


@pytest.mark.parametrize("penalty", ["strict", "relaxed"])
def test_climbs_end_where_the_arrays_end(records, penalty):
    found = {(r["block"], r["attr"], r["rep"]): r["cluster"] for r in cluster.cluster_blocks(records, LISTINGS, penalty=penalty).collect()}
    stats = {r["block"]: r for r in cluster.cluster_blocks(records, LISTINGS, penalty=penalty, what="stats").collect()}
    for block, rows in records.toPandas().groupby("block"):
        g, nodes = cluster.build(rows, LISTINGS)
        cl, phi, history, _ = kernel.joint_cluster(g, penalty=penalty)
        assert stats[block]["phi"] == pytest.approx(phi) and stats[block]["moves"] == sum(h[1] for h in history)
        assert [found[block, *x] for x in nodes] == [f"{block}:{c}" for c in cl]


def test_what_does_not_suit_a_long_climbs_in_arrays(spark):
    wide = spark.range(70).selectExpr("0L AS block", "id AS source", "id % 3 * 4000000 AS n", "id % 3 AS p", "id % 4 * 3000000 AS a")
    g, nodes = cluster.build(wide.toPandas(), LISTINGS)
    assert not native.suits(g)
    found = {(r["attr"], r["rep"]): r["cluster"] for r in cluster.cluster_blocks(wide, LISTINGS).collect()}
    assert [found[x] for x in nodes] == [f"0:{c}" for c in kernel.joint_cluster(g)[0]]


def test_blocks_are_dealt_over_the_cores_whatever_their_bytes(spark, records):
    parts = cluster.cluster_blocks(records, LISTINGS).rdd.getNumPartitions()
    assert parts >= 2 * spark.sparkContext.defaultParallelism
