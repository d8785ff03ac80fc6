import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from claimgraph.operators import cluster, kernel, native, wide
from claimgraph.spec import LISTINGS, AttributeSpec, Schema

PAGES = Schema((AttributeSpec("n", "string", cut=0.9), AttributeSpec("p", "exact", rule=True), AttributeSpec("a", "exact")))


def drawn(seed, records=60, sources=8, keys=4, values=14):
    rng = np.random.default_rng(seed)
    cells = {"block": 0, "source": rng.integers(0, sources, records)}
    for a, top in (("n", keys), ("p", values), ("a", values)):
        cells[a] = [None if a != "n" and x < 0.08 else str(int(v)) for x, v in zip(rng.random(records), rng.integers(0, top, records) * 600_000 + rng.integers(0, 2, records) * 150_000)]
    return pd.DataFrame(cells)


def edges(rows, schema, **how):
    return wide.build(rows, schema, lambda k, reps: cluster._similarity(schema.attributes[k], schema.attributes[k].similarity, reps, None), **how)


@pytest.mark.parametrize("schema", [LISTINGS, PAGES])
def test_starts_on_edges_are_those_on_arrays(schema):
    for seed in range(12):
        rows = drawn(seed, keys=1 + seed)
        (g, nodes), (e, same) = cluster.build(rows, schema), edges(rows, schema)
        assert nodes == same and (g.attr == e.attr).all() and len(e.links[0]) == (g.support.max(2) > 0).sum()
        for how in ("hungarian", "greedy", "records", "singletons", "value_clusters"):
            assert (kernel.initial(g, how) == wide.initial(e, how)).all(), (seed, how)


HOW = [
    {"penalty": "none"}, {"penalty": "strict", "missing": "skip", "phi_over": "all"}, {"phi_over": "all", "fixed": True}, {"missing": "skip"}, {},
]


def test_climbs_on_edges_end_where_those_on_arrays_end(spark):
    native.register(spark)
    rng, jobs = np.random.default_rng(7), []
    for seed in range(20):
        schema = (LISTINGS, PAGES)[seed % 2]
        rows = drawn(seed, records=16 + 2 * seed, values=9, sources=(8, 70)[seed % 3 == 0], keys=1 + seed % 5)
        extra = {"p_violate": 0.3, "weights": {s: rng.random() for s in range(70)} if seed % 4 == 1 else None}
        how = HOW[seed % len(HOW)] | {"inits": ("hungarian", "records"), "orders": 2, "shuffles": 1}
        g, nodes = cluster.build(rows, schema, **extra)
        jobs.append((kernel.joint_cluster(g, **how), wide.packed(edges(rows, schema, **extra)[0], **how), nodes))
    asked = spark.createDataFrame([(i, bytearray(code)) for i, (_, code, _) in enumerate(jobs)], "i int, code binary")
    for i, f in asked.select("i", native.climb_wide(F.col("code"))).collect():
        (cl, phi, history, _), _, nodes = jobs[i]
        assert f[0] == pytest.approx(phi), i
        assert f[2] == sum(h[1] for h in history) and f[1] == len(history) - 1, i
        assert f[5:] == cl.tolist(), i


def test_a_title_of_many_pages_is_a_block_that_fits(spark):
    """Some 5,900 values and 79 sources: a table of all pairs by source would take 22 GB."""
    n = 3000
    rows = spark.range(n).selectExpr("0L AS block", "CONCAT('h', id % 79) AS source", "'one title' AS n", "CONCAT('en/', id) AS p", "CONCAT('lead ', IF(id % 20 = 0, 0, id)) AS a")
    stats = cluster.cluster_blocks(rows, PAGES, what="stats").first()
    assert stats["n_nodes"] == 1 + n + 2851 and stats["n_edges"] == 2 * n + 2851
    found = cluster.cluster_blocks(rows, PAGES)
    assert found.count() == found.select("attr", "rep").distinct().count() == stats["n_nodes"]
    assert found.where("attr = 'p'").select("cluster").distinct().count() == n
