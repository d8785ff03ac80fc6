import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from claimgraph import catalogue
from claimgraph.operators import baselines, blocks, components, distance, graph, metrics
from claimgraph.sources import claims

SF = "/root/testdata/sf0.001"
ATTRS = ("n", "p", "a")


@pytest.fixture(scope="module")
def records(spark):
    """Missing values, values of several owners and of none, repeated records, and a block of one cluster."""
    rng = random.Random(3)
    value = lambda scale: rng.choice([None, *range(0, 4 * scale, scale)])
    rows = [(b, rng.randrange(3), rng.randrange(5), value(300_000), value(7), value(100_000), rng.randrange(3), rng.randrange(3), rng.randrange(3)) for b in range(12) for _ in range(12)]
    rows += [*rows[:9], (99, 1, 1, 5, 5, 5, 0, 0, 0)]
    return spark.createDataFrame(rows, "block long, entity long, source long, n long, p long, a long, n_kind int, p_kind int, a_kind int").cache()


@pytest.mark.parametrize("penalty", ["none", "strict", "relaxed"])
def test_blocks_in_arrays_give_what_joins_give(records, penalty):
    a = metrics.gold_assignment(records).cache()
    d = distance.cluster_distances(a, graph.asserted(records, ATTRS, ["block"]), graph.to_long(records, ATTRS, ["block", "source"]), distance.similarity_pairs(a), penalty).cache()
    owned = metrics.gold_owners(records)
    found = blocks.distances(owned.repartition(7), penalty=penalty)
    cells = lambda f: {(r["block"], r["ci"], r["cj"]): pytest.approx((r["d_s"], r["d_a"], r["d"])) for r in f.collect()}
    assert {k: (v[0], v[1], v[2]) for k, v in ((tuple(r[:3]), r[3:]) for r in found.collect())} == cells(d)
    for what, plain in (("phi", distance.db_index(a, d)), ("dunn", distance.dunn_index(d)), ("silhouette", distance.silhouette(d))):
        one = {r[0]: r[1] for r in blocks.distances(owned, penalty=penalty, what=what).collect()}
        assert one == {r[0]: r[1] if r[1] is None else pytest.approx(r[1]) for r in plain.collect()}


@pytest.mark.parametrize("name", ["inter_distance", "db_index", "db_index_relaxed", "silhouette"])
def test_distances_take_one_shuffle_of_the_records(spark, name):
    plan = catalogue.QUERIES[name](spark, SF)._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("Repartition") == 2 and plan.count("Join") == 1 and "claimgraph" not in plan  # entities, records; sources


def test_draws_of_listings_are_not_repeated(spark):
    plan = claims.listings(spark, SF).select(F.sum("n"), F.sum("p"), F.sum("a"), F.sum("p_kind"))._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("md5") <= 15


def _records(spark):
    rng = random.Random(3)
    rows = [(b, 100 * b + i, rng.randrange(5), rng.choice([None, 10, 400_000, 900_000, 5_000_000]), rng.choice([None, 1, 2]), rng.choice([None, 7, 300_000, 8_000_000])) for b in range(12) for i in range(rng.choice([1, 2, 9, 40]))]
    return spark.createDataFrame(rows, "block long, rec_id long, source long, n long, p long, a long").repartition(3)


def test_records_are_linked_without_rounds_of_joins(spark, monkeypatch):
    r = _records(spark)
    found = components.connected_components(baselines.linked_pairs(r).select(F.col("rec_a").alias("u"), F.col("rec_b").alias("v")))
    least = dict(found.collect())
    want = {x["rec_id"]: least.get(x["rec_id"], x["rec_id"]) for x in r.collect()}
    monkeypatch.setattr(components, "materialize", None)
    assert {x["rec_id"]: x["entity"] for x in blocks.link(r).collect()} == want
    cells = {(want[x["rec_id"]], x["source"], c, str(x[c])) for x in r.collect() for c in "npa" if x[c] is not None}
    assert {(x["entity"], x["source"], x["attr"], x["rep"]) for x in baselines.threshold_link(r).collect()} == cells


def test_large_blocks_are_linked_record_by_record():
    x = np.random.default_rng(1).permutation(np.arange(300) * 200_000.0)
    x[::7], rec = np.nan, np.arange(300)[::-1].copy()
    how = {"exact": [False, True], "link": 0.85, "extent": 1e7, "cut": 0.95}
    values = [x, np.where(x > 3e7, 1.0, 2.0)]
    whole = blocks._components(rec, values, **how)
    assert len(set(whole)) < 300 and (whole == blocks._components(rec, values, whole=4, **how)).all()


def test_fused_entities_without_rounds_of_joins(spark, monkeypatch):
    fused = baselines.support_fuse(_records(spark)).cache()
    key, value = F.xxhash64("block", F.lit("key"), "key"), F.xxhash64("block", "attr", "rep")
    least = dict(components.connected_components(fused.select(key.alias("u"), value.alias("v"))).collect())
    want = {(least[x["u"]], x["rep"]) for x in fused.select(key.alias("u"), "rep").collect()}
    monkeypatch.setattr(components, "materialize", None)
    got = baselines.fuse_entities(fused)
    assert {(x["entity"], x["rep"]) for x in got.where("attr <> 'n'").collect()} == want


def test_measures_of_pairs_are_those_of_joins(spark):
    mine = spark.createDataFrame([(1, 1, "n", "x"), (1, 1, "p", "y"), (1, 2, "n", "x"), (1, 2, "p", "y"), (2, 1, "n", "x"), (2, 1, "a", "x"), (2, 3, "n", "z")], "block long, entity long, attr string, rep string")
    gold = spark.createDataFrame([(1, 9, "n", "x"), (1, 9, "p", "y"), (1, 9, "p", "z"), (2, 1, "n", "z"), (2, 1, "a", "x"), (3, 1, "a", "x")], mine.schema)
    for left, right in ((mine, gold), (gold, mine), (mine, gold.limit(0)), (mine.limit(0), gold)):
        got = {x["measure"]: (x["p"], x["r"], x["f"]) for x in metrics.matchings(left, right).collect()}
        assert got == {f"n-{a}": tuple(metrics.matching(left, right, "n", a).first()) for a in "pa"}


def test_records_are_linked_once_for_both_methods(spark, monkeypatch):
    calls, link = [], baselines.threshold_link
    monkeypatch.setattr(baselines, "threshold_link", lambda *a, **k: calls.append(1) or link(*a, **k))
    got = {x["variant"]: x for x in catalogue.metrics_average(spark, SF).collect()}
    assert len(calls) == 1 and set(got) == {"linkage", "vote"} and got["linkage"]["gain"] == 0 and got["vote"]["runs"] == 2
