"""Whole methods against plain references, enumeration and the truth of generated records."""

import random
from collections import defaultdict
from itertools import combinations

import numpy as np
import pytest
from pyspark.sql import functions as F

from claimgraph import workloads
from claimgraph.functions import similarity as sim
from claimgraph.operators import blocking, cluster, graph, metrics, softmatch
from claimgraph.operators.kernel import Climb, Graph, joint_cluster
from claimgraph.sources import claims
from claimgraph.spec import LISTINGS, SOFT, TEXT, AttributeSpec, Constraint, Schema
from tests.example import IDEAL, NODES, graph as example

SF = "/root/testdata/sf0.001"


@pytest.fixture(autouse=True)
def workers(spark):
    from claimgraph.plans.workers import reach_workers

    reach_workers(spark)


@pytest.fixture(scope="module")
def listings(spark):
    return claims.listings(spark, SF).where("block < 6").cache()


@pytest.fixture(scope="module")
def text(spark):
    return claims.text_listings(spark, SF).where("entity < 48").cache()


def test_blocks_are_clustered_as_the_kernel_does_alone(listings):
    records = listings.toPandas()
    got = defaultdict(dict)
    for r in cluster.cluster_blocks(listings.repartition(5), LISTINGS, penalty="strict").collect():
        got[r["block"]][r["attr"], r["rep"]] = r["cluster"]
    for block, rows in records.groupby("block"):
        g, nodes = cluster.build(rows, LISTINGS)
        cl = joint_cluster(g, penalty="strict")[0]
        mine, want = [got[block][n] for n in nodes], cl.tolist()
        assert len(set(zip(mine, want))) == len(set(mine)) == len(set(want))


def _partitions(n, most):
    def grow(labels):
        if len(labels) == n:
            yield labels
            return
        for x in range(min(max(labels, default=-1) + 2, most)):
            yield from grow([*labels, x])

    return grow([])


def test_climbing_reaches_the_optimum_of_small_blocks():
    rng, hits = np.random.default_rng(4), 0
    for _ in range(12):
        attr = np.array([0, 0, 1, 1, 2, 2])
        provided = (rng.random((6, 5)) < 0.6).astype(float)
        support = np.zeros((6, 6, 5))
        for i, j in combinations(range(6), 2):
            if attr[i] != attr[j]:
                support[i, j] = support[j, i] = provided[i] * provided[j] * (rng.random(5) < 0.6)
        g = Graph(attr, np.eye(6), provided, support, [(0, 1), (0, 2), (1, 2)], np.ones(5), np.full(5, 0.2), frozenset({0, 1, 2}))
        best = min(Climb(g, np.array(p)).phi for p in _partitions(6, 6) if all(p[a] != p[a + 1] for a in (0, 2, 4)))
        _, phi, history, _ = joint_cluster(g, shuffles=2)
        assert phi >= best - 1e-9 and all(a[0] >= b[0] - 1e-12 for a, b in zip(history, history[1:]))
        hits += phi <= best + 1e-9
    assert hits >= 9, hits


@pytest.mark.parametrize("how", [{"shuffles": 3}, {"inits": ("records",)}, {"inits": ("value_clusters",)}, {"inits": ("singletons",)}])
def test_other_starts_and_orders_are_clusterings(how):
    cl, phi, history, _ = joint_cluster(example(), **how)
    assert len(cl) == len(NODES) and np.isfinite(phi) and phi <= history[0][0] + 1e-12


@pytest.mark.parametrize("objective", ["dunn", "silhouette"])
def test_other_objectives_improve(objective):
    cl, phi, history, _ = joint_cluster(example(), inits=("hungarian",), orders=1, most=3, objective=objective)
    assert phi < history[0][0] and Climb(example(), cl, objective=objective).phi == pytest.approx(phi)


def test_the_printed_index_of_the_example_is_not_reproduced():
    """The text prints .24 for the ideal clustering; every reading of the conventions that is offered gives another value."""
    ideal = np.array([IDEAL[n] for n in NODES])
    got = {(m, o, p): round(float(Climb(example(), ideal, missing=m, phi_over=o, penalty=p).phi), 3) for m in ("literal", "skip") for o in ("key", "all") for p in ("none", "relaxed")}
    assert got["skip", "all", "none"] == 0.164 and got["literal", "all", "relaxed"] == 0.879 and got["literal", "key", "relaxed"] == 0.758
    assert all(abs(x - 0.24) > 0.005 for x in got.values())


def test_source_weights_count(listings):
    whole = cluster.cluster_blocks(listings, LISTINGS, penalty="strict")
    same = cluster.cluster_blocks(listings, LISTINGS, penalty="strict", weights={s: 2.0 for s in range(20)})
    assert sorted(map(tuple, whole.collect())) == sorted(map(tuple, same.collect()))
    w = {r["source"]: r["weight"] for r in graph.source_weights(listings, "n", ("p", "a"), "vote_accuracy", by=("block",)).collect()}
    assert len(w) == 20 and all(0.3 < x <= 1 for x in w.values())
    table = graph.source_weights(listings, "n", (), "table", listings.select("source").distinct().where("source < 3").withColumn("weight", F.lit(0.5)))
    assert sorted(r["weight"] for r in table.collect()) == [0.5] * 3 + [1.0] * 17


def test_chances_are_estimated_and_settle(listings):
    found, chances = cluster.iterate_p(listings, LISTINGS, "p")
    assert set(chances) == set(range(20)) and all(0 <= p <= 1 for p in chances.values())
    assert found.count() == graph.nodes(listings, ("n", "p", "a"), ["block"]).count()


def _soft_reference(edges, p_multi, p_shared):
    """Both phases, plainly, on the whole graph of one attribute."""
    side = {0: defaultdict(list), 1: defaultdict(list)}
    for e in edges:
        side[0][e[0]].append((-e[2], e[1]))
        side[1][e[1]].append((-e[2], e[0]))
    alpha = sum(np.mean([np.std([-w for w, _ in v], ddof=1) if len(v) > 1 else 0.0 for v in side[s].values()]) for s in (0, 1))
    deg = {}
    for s, p in ((0, p_multi), (1, p_shared)):
        ls2 = {}
        for node, v in side[s].items():
            w = [-x for x, _ in sorted(v)] + [0]
            ls2[node] = (w[0] + w[1]) / (w[0] - w[1] + max(alpha, 1e-9))
        for node in sorted(ls2, key=lambda x: (-ls2[x], x))[: int(p * len(ls2))]:
            w = [-x for x, _ in sorted(side[s][node])]
            local = [sum(w[:t]) / (w[0] - w[t - 1] + max(alpha, 1e-9)) for t in range(1, len(w) + 1)]
            t = min(2, len(w))
            while t < len(w) and local[t] > local[t - 1]:
                t += 1
            deg["kv"[s], node] = t
    return {edges[i][:2] for i, _ in softmatch.greedy(edges, max(alpha, 1e-9), deg)}


@pytest.mark.parametrize("rate", [0.0, 0.3, 1.0])
def test_soft_matching_against_a_plain_reference(spark, rate):
    rng = random.Random(7)
    edges = sorted({(f"k{rng.randrange(12)}", f"v{rng.randrange(14)}"): float(rng.randint(1, 12)) for _ in range(45)}.items())
    edges = [(k, v, w) for (k, v), w in edges]
    got = softmatch.soft_match(spark.createDataFrame([("p", *e) for e in edges], "attr string, key_cl string, val_cl string, w double"), rate, rate)
    assert {(r["key_cl"], r["val_cl"]) for r in got.collect()} == _soft_reference(edges, rate, rate)


def test_each_attribute_has_its_own_rates(spark, listings):
    hard = Schema((LISTINGS.attributes[0], LISTINGS.attributes[1], AttributeSpec("a")))
    spelt = Schema((LISTINGS.attributes[0], AttributeSpec("p", "exact", rule=True), AttributeSpec("a", multi_value_reps=True)))
    assert [a.rates for a in LISTINGS.attributes] == [None, (0.3, 0.3), (0.3, 0.3)] and [a.rates for a in spelt.attributes] == [None, None, (SOFT.p_multi, SOFT.p_shared)]
    found = cluster.cluster_blocks(listings, LISTINGS, penalty="strict").cache()
    links = graph.asserted(listings, LISTINGS.names, ["block"])
    one, two = cluster.soften(found, links, hard), cluster.soften(found, links, spelt)
    clustered = {tuple(r) for r in found.where("attr = 'a'").select("cluster", "rep").collect()}
    for r in one.where("attr = 'a'").collect():
        assert r["entity"] == r["value"] and {(r["value"], x) for x in r["reps"]} <= clustered
    assert two.where("attr = 'p' and entity <> value").count() == 0 and two.where("attr = 'a'").count() > 0
    wedges = spark.createDataFrame([(a, "key", f"k{i}", float(i)) for a in "xy" for i in range(10)], "attr string, side string, node string, ls2 double")
    assert softmatch.candidates(wedges, {"x": 0.5}, 0.0).groupBy("attr").count().collect()[0].asDict() == {"attr": "x", "count": 5}
    assert Constraint().soft is False


def test_partition_from_raw_text(spark, text):
    """Candidates against all pairs that share a key's two parts, blocks against their closure."""
    reps = blocking.text_reps(text).cache()
    rows = {r["rec_id"]: r for r in reps.collect()}
    got = {(r["rec_a"], r["rec_b"]) for r in blocking.text_candidates(reps).collect()}
    digits = lambda p: "".join(c for c in p or "" if c.isdigit())
    for a, b in combinations(sorted(rows), 2):
        x, y = rows[a], rows[b]
        name = bool(x["n"] and y["n"]) and sim.jaro_winkler_value(x["n"], y["n"]) >= 0.9
        phone = digits(x["p"]) != "" and digits(x["p"]) == digits(y["p"])
        address = bool(x["a"] and y["a"]) and x["a"].split()[0] == y["a"].split()[0] and sim.jaro_winkler_value(x["a"], y["a"]) >= 0.9
        if (a, b) in got:
            assert name + phone + address >= 2
        elif phone and address or (name and (phone or address) and x["n"].split()[0] == y["n"].split()[0]):
            raise AssertionError((x, y))
    blocks = {r["rec_id"]: r["block"] for r in blocking.text_blocks(text).collect()}
    assert len(blocks) == text.count() and all(blocks[a] == blocks[b] for a, b in got)


def test_methods_keep_their_order_on_raw_text(spark, monkeypatch, text):
    """From raw records, joint clustering with soft matching is ahead of linkage, as published."""
    monkeypatch.setattr(claims, "text_listings", lambda *_: text)
    f = {(r["variant"], r["measure"]): r["f"] for r in workloads.text_accuracy(spark, SF).collect()}
    for task in ("n-p matching", "n-a matching"):
        assert f["soft matching", task] > f["threshold linkage", task] > f["support fusion", task] - 0.05
    assert f["joint clustering", "n clustering"] > f["threshold linkage", "n clustering"]


def test_text_similarities_of_a_block():
    spec = {a.name: a for a in TEXT.attributes}
    assert cluster._similarity(spec["p"], "phone", ["(201) 555-1", "201-555-1", "201-555-2"]).tolist() == [[1, 1, 0], [1, 1, 0], [0, 0, 1]]
    s = cluster._similarity(spec["a"], "address", ["12 oak st", "12 oak street", "13 oak st"], {"12": 5.0, "13": 5.0, "oak": 4.0, "st": 0.2, "street": 0.3})
    assert s[0, 1] > 0.9 and s[0, 2] == 0
    assert sim.levenshtein_value("kitten", "sitting") == pytest.approx(1 - 3 / 7) and sim.levenshtein_value("", "") == 1
    with pytest.raises(ValueError):
        cluster._similarity(spec["a"], "sound", ["x"])


def test_word_weights_travel_with_the_values(spark):
    r = spark.createDataFrame([("a b",), ("a c",), ("a b",), (None,), ("",)], "n string")
    got = {x["n"]: x["n_w"] for x in cluster.word_weights(r, ("n",)).collect()}
    assert got["a b"] == pytest.approx({"a": np.log1p(3 / 2), "b": np.log1p(3 / 1)}) and got[None] is None


def test_nearest_against_brute_force(spark):
    rng = np.random.default_rng(9)
    v = [rng.normal(size=6).round(2).tolist() for _ in range(80)] + [[0.0] * 6, None, [1.0, 2.0]]
    v += v[:3]
    rows = spark.createDataFrame(list(enumerate(v)), "id long, embedding array<double>").repartition(4)
    got = defaultdict(list)
    for r in sim.nearest(rows, rows.where("id % 10 = 0 or id > 79"), 5, block=3).collect():
        got[r["a"]].append((-r["sim"], r["b"]))
    for a in [*range(0, 80, 10), 83, 84, 85]:
        x = np.array(v[a])
        want = sorted((-round(float(x @ y / np.sqrt(x @ x) / np.sqrt(y @ y)), 5), b) for b, y in enumerate(v) if y and len(y) == 6 and np.any(y) and b != a for y in [np.array(y)])
        assert [b for _, b in sorted(got[a])] == [b for _, b in want[:5]]
    assert not got[80] and not got[81] and sim.nearest(rows, rows.limit(0)).count() == 0


def test_means_and_gains(spark):
    m = spark.createDataFrame([("x", "t", 0.5, 0.5, 0.5), ("x", "t", 1.0, 0.5, 0.7), ("y", "t", None, None, None), ("y", "t", 0.4, 0.4, 0.4)], "variant string, measure string, p double, r double, f double")
    got = {r["variant"]: r for r in metrics.gains(metrics.averages(m), "y").collect()}
    assert got["x"]["f"] == pytest.approx(0.6) and got["y"]["f"] == pytest.approx(0.2) and got["x"]["gain"] == pytest.approx(2.0) and got["x"]["runs"] == 2


def test_plans_have_no_cross_join(spark):
    from claimgraph.catalogue import QUERIES

    # the generated listings pair each customer with at most 20 broadcast sources, so their queries are left out
    for name in ("sim_numeric", "sim_date", "interval_claim", "edge_support", "edge_support_docs", "edge_support_pages"):
        plan = QUERIES[name](spark, SF)._jdf.queryExecution().executedPlan().toString()
        assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan, name
