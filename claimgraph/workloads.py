"""The experiments, on generated listings whose truth is known by construction.

Each function gives rows ``<variant, measure, p, r, f>`` (and the parameter it varies); ``run`` reaches them by name.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from claimgraph.operators import baselines, blocking, cluster, graph, metrics, softmatch
from claimgraph.plans.scratch import materialize
from claimgraph.sources import claims
from claimgraph.spec import LISTINGS, TEXT, AttributeSpec, Schema

NP = Schema(LISTINGS.attributes[:2])
NA = Schema((LISTINGS.attributes[0], LISTINGS.attributes[2]))
STEPS = {"initial": {"most": 0}, "refined": {"penalty": "none"}, "penalty": {"penalty": "strict"}, "appearance": {"penalty": "strict", "appearance": True}}


def _union(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)


def _measures(ents: DataFrame, values: DataFrame | None, gold: DataFrame, variant: str, pairs: tuple[str, ...] = ("p", "a"), names: tuple[str, ...] = ("n",)) -> DataFrame:
    """``ents``: <block, entity, attr, rep>; ``values``: <block, value, attr, rep> for the clustering measures."""
    out = [metrics.labelled(metrics.matching(ents, gold, "n", a), variant=variant, measure=f"n-{a} matching") for a in pairs]
    if values is not None:
        truth = gold.withColumnRenamed("entity", "value")
        out += [metrics.labelled(metrics.clustering(values, truth, a), variant=variant, measure=f"{a} clustering") for a in names]
    return _union(out)


def _joint(r: DataFrame, schema: Schema = LISTINGS, **how) -> tuple[DataFrame, DataFrame]:
    found = materialize(cluster.cluster_blocks(r, schema, **how), "clusters")
    return found.withColumnRenamed("cluster", "entity"), found.withColumnRenamed("cluster", "value")


def _soften(r: DataFrame, found: DataFrame, schema: Schema = LISTINGS, rate: float = 0.3) -> DataFrame:
    """Entities after soft matching of given clusters, ``<block, entity, attr, rep>``."""
    found = found.withColumnRenamed("entity", "cluster")
    links = graph.asserted(r, schema.names, ["block"])
    got = cluster.assemble(found, softmatch.soft_match(softmatch.collapse(found, links), rate, rate, component="block"))
    keys = found.where(F.col("attr") == schema.names[0]).select(F.col("cluster").alias("entity"), "block").distinct()
    return got.join(keys, "entity").select("block", "entity", "attr", F.explode("reps").alias("rep"))


def _baselines(r: DataFrame, gold: DataFrame, attrs: tuple[str, ...] = ("n", "p", "a")) -> DataFrame:
    pairs = attrs[1:]
    linked = materialize(baselines.threshold_link(r, attrs), "linked")
    ents = linked.drop("source").distinct()
    voted = baselines.link_vote(r, attrs)
    fused = baselines.fuse_entities(baselines.support_fuse(r, attrs))
    # two spellings of an entity are one value only if they are alike enough
    values = baselines.linked_values(linked.select("block", "entity", "attr", "rep"))
    return _union([
        _measures(ents, values, gold, "threshold linkage", pairs), _measures(voted, values, gold, "link then vote", pairs),
        _measures(fused, fused.withColumnRenamed("entity", "value"), gold, "support fusion", pairs),
    ])


def accuracy(spark: SparkSession, d: str, **gen) -> DataFrame:
    """Four methods on three tasks: joint clustering, and with soft matching, against the conventional ones."""
    r = materialize(claims.listings(spark, d, **gen), "listings")
    gold = metrics.gold_entities(r)
    ents, values = _joint(r, penalty="strict")
    return _union([_measures(ents, values, gold, "joint clustering"), _measures(_soften(r, ents), None, gold, "soft matching"), _baselines(r, gold)])


def mean_of_runs(workload: Callable[..., DataFrame], spark: SparkSession, d: str, runs: Sequence[int] = range(10), by: tuple[str, ...] = ("variant", "measure"), **how) -> DataFrame:
    """Mean measures of a workload over generator runs (seeds), with their number."""
    every = _union([materialize(metrics.labelled(workload(spark, d, run=r, **how), run=str(r)), "run") for r in runs])
    return metrics.averages(every, by)


#: Readings of the objective that the text leaves open: what an attribute pair counts of which a cluster lacks one, and
#: over which clusters the index is averaged; ``fixed`` keeps the number of clusters.
CONVENTIONS = {
    "literal, key": {}, "literal, all": {"phi_over": "all"}, "skip, all, fixed": {"missing": "skip", "phi_over": "all", "fixed": True},
}


def conventions(spark: SparkSession, d: str, appearance: bool = False, **gen) -> DataFrame:
    """The start and the readings of the objective, on one generated data set."""
    r = materialize(claims.listings(spark, d, **gen), "listings")
    gold = metrics.gold_entities(r)
    out = [_measures(*_joint(r, most=0), gold, "start", names=("n", "a"))]
    out += [_measures(*_joint(r, penalty="strict", appearance=appearance, **how), gold, name, names=("n", "a")) for name, how in CONVENTIONS.items()]
    return _union(out)


def objectives(spark: SparkSession, d: str, **gen) -> DataFrame:
    """Which index is climbed; the others take a full evaluation a move, so one start and order each."""
    r = materialize(claims.listings(spark, d, **gen), "listings")
    gold = metrics.gold_entities(r)
    return _union([_measures(*_joint(r, penalty="strict", objective=x, inits=("hungarian",), orders=1, most=5), gold, x) for x in ("db", "dunn", "silhouette")])


def _text_measures(ents: DataFrame, values: DataFrame | None, gold: DataFrame, variant: str) -> DataFrame:
    one = lambda df: df.withColumn("block", F.lit(0))  # noqa: E731, pairs of representations, whatever block they were in
    return _measures(one(ents), one(values) if values is not None else None, gold, variant)


def text_accuracy(spark: SparkSession, d: str, cut: float = 0.9) -> DataFrame:
    """From raw records of text, with the published similarities: joint clustering under the relaxed penalty with
    observed chances, and soft matching, against linkage, linkage and voting, and fusion."""
    raw = materialize(claims.text_listings(spark, d), "records")
    gold = materialize(metrics.gold_entities(raw.withColumn("block", F.lit(0))), "gold")
    r = materialize(cluster.word_weights(blocking.text_blocks(raw, cut), ("n", "a")), "blocks")
    found, _ = cluster.iterate_p(r, TEXT, "p", rounds=2)
    clustered = found.withColumnRenamed("cluster", "entity")
    soft = cluster.soften(found, graph.asserted(r, TEXT.names, ["block"]), TEXT).select("entity", "attr", F.explode("reps").alias("rep"))
    out = [_text_measures(clustered, clustered.withColumnRenamed("entity", "value"), gold, "joint clustering"), _text_measures(soft, None, gold, "soft matching")]
    reps = materialize(blocking.text_reps(raw), "reps")
    of = materialize(baselines.link_text(reps, blocking.text_candidates(reps, cut)), "linked")
    cells = F.explode(F.array(*[F.struct(F.lit(x).alias("attr"), F.col(x).alias("rep")) for x in TEXT.names])).alias("c")
    wide = r.join(reps.join(of, "rec_id").select(*[F.col(c).alias(f"_{c}") for c in TEXT.names], F.col("entity").alias("linked")), reduce(lambda a, b: a & b, [F.col(c).eqNullSafe(F.col(f"_{c}")) for c in TEXT.names]))
    linked = materialize(wide.select(F.col("linked").alias("entity"), "source", cells).select("entity", "source", "c.*").where("rep is not null").distinct(), "cells")
    out.append(_text_measures(linked.drop("source").distinct(), linked.select(F.col("entity").alias("value"), "attr", "rep").distinct(), gold, "threshold linkage"))
    votes = linked.groupBy("entity", "attr", "rep").agg(F.count_distinct("source").alias("k")).groupBy("entity", "attr").agg(F.min(F.struct((-F.col("k")).alias("k"), "rep")).alias("best"))
    out.append(_text_measures(votes.select("entity", "attr", "best.rep"), None, gold, "link then vote"))
    fused = baselines.fuse_entities(baselines.support_fuse(r.select("block", "source", *TEXT.names)))
    out.append(_text_measures(fused, fused.withColumnRenamed("entity", "value"), gold, "support fusion"))
    return _union(out)


def blocking_cuts(spark: SparkSession, d: str, cuts: tuple[float, ...] = (0.8, 0.85, 0.9, 0.95)) -> DataFrame:
    """The partition as the cut moves: pairs, blocks, the largest, the share under 11 nodes, records of one entity that
    fall into several blocks."""
    raw, out = materialize(claims.text_listings(spark, d), "records"), []
    for cut in cuts:
        r = materialize(blocking.text_blocks(raw, cut), "blocks")
        sizes = graph.nodes(r, TEXT.names, ["block"]).groupBy("block").agg(F.count(F.lit(1)).alias("n"))
        small = sizes.agg(F.count(F.lit(1)).alias("n_blocks"), F.max("n").alias("largest"), F.round(F.avg((F.col("n") < 11).cast("double")), 9).alias("under_11"))
        split = r.groupBy("entity").agg(F.count_distinct("block").alias("k")).agg(F.round(F.avg((F.col("k") > 1).cast("double")), 9).alias("split"))
        out.append(small.join(F.broadcast(split), F.lit(True)).withColumn("cut", F.lit(cut)))  # one row each
    return _union(out)


def ladder_over_var(spark: SparkSession, d: str, values: tuple[float, ...] = (0.1, 0.3, 0.5, 1.0), **gen) -> DataFrame:
    """The component ladder as neighbouring true values come closer."""
    return _union([metrics.labelled(components_ladder(spark, d, NP, **gen | {"var": v}), parameter="var", value=str(v)) for v in values])


def components_ladder(spark: SparkSession, d: str, schema: Schema = NP, **gen) -> DataFrame:
    """Initial clustering, refinement, penalty, appearance: each with and without soft matching.

    ``violate`` in ``gen`` gives a share of entities several true phones."""
    r = materialize(claims.listings(spark, d, **{"attrs": tuple(schema.names)} | gen), "listings")
    gold, pairs = metrics.gold_entities(r, tuple(schema.names)), tuple(schema.names[1:])
    out = []
    for name, how in STEPS.items():
        ents, _ = _joint(r, schema, **how)
        out += [_measures(ents, None, gold, name, pairs), _measures(_soften(r, ents, schema), None, gold, f"{name} + soft", pairs)]
    return _union(out)


def associations(spark: SparkSession, d: str, **gen) -> DataFrame:
    """Which attribute pairs' associations count; addresses of which six in ten are missing."""
    r = claims.listings(spark, d, **gen)
    r = materialize(r.withColumn("a", F.when(F.crc32(F.concat_ws("|", F.col("rec_id").cast("string"), F.lit("gone")).cast("binary")) % 10 >= 6, F.col("a"))), "listings")
    gold = metrics.gold_entities(r).where("rep is not null")
    out = []
    for name, pairs in (("n-p", (("n", "p"),)), ("n-a", (("n", "a"),)), ("n-p, n-a", (("n", "p"), ("n", "a"))), ("all", None)):
        ents, values = _joint(r, Schema(LISTINGS.attributes, pairs), penalty="strict")
        out.append(metrics.labelled(metrics.clustering(values, gold.withColumnRenamed("entity", "value"), "n"), variant=name, measure="n clustering"))
    return _union(out)


def starts(spark: SparkSession, d: str, **gen) -> DataFrame:
    """Initial clusterings and numbers of attribute orders."""
    r = materialize(claims.listings(spark, d, **gen), "listings")
    gold = metrics.gold_entities(r)
    tried = {"hungarian": {"inits": ("hungarian",), "orders": 1}, "greedy": {"inits": ("greedy",), "orders": 1}, "value clusters": {"inits": ("value_clusters",), "orders": 1}, "both, three orders": {"inits": ("hungarian", "greedy"), "orders": 3}}
    return _union([_measures(*_joint(r, penalty="strict", **how), gold, name) for name, how in tried.items()])


def sweep(spark: SparkSession, d: str, parameter: str, values: tuple, schema: Schema = LISTINGS, methods: bool = True, **gen) -> DataFrame:
    """Accuracy as one generator parameter moves; ``parameter`` of ``claims.listings`` or ``x_attr`` for one attribute."""
    out = []
    for v in values:
        name, _, attr = parameter.partition("@")
        setting = {name: {**{a: {"p_same": 0.8, "p_exist": 0.1}[name] for a in schema.names}, attr: v} if attr else v}
        r = materialize(claims.listings(spark, d, attrs=tuple(schema.names), **gen, **setting), "listings")
        gold, pairs = metrics.gold_entities(r, tuple(schema.names)), tuple(schema.names[1:])
        rows = _measures(*_joint(r, schema, penalty="strict"), gold, "joint clustering", pairs)
        if methods:
            rows = rows.unionByName(_baselines(r, gold, tuple(schema.names)))
        out.append(metrics.labelled(rows, parameter=parameter, value=str(v)))
    return _union(out)


def soft_sweep(spark: SparkSession, d: str, rates: tuple = (0.0, 0.25, 0.5, 1.0), partners: tuple = (2, 5, 10), sharers: tuple = (2, 3, 4), p_violate: float = 0.9, swap: bool = False) -> DataFrame:
    """Soft constraints: names with several addresses, then addresses with several names: the rate at two partners, the
    partners at a rate of .25. ``swap``: addresses are clustered before names."""
    out = []
    tried = [("n-a", {"violate": x}) for x in rates] + [("n-a", {"violate": 0.25, "partners": k}) for k in partners[1:]]
    tried += [("a-n", {"shared": x}) for x in rates[1:]] + [("a-n", {"shared": 0.25, "sharers": k}) for k in sharers[1:]]
    for side, gen in tried:
        r = materialize(claims.listings(spark, d, attrs=("n", "a"), **gen), "listings")
        gold = metrics.gold_entities(r, ("n", "a"))
        rate = max(0.25, *(v for k, v in gen.items() if k in ("violate", "shared")))
        # the second attribute order has the key last
        how = {"orders": 2, "inits": ("hungarian",)} if swap else {}
        found, values = _joint(r, NA, penalty="relaxed", p_violate=p_violate, **how)
        rows = _measures(_soften(r, found, NA, rate), values, gold, "soft matching", ("a",), ("n", "a"))
        out.append(metrics.labelled(rows, side=side, rate=str(gen.get("violate", gen.get("shared"))), partners=str(gen.get("partners", gen.get("sharers", 2)))))
    return _union(out)


def attributes(spark: SparkSession, d: str, most: int = 6) -> DataFrame:
    """More unique attributes, alike in logic and looks: accuracy from two to ``most``."""
    out = []
    for k in range(2, most + 1):
        names = ("n", *[f"a{i}" for i in range(1, k)])
        schema = Schema(tuple(AttributeSpec(x) for x in names))
        r = materialize(claims.listings(spark, d, attrs=names), "listings")
        gold = metrics.gold_entities(r, names)
        out.append(metrics.labelled(_measures(*_joint(r, schema, penalty="strict"), gold, "joint clustering", ("a1",)), attributes=str(k)))
    return _union(out)


def scale(spark: SparkSession, d: str, tenths: int = 10) -> DataFrame:
    """Cumulative tenths of the blocks, at random: blocks, nodes, the largest block, milliseconds spent in blocks and in the
    ten slowest. Blocks are independent, so each is clustered once."""
    stats = materialize(cluster.cluster_blocks(claims.listings(spark, d), LISTINGS, penalty="strict", what="stats"), "stats")
    out = []
    for t in range(1, tenths + 1):
        part = stats.where(F.crc32(F.col("block").cast("string").cast("binary")) % tenths < t)
        top = part.orderBy(F.col("elapsed_ms").desc()).limit(10).agg(F.sum("elapsed_ms").alias("top10_ms"))
        whole = part.agg(F.lit(t).alias("tenth"), F.count(F.lit(1)).alias("n_blocks"), F.sum("n_nodes").alias("n_nodes"), F.max("n_nodes").alias("largest"), F.sum("elapsed_ms").alias("total_ms"))
        out.append(whole.join(F.broadcast(top), F.lit(True)))  # one row each
    return _union(out)


WORKLOADS = {
    "accuracy": accuracy,
    "components": components_ladder,
    "components_over_var": ladder_over_var,
    "components_ten_runs": lambda s, d: mean_of_runs(components_ladder, s, d, violate=0.25),
    "conventions_ten_runs": lambda s, d: mean_of_runs(conventions, s, d, range(200, 210)),
    "objectives": objectives,
    "text": text_accuracy,
    "blocking_cuts": blocking_cuts,
    "associations": associations,
    "starts": starts,
    "p_same": lambda s, d: sweep(s, d, "p_same", (0.5, 0.65, 0.8, 1.0)),
    "var": lambda s, d: sweep(s, d, "var", (0.1, 0.3, 0.5, 1.0), NA),
    "noise": lambda s, d: sweep(s, d, "noise", (0.0, 0.05, 0.1), NA),
    "p_same_a": lambda s, d: sweep(s, d, "p_same@a", (0.5, 0.8, 1.0), NA),
    "p_exist_a": lambda s, d: sweep(s, d, "p_exist@a", (0.0, 0.5, 1.0), NA),
    "p_same_n": lambda s, d: sweep(s, d, "p_same@n", (0.5, 0.8, 1.0), NA),
    "soft": soft_sweep,
    "attributes": attributes,
    "scale": scale,
}


def run(name: str, spark: SparkSession, sf_dir: str, **grid) -> DataFrame:
    return WORKLOADS[name](spark, sf_dir, **grid)
