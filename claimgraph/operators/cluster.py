"""Joint clustering of blocks of records, and the entities that follow.

Blocks are independent, so they are packed: records are shuffled once by block, sorted, and a task climbs one block
after the other in arrays, large ones on lists of edges; only one block's records are held. Most blocks have a few values,
so nothing is gained by going below a block.
"""

from __future__ import annotations

import math
import re
import time
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from claimgraph.functions.similarity import jaro_winkler_value, levenshtein_value, soft_tfidf_value
from claimgraph.operators import native, small
from claimgraph.operators.blocks import _tables
from claimgraph.operators.kernel import Graph, joint_cluster
from claimgraph.operators.wide import build as build_edges
from claimgraph.operators.wide import packed as packed_edges
from claimgraph.spec import AttributeSpec, Schema



def _tfidf(reps: list[str], known: dict[str, float] | None) -> np.ndarray:
    """Soft TF/IDF with the given word weights, or from how many of the values here have a word."""
    df = Counter(w for r in reps for w in set(r.split()))
    rate = lambda w: known[w] if known and w in known else math.log(1 + len(reps) / df[w])
    weights = [{w: rate(w) for w in r.split()} for r in reps]
    out = np.eye(len(reps))
    for i, a in enumerate(weights):
        for j in range(i):
            # a word may be like several, so the two directions may differ: the larger counts
            out[i, j] = out[j, i] = max(soft_tfidf_value(a, weights[j]), soft_tfidf_value(weights[j], a))
    return out


def _similarity(spec: AttributeSpec, kind: str, reps: list[str], words: dict[str, float] | None = None) -> np.ndarray:
    pairs = lambda f: np.array([[f(a, b) for b in reps] for a in reps], float).reshape(len(reps), len(reps))
    if kind == "numeric":
        x = np.array([float(r) for r in reps])
        s = 1 - np.abs(x[:, None] - x[None]) / spec.extent
    elif kind == "string":
        s = pairs(jaro_winkler_value)
    elif kind == "levenshtein":
        s = pairs(levenshtein_value)
    elif kind == "soft_tfidf":
        s = _tfidf(reps, words)
    elif kind == "phone":
        digits = [re.sub("[^0-9]", "", r) for r in reps]
        s = np.array([[float(a == b) for b in digits] for a in digits]).reshape(len(reps), len(reps))
    elif kind == "address":
        numbers = [re.findall("[0-9]+", r) for r in reps]
        s = _tfidf(reps, words) * np.array([[a == b for b in numbers] for a in numbers]).reshape(len(reps), len(reps))
    elif kind == "exact":
        s = np.eye(len(reps))
    else:
        raise ValueError(f"no such similarity: {kind}")
    return np.where(s >= spec.cut, s, 0.0)


def _words(records: pd.DataFrame | pa.Table, name: str) -> dict[str, float]:
    given = []
    if isinstance(records, pa.Table):
        given = records.column(f"{name}_w").to_pylist() if f"{name}_w" in records.column_names else []
    elif f"{name}_w" in records:
        given = records[f"{name}_w"]
    return {w: x for cell in given if cell is not None for w, x in (cell.items() if isinstance(cell, dict) else cell)}


def build(records: pd.DataFrame, schema: Schema, appearance: bool = False, p_violate: dict | float = 0.2, weights: dict | None = None) -> tuple[Graph, list[tuple[str, str]]]:
    """The graph of one block's records (``source`` and the attributes); nodes in order of attribute and value. Columns
    ``<attribute>_w`` hold the word weights of text (see ``word_weights``)."""
    names = schema.names
    columns = [records[a].astype("string").to_numpy(dtype=object, na_value=None) for a in names]
    nodes = [(a, r) for a, c in zip(names, columns) for r in sorted({x for x in c if x is not None})]
    at = {x: i for i, x in enumerate(nodes)}
    sources = sorted(records["source"].unique().tolist())
    place = {s: i for i, s in enumerate(sources)}
    n, m = len(nodes), len(sources)
    attr = np.array([names.index(a) for a, _ in nodes], int)
    provided, support, sims = np.zeros((n, m)), np.zeros((n, n, m)), np.zeros((n, n))
    counted = schema.counted()
    for s, cells in zip(records["source"], zip(*columns)):
        ids = [None if x is None else at[a, x] for a, x in zip(names, cells)]
        for i in ids:
            if i is not None:
                provided[i, place[s]] = 1
        for l, r in counted:
            if ids[l] is not None and ids[r] is not None:
                support[ids[l], ids[r], place[s]] = support[ids[r], ids[l], place[s]] = 1
    looks = np.zeros((n, n))
    for k, spec in enumerate(schema.attributes):
        own = np.flatnonzero(attr == k)
        if len(own):
            reps = [nodes[i][1] for i in own]
            words = _words(records, spec.name)
            sims[np.ix_(own, own)] = _similarity(spec, spec.similarity, reps, words)
            if appearance:
                looks[np.ix_(own, own)] = _similarity(spec, spec.appearance or spec.similarity, reps, words)
    if appearance:
        # a source that gives v' beside u is some evidence for (u, v) if v' only looks like v
        odd = np.where(sims == 0, looks, 0.0)
        borrowed = np.zeros_like(support)
        for i, j in zip(*np.nonzero(odd)):
            np.maximum(borrowed[:, j], support[:, i] * odd[i, j], out=borrowed[:, j])
        support = np.maximum(support, np.maximum(borrowed, borrowed.transpose(1, 0, 2)))
    p = np.array([p_violate.get(s, 0.0) if isinstance(p_violate, dict) else p_violate for s in sources], float)
    w = np.array([weights.get(s, 1.0) if weights else 1.0 for s in sources], float)
    return Graph(attr, sims, provided, support, counted, w, p, frozenset(k for k, a in enumerate(schema.attributes) if a.rule), len(names)), nodes


def _blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, pa.Table]]:
    for table in _tables(batches):
        blocks = table.column(0).to_numpy()
        cuts = [0, *(np.flatnonzero(np.diff(blocks)) + 1).tolist(), len(blocks)]
        for lo, hi in zip(cuts, cuts[1:]):
            yield int(blocks[lo]), table.slice(lo, hi - lo)


def cluster_blocks(wide: DataFrame, schema: Schema, *, inits: tuple[str, ...] = ("hungarian", "greedy"), orders: int = 3, cut: float = 0.9, most: int = 50, penalty: str = "relaxed", p_violate: float | dict = 0.2, appearance: bool = False, missing: str = "literal", phi_over: str = "key", weights: dict | None = None, what: str = "nodes", objective: str = "db", shuffles: int = 0, fixed: bool = False) -> DataFrame:
    """``<block, source, attributes..>`` -> the clusters of its values, or per-block figures with ``what='stats'``.

    Records without a key value take no part. ``most=0`` leaves the initial clustering. Clusters are named
    ``<block>:<i>``. An empty input gives no rows; a source's repeated records count once.
    """
    names, key = schema.names, schema.names[0]
    rows = wide.where(F.col("block").isNotNull() & F.col(key).isNotNull()).select(F.col("block").cast("long").alias("block"), "source", *[F.col(a).cast("string").alias(a) for a in names], *[c for c in (f"{a}_w" for a in names) if c in wide.columns])
    how = {"penalty": penalty, "missing": missing, "phi_over": phi_over, "objective": objective, "shuffles": shuffles, "fixed": fixed}

    spark = wide.sparkSession
    native.register(spark)

    plain = objective == "db" and not appearance and bool(schema.counted())  # what the JVM can do at any size
    # what is packed without tables, where the block is small
    short = plain and not weights and set(inits) <= set(small.STARTS)
    kinds = pa.schema([("block", pa.int64()), ("attrs", pa.list_(pa.string())), ("reps", pa.list_(pa.string())), ("n_edges", pa.int32()), ("figures", pa.list_(pa.float64())), ("code", pa.binary()), ("large", pa.binary()), ("ms", pa.float64())])

    def packed(held: list[tuple]) -> pa.RecordBatch:
        return pa.record_batch([pa.array(x, t) for x, t in zip(zip(*held), kinds.types)], schema=kinds)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0
        for block, part in _blocks(batches):
            began = time.perf_counter()
            figures = code = large = None
            values, sources = [part.column(a).to_pylist() for a in names], part.column("source").to_pylist()
            if short and native.small(sum(len({*x} - {None}) for x in values), len(set(sources))):

                def alike(k: int, reps: list[str], part: pa.Table = part) -> np.ndarray:
                    return _similarity(schema.attributes[k], schema.attributes[k].similarity, reps, _words(part, names[k]))

                code, attrs, reps, edges = small.pack(sources, values, schema, alike, p_violate, inits, orders, cut, most, **how)
                held.append((block, attrs, reps, edges, None, code, None, 1000 * (time.perf_counter() - began)))
                size += len(code)
                if size > 1 << 22 or len(held) == 256:
                    yield packed(held)
                    held, size = [], 0
                continue
            records = part.to_pandas()
            if plain and not native.small(sum(records[a].nunique() for a in names), records["source"].nunique()):
                g, nodes = build_edges(records, schema, lambda k, reps: _similarity(schema.attributes[k], schema.attributes[k].similarity, reps, _words(records, names[k])), p_violate, weights)
                large, edges = packed_edges(g, inits, orders, cut, most, **how), len(g.links[0]) // 2
            else:
                g, nodes = build(records, schema, appearance, p_violate, weights)
                if native.suits(g, objective):
                    code = native.packed(g, inits, orders, cut, most, **how)
                else:
                    cl, phi, history, n = joint_cluster(g, inits, orders, cut, most, **how)
                    figures = [float(x) for x in (phi, len(history) - 1, sum(h[1] for h in history), n, 0, *cl)]
                edges = int((g.support.max(2) > 0).sum() // 2) if what == "stats" else 0
            held.append((block, [a for a, _ in nodes], [r for _, r in nodes], edges, figures, code, large, 1000 * (time.perf_counter() - began)))
            size += len(code or large or b"")
            if size > 1 << 22 or len(held) == 256:
                yield packed(held)
                held, size = [], 0
        if held:
            yield packed(held)

    # a number of its own, or the optimizer joins the parts, as records are few bytes and much work
    parts = max(4 * spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions")))
    ready = rows.repartition(parts, "block").sortWithinPartitions("block").mapInArrow(run, "block long, attrs array<string>, reps array<string>, n_edges int, figures array<double>, code binary, large binary, ms double")
    done = ready.select("block", "attrs", "reps", "n_edges", "ms", F.coalesce("figures", native.climb(F.col("code")), native.climb_wide(F.col("large"))).alias("f"))
    if what == "stats":
        f = lambda i, kind: F.element_at("f", i).cast(kind)
        return done.select("block", F.size("reps").alias("n_nodes"), "n_edges", f(1, "double").alias("phi"), f(2, "int").alias("passes"), f(3, "int").alias("moves"), f(4, "long").alias("evaluations"), (F.col("ms") + f(5, "double")).alias("elapsed_ms"))
    node = F.explode(F.arrays_zip("attrs", "reps", F.slice("f", 6, F.size("reps")).alias("cl")))
    found = done.select("block", node.alias("x"))
    return found.select("block", "x.attrs", "x.reps", F.concat(F.col("block").cast("string"), F.lit(":"), F.col("x.cl").cast("int").cast("string")).alias("cluster")).toDF("block", "attr", "rep", "cluster")


def word_weights(records: DataFrame, attrs: tuple[str, ...]) -> DataFrame:
    """``records`` with ``<attr>_w``: the words of each value with log(1 + values / values that have the word), over all
    values of the attribute. The words of a value travel with it, so no vocabulary is broadcast."""
    for a in attrs:
        reps = records.where(F.col(a).isNotNull()).select(F.col(a).alias("_rep")).distinct()
        words = reps.select("_rep", F.explode(F.array_distinct(F.split("_rep", " "))).alias("_word")).where("_word <> ''")
        df = words.groupBy("_word").agg(F.count(F.lit(1)).alias("_df"))
        total = reps.agg(F.count(F.lit(1)).alias("_n"))
        weighed = words.join(df, "_word").join(F.broadcast(total), F.lit(True))  # one row
        cells = weighed.groupBy("_rep").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("_word", F.log1p(F.col("_n") / F.col("_df")))))).alias(f"{a}_w"))
        records = records.join(cells, F.col(a) == F.col("_rep"), "left").drop("_rep")
    return records


def value_clusters(nodes: DataFrame, exact: tuple[str, ...] = ("p",), same: float = 0.95) -> DataFrame:
    """``<block, attr, rep>`` -> with ``value``: values of an attribute that are ``same`` alike, transitively, named by the
    least; those of ``exact`` attributes stay apart. Relational, for the whole table."""
    from claimgraph.operators.baselines import same_values

    return same_values(nodes.withColumn("entity", F.lit(0)), same, exact).drop("entity")


def init_weights(values: DataFrame, edges: DataFrame) -> DataFrame:
    """``<block, attr, key_cl, val_cl, w>``: supporting sources, summed over the edges between two value clusters."""
    key = values.select("block", F.col("attr").alias("attr_l"), F.col("rep").alias("u"), F.col("value").alias("key_cl"))
    other = values.select("block", F.col("attr").alias("attr_r"), F.col("rep").alias("v"), F.col("value").alias("val_cl"))
    joined = edges.join(key, ["block", "attr_l", "u"]).join(other, ["block", "attr_r", "v"])
    return joined.groupBy("block", F.col("attr_r").alias("attr"), "key_cl", "val_cl").agg(F.sum("n_src").alias("w"))


def iterate_p(wide: DataFrame, schema: Schema, attr: str, rounds: int = 3, tol: float = 0.01, **how) -> tuple[DataFrame, dict]:
    """Cluster, estimate each source's chance to break the constraint, and again, until the chances settle.

    The driver holds one number a source."""
    from claimgraph.operators.distance import p_violate
    from claimgraph.operators.graph import to_long
    from claimgraph.plans.scratch import materialize

    claims = to_long(wide, schema.names, ["block", "source"])
    chances: dict = {}
    for _ in range(rounds):
        found = materialize(cluster_blocks(wide, schema, p_violate=chances or 0.2, **how), "clusters")
        now = {r["source"]: r["p"] for r in p_violate(found, claims, attr, schema.names[0]).collect()}
        change = max((abs(now.get(s, 0) - chances.get(s, 0.2)) for s in now), default=0.0)
        chances = now
        if change < tol:
            break
    return found, chances


def entities(assignment: DataFrame, key: str = "n") -> DataFrame:
    """``<block, entity, attr, reps>``: clusters with a key value; values of the others belong to no entity."""
    keyed = assignment.where(F.col("attr") == key).select("block", "cluster").distinct()
    return assignment.join(keyed, ["block", "cluster"], "left_semi").groupBy("block", F.col("cluster").alias("entity"), "attr").agg(F.array_sort(F.collect_set("rep")).alias("reps"))


def orphans(assignment: DataFrame, key: str = "n") -> DataFrame:
    keyed = assignment.where(F.col("attr") == key).select("block", "cluster").distinct()
    return assignment.join(keyed, ["block", "cluster"], "left_anti")


def assemble(assignment: DataFrame, matches: DataFrame, key: str = "n") -> DataFrame:
    """Entities under soft constraints: each key value with all values matched to it; hard attributes stay as clustered.

    ``matches<attr, key_cl, val_cl>``; gives ``<entity, attr, value, reps>``."""
    values = assignment.groupBy("attr", F.col("cluster").alias("value")).agg(F.array_sort(F.collect_set("rep")).alias("reps"))
    keys = assignment.where(F.col("attr") == key).select(F.col("cluster").alias("entity")).distinct()
    soft = matches.select("attr").distinct()
    hard = assignment.join(soft, "attr", "left_anti").select("attr", "cluster").distinct()
    own = keys.join(hard, keys["entity"] == hard["cluster"]).select("entity", "attr", F.col("cluster").alias("value"))
    matched = matches.select(F.col("key_cl").alias("entity"), "attr", F.col("val_cl").alias("value")).join(keys, "entity", "left_semi")
    return own.union(matched).join(values, ["attr", "value"]).select("entity", "attr", "value", "reps")


def soften(assignment: DataFrame, links: DataFrame, schema: Schema, **how) -> DataFrame:
    """``<entity, attr, value, reps>``: soft matching of the attributes with a soft constraint, each at its own rates;
    those with a hard one stay as clustered."""
    from claimgraph.operators.softmatch import collapse, soft_match

    rates = {a.name: a.rates for a in schema.attributes[1:] if a.rates}
    wedges = collapse(assignment, links, schema.names[0]).where(F.col("attr").isin(*rates) if rates else F.lit(False))
    return assemble(assignment, soft_match(wedges, {a: r[0] for a, r in rates.items()}, {a: r[1] for a, r in rates.items()}, component="block", **how), schema.names[0])
