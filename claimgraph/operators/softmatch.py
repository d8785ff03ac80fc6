"""Two-phase matching of key values and the values of a soft attribute on the collapsed graph.

Everything but the last greedy choice is a relational plan; the choice runs per connected component, whose scores add.
``wedges<attr, key_cl, val_cl, w>``: distinct supporting sources between two clusters.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from claimgraph.operators.blocks import _tables
from claimgraph.operators.components import connected_components
from claimgraph.plans.scratch import materialize


def collapse(assignment: DataFrame, links: DataFrame, key: str = "n") -> DataFrame:
    """Clusters become nodes, edges are grouped; the key must be the left attribute of its links."""
    from claimgraph.operators.distance import directed

    d = directed(assignment, links.where(F.col("attr_l") == key))
    return d.groupBy("block", F.col("attr_r").alias("attr"), F.col("cl").alias("key_cl"), F.col("cr").alias("val_cl")).agg(F.count(F.lit(1)).alias("w"))


def collapse_supply(wide: DataFrame, key: str, attr: str) -> DataFrame:
    """Each value its own cluster: weights straight from the records."""
    pairs = wide.select("source", F.col(key).alias("key_cl"), F.col(attr).alias("val_cl")).where("key_cl is not null and val_cl is not null").distinct()
    return pairs.groupBy("key_cl", "val_cl").agg(F.count(F.lit(1)).alias("w")).withColumn("attr", F.lit(attr))


def alpha(wedges: DataFrame) -> DataFrame:
    """``<attr, alpha>``: sample deviation of the weights at each node (one edge: 0), averaged a side, the sides added."""
    side = lambda c: wedges.groupBy("attr", c).agg(F.coalesce(F.stddev_samp("w"), F.lit(0.0)).alias("sd")).groupBy("attr").agg(F.avg("sd").alias(c[:3]))
    return side("key_cl").join(side("val_cl"), "attr").select("attr", (F.col("key") + F.col("val")).alias("alpha"))


def _sides(wedges: DataFrame) -> DataFrame:
    """``<attr, side, node, other, w>``: each edge from either end."""
    return wedges.select("attr", F.lit("key").alias("side"), F.col("key_cl").alias("node"), F.col("val_cl").alias("other"), "w").union(wedges.select("attr", F.lit("val"), F.col("val_cl"), F.col("key_cl"), "w"))


def ls2(wedges: DataFrame, alphas: DataFrame, floor: float = 1e-9) -> DataFrame:
    """``<attr, side, node, ls2>`` from the two heaviest edges; a node with one has a second of weight 0."""
    w = Window.partitionBy("attr", "side", "node").orderBy(F.col("w").desc(), "other")
    two = _sides(wedges).withColumn("r", F.row_number().over(w)).where("r <= 2")
    top = two.groupBy("attr", "side", "node").agg(F.max(F.when(F.col("r") == 1, F.col("w"))).alias("w1"), F.coalesce(F.max(F.when(F.col("r") == 2, F.col("w"))), F.lit(0)).alias("w2"))
    score = (F.col("w1") + F.col("w2")) / (F.col("w1") - F.col("w2") + F.greatest("alpha", F.lit(floor)))
    return top.join(F.broadcast(alphas), "attr").select("attr", "side", "node", "w1", "w2", score.alias("ls2"))


Rate = float | dict[str, float]


def _rate(p: Rate):
    """A rate, or one an attribute (those left out: 0), as a column."""
    if not isinstance(p, dict):
        return F.lit(float(p))
    return F.coalesce(*[F.when(F.col("attr") == a, F.lit(float(x))) for a, x in p.items()], F.lit(0.0))


def candidates(scored: DataFrame, p_multi: Rate, p_shared: Rate, eps: float = 0.0) -> DataFrame:
    """Nodes that may have several partners: the first floor(p x nodes + eps) a side by ls2, ties by name.

    The quota is global. Ranks are counted over (attr, side) with ls2 cells: no window spans a side's rows in one task
    beyond the cell in which the quota ends.
    """
    sized = scored.groupBy("attr", "side").agg(F.count(F.lit(1)).alias("n"))
    quota = sized.withColumn("quota", F.floor(F.col("n") * F.when(F.col("side") == "key", _rate(p_multi)).otherwise(_rate(p_shared)) + F.lit(eps)))
    cells = scored.groupBy("attr", "side", "ls2").agg(F.count(F.lit(1)).alias("k"))
    above = cells.withColumn("above", F.sum("k").over(Window.partitionBy("attr", "side").orderBy(F.col("ls2").desc())) - F.col("k"))
    edge = above.join(quota, ["attr", "side"]).where("above < quota").select("attr", "side", "ls2", "above", "quota")
    inside = scored.join(edge, ["attr", "side", "ls2"])
    place = F.row_number().over(Window.partitionBy("attr", "side", "ls2").orderBy("node")) + F.col("above")
    return inside.withColumn("rank", place).where("rank <= quota").select("attr", "side", "node", "ls2", "rank")


def degrees(wedges: DataFrame, chosen: DataFrame, alphas: DataFrame, floor: float = 1e-9) -> DataFrame:
    """``<attr, side, node, deg>`` of the candidates: edges by weight are added while the local score grows."""
    rows = _sides(wedges).join(chosen.select("attr", "side", "node"), ["attr", "side", "node"]).join(F.broadcast(alphas), "attr")
    order = Window.partitionBy("attr", "side", "node").orderBy(F.col("w").desc(), "other")
    upto = order.rowsBetween(Window.unboundedPreceding, Window.currentRow)
    ls = F.sum("w").over(upto) / (F.max("w").over(upto) - F.min("w").over(upto) + F.greatest("alpha", F.lit(floor)))
    run = rows.select("attr", "side", "node", F.row_number().over(order).alias("t"), ls.alias("ls"))
    # it starts from the two heaviest; growth is asked for from the third on
    stop = run.withColumn("stops", (F.col("t") > 2) & (F.col("ls") <= F.lag("ls").over(Window.partitionBy("attr", "side", "node").orderBy("t"))))
    return stop.groupBy("attr", "side", "node").agg(F.coalesce(F.min(F.when(F.col("stops"), F.col("t"))) - 1, F.max("t")).alias("deg"))


def support_gap(matches: DataFrame) -> DataFrame:
    """``<attr, side, node, gap>``: heaviest less lightest selected edge."""
    return _sides(matches).groupBy("attr", "side", "node").agg((F.max("w") - F.min("w")).alias("gap"))


def score(matches: DataFrame, alphas: DataFrame, floor: float = 1e-9) -> DataFrame:
    """``<attr, score>``: sum over selected edges of weight / (both gaps + alpha)."""
    gaps = support_gap(matches)
    k = gaps.where("side = 'key'").select("attr", F.col("node").alias("key_cl"), F.col("gap").alias("gk"))
    v = gaps.where("side = 'val'").select("attr", F.col("node").alias("val_cl"), F.col("gap").alias("gv"))
    part = matches.join(k, ["attr", "key_cl"]).join(v, ["attr", "val_cl"]).join(F.broadcast(alphas), "attr")
    return part.groupBy("attr").agg(F.sum(F.col("w") / (F.col("gk") + F.col("gv") + F.greatest("alpha", F.lit(floor)))).alias("score"))


def violation_rates(matches: DataFrame) -> DataFrame:
    """``<attr, side, rate>``: share of matched nodes with several partners."""
    return _sides(matches).groupBy("attr", "side", "node").agg(F.count_distinct("other").alias("k")).groupBy("attr", "side").agg(F.avg((F.col("k") > 1).cast("double")).alias("rate"))


def greedy(edges: list[tuple], alpha: float, deg: dict, until_stable: bool = False) -> list[tuple[int, float]]:
    """``edges``: (key, value, weight). Heaviest first, one is taken if degrees allow and the whole score grows.

    Gives (place in ``edges``, score after). An edge changes the terms of its two ends' edges only.
    """
    order = sorted(range(len(edges)), key=lambda i: (-edges[i][2], str(edges[i][0]), str(edges[i][1])))
    at: dict = defaultdict(list)  # end -> places of selected edges
    taken: list[tuple[int, float]] = []
    total, chosen = 0.0, set()

    def gap(end, more: float | None = None) -> float:
        w = [edges[i][2] for i in at[end]] + ([] if more is None else [more])
        return max(w) - min(w) if w else 0.0

    while True:
        before = len(taken)
        for i in order:
            if i in chosen:
                continue
            k, v, w = ("k", edges[i][0]), ("v", edges[i][1]), edges[i][2]
            if len(at[k]) >= deg.get(k, 1) or len(at[v]) >= deg.get(v, 1):
                continue
            touched = set(at[k]) | set(at[v])
            old = sum(edges[j][2] / (gap(("k", edges[j][0])) + gap(("v", edges[j][1])) + alpha) for j in touched)
            new_gap = {k: gap(k, w), v: gap(v, w)}
            g = lambda end: new_gap.get(end, gap(end))  # noqa: B023, E731
            new = sum(edges[j][2] / (g(("k", edges[j][0])) + g(("v", edges[j][1])) + alpha) for j in [*touched, i])
            if new > old:
                total += new - old
                at[k].append(i)
                at[v].append(i)
                chosen.add(i)
                taken.append((i, total))
        if not until_stable or len(taken) == before:
            return taken


def optimum(edges: list[tuple], alpha: float, p_multi: float, p_shared: float) -> tuple[float, set[int]]:
    """The best matching by enumeration, for tiny graphs."""
    keys, vals = len({e[0] for e in edges}), len({e[1] for e in edges})
    best: tuple[float, set[int]] = (0.0, set())
    for bits in range(1 << len(edges)):
        chosen = [i for i in range(len(edges)) if bits >> i & 1]
        ends: dict = defaultdict(list)
        for i in chosen:
            ends["k", edges[i][0]].append(edges[i][2])
            ends["v", edges[i][1]].append(edges[i][2])
        if sum(len(w) > 1 for (s, _), w in ends.items() if s == "k") > p_multi * keys or sum(len(w) > 1 for (s, _), w in ends.items() if s == "v") > p_shared * vals:
            continue
        gap = {e: max(w) - min(w) for e, w in ends.items()}
        value = sum(edges[i][2] / (gap["k", edges[i][0]] + gap["v", edges[i][1]] + alpha) for i in chosen)
        if value > best[0]:
            best = (value, set(chosen))
    return best


def soft_match(wedges: DataFrame, p_multi: Rate = 0.3, p_shared: Rate = 0.3, eps: float = 0.0, floor: float = 1e-9, phase1: bool = True, passes: str = "single", component: str | None = None) -> DataFrame:
    """``<attr, key_cl, val_cl, w>`` -> the selected edges, ``<attr, key_cl, val_cl, w, step>``.

    ``component``: a column that already parts the graph (a block); else its connected components are found.
    ``phase1=False`` sets no degrees and goes straight to the edges.
    """
    wedges = materialize(wedges.withColumn("w", F.col("w").cast("double")), "wedges")
    alphas = materialize(alpha(wedges), "alpha")  # a row an attribute
    scored = materialize(ls2(wedges, alphas, floor), "ls2")
    deg = degrees(wedges, candidates(scored, p_multi, p_shared, eps), alphas, floor)
    nodes = _sides(wedges).select("attr", "side", "node").distinct()
    limit = nodes.join(deg, ["attr", "side", "node"], "left").withColumn("deg", F.coalesce("deg", F.lit(1)) if phase1 else F.lit(1 << 30))
    if component is None:
        key = lambda s, c: F.xxhash64(F.lit(s), F.col("attr"), F.col(c).cast("string"))
        ends = wedges.select(key("key", "key_cl").alias("u"), key("val", "val_cl").alias("v"))
        found = connected_components(ends)
        parted = wedges.join(found, key("key", "key_cl") == F.col("id")).drop("id")
    else:
        parted = wedges.withColumn("component", F.col(component))
    k = limit.where("side = 'key'").select("attr", F.col("node").alias("key_cl"), F.col("deg").alias("dk"))
    v = limit.where("side = 'val'").select("attr", F.col("node").alias("val_cl"), F.col("deg").alias("dv"))
    ready = parted.join(k, ["attr", "key_cl"]).join(v, ["attr", "val_cl"]).join(F.broadcast(alphas), "attr").select("attr", "component", F.col("key_cl").cast("string"), F.col("val_cl").cast("string"), "w", "dk", "dv", F.greatest("alpha", F.lit(floor)).alias("alpha"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table in _tables(batches):
            attrs, parts, keys, vals, weights, dk, dv, al = (c.to_pylist() for c in table.columns[1:])
            place, steps, lo = [], [], 0
            for hi in range(1, len(attrs) + 1):
                if hi < len(attrs) and attrs[hi] == attrs[lo] and parts[hi] == parts[lo]:
                    continue
                edges = list(zip(keys[lo:hi], vals[lo:hi], weights[lo:hi]))
                limits = {("k", a): d for a, d in zip(keys[lo:hi], dk[lo:hi])} | {("v", a): d for a, d in zip(vals[lo:hi], dv[lo:hi])}
                got = greedy(edges, al[lo], limits, passes == "until_stable")
                place += [lo + i for i, _ in got]
                steps += range(1, len(got) + 1)
                lo = hi
            yield pa.RecordBatch.from_arrays([*(pa.array([x[i] for i in place], t) for x, t in ((attrs, pa.string()), (keys, pa.string()), (vals, pa.string()), (weights, pa.float64()))), pa.array(steps, pa.int64())], names=["attr", "key_cl", "val_cl", "w", "step"])

    # components follow one another in a task, many to a batch: a call each costs more than the few edges most have
    dealt = ready.select(F.xxhash64("attr", "component").alias("part"), "*").repartition("part").sortWithinPartitions("part", "attr", "component")
    return dealt.mapInArrow(run, "attr string, key_cl string, val_cl string, w double, step long")
