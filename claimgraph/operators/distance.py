"""Cluster distances and the Davies-Bouldin objective for a given assignment, as relational plans.

``assignment<block, attr, rep, cluster>``; ``links<block, attr_l, attr_r, u, v, source>`` (each source once per edge);
``sims<block, attr, a, b, sim>`` (a < b, pairs left out are 0). Everything stays inside a block.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def similarity_pairs(assignment: DataFrame, extent: float = 10_000_000.0, cut: float = 0.95, exact: tuple[str, ...] = ("p",)) -> DataFrame:
    """Numeric similarities of two values of one attribute and block, those below ``cut`` left out."""
    value = assignment.where(~F.col("attr").isin(*exact)).select("block", "attr", "rep")
    a, b = value.withColumnRenamed("rep", "a"), value.withColumnRenamed("rep", "b")
    sim = 1 - F.abs(F.col("a").cast("double") - F.col("b").cast("double")) / F.lit(extent)
    return a.join(b, ["block", "attr"]).where("a < b").withColumn("sim", sim).where(F.col("sim") >= cut)


def _pairs(assignment: DataFrame) -> DataFrame:
    c = assignment.select("block", "cluster").distinct()
    return c.withColumnRenamed("cluster", "ci").join(c.withColumnRenamed("cluster", "cj"), "block").where("ci <= cj")


def similarity_distance(assignment: DataFrame, sims: DataFrame) -> DataFrame:
    """``<block, ci, cj, d_s>`` (ci <= cj): mean over shared attributes of 1 - mean similarity; 1 if none is shared."""
    sizes = assignment.groupBy("block", "attr", "cluster").agg(F.count(F.lit(1)).alias("n"))
    left, right = (sizes.select("block", "attr", F.col("cluster").alias(c), F.col("n").alias(n)) for c, n in (("ci", "n_i"), ("cj", "n_j")))
    both = left.join(right, ["block", "attr"]).where("ci <= cj")
    of = assignment.select("block", "attr", F.col("rep"), "cluster")
    s = sims.join(of.select("block", "attr", F.col("rep").alias("a"), F.col("cluster").alias("ca")), ["block", "attr", "a"]).join(of.select("block", "attr", F.col("rep").alias("b"), F.col("cluster").alias("cb")), ["block", "attr", "b"])
    total = s.groupBy("block", "attr", F.least("ca", "cb").alias("ci"), F.greatest("ca", "cb").alias("cj")).agg(F.sum("sim").alias("s"))
    pairs = F.when(F.col("ci") == F.col("cj"), F.col("n_i") * (F.col("n_i") - 1) / 2).otherwise(F.col("n_i") * F.col("n_j"))
    per = both.join(total, ["block", "attr", "ci", "cj"], "left").withColumn("d", F.when(pairs == 0, 0.0).otherwise(1 - F.coalesce("s", F.lit(0.0)) / pairs))
    mean = per.groupBy("block", "ci", "cj").agg(F.avg("d").alias("d_s"))
    return _pairs(assignment).join(mean, ["block", "ci", "cj"], "left").withColumn("d_s", F.coalesce("d_s", F.lit(1.0)))


def directed(assignment: DataFrame, links: DataFrame) -> DataFrame:
    """``<block, attr_l, attr_r, cl, cr, source>``: sources that link an l-value of cl with an r-value of cr."""
    of = assignment.select("block", "attr", "rep", "cluster")
    l = of.select("block", F.col("attr").alias("attr_l"), F.col("rep").alias("u"), F.col("cluster").alias("cl"))
    r = of.select("block", F.col("attr").alias("attr_r"), F.col("rep").alias("v"), F.col("cluster").alias("cr"))
    return links.join(l, ["block", "attr_l", "u"]).join(r, ["block", "attr_r", "v"]).select("block", "attr_l", "attr_r", "cl", "cr", "source").distinct()


def _providers(assignment: DataFrame, claims: DataFrame) -> DataFrame:
    """``<block, attr, cluster, source>``: sources that give a value of the cluster."""
    return claims.join(assignment, ["block", "attr", "rep"]).select("block", "attr", "cluster", "source").distinct()


def association(assignment: DataFrame, links: DataFrame, claims: DataFrame, penalty: str = "none", p_violate: float | DataFrame = 0.2) -> DataFrame:
    """``<block, attr_l, attr_r, cl, cr, share>``: linking sources over providers of either side.

    ``penalty``: inside a cluster, sources that also link one of the two values to a value outside are taken off,
    wholly (``strict``) or but for the chance ``p_violate`` that they break the constraint (``relaxed``; a number or
    ``<source, p>``).
    """
    by = ["block", "attr_l", "attr_r", "cl", "cr"]
    d = directed(assignment, links)
    if penalty == "none":
        linked = d.groupBy(*by).agg(F.count(F.lit(1)).cast("double").alias("n"))
    else:
        out_l = d.where("cl <> cr").select("block", "attr_l", "attr_r", F.col("cl").alias("c"), "source")
        out_r = d.where("cl <> cr").select("block", "attr_l", "attr_r", F.col("cr").alias("c"), "source")
        outside = out_l.union(out_r).distinct().withColumn("out", F.lit(1))
        if penalty == "strict":
            weighed = d.withColumn("p", F.lit(0.0))
        elif isinstance(p_violate, DataFrame):
            weighed = d.join(p_violate.select("source", F.col("p")), "source", "left").withColumn("p", F.coalesce("p", F.lit(0.0)))
        else:
            weighed = d.withColumn("p", F.lit(float(p_violate)))
        inside = (weighed["cl"] == weighed["cr"]) & (weighed["cl"] == outside["c"])
        on = [weighed[k] == outside[k] for k in ("block", "attr_l", "attr_r", "source")]
        marked = weighed.join(outside, [*on, inside], "left").select(*[weighed[k] for k in (*by, "source", "p")], "out")
        linked = marked.groupBy(*by).agg(F.sum(F.when(F.col("out").isNull(), F.lit(1.0)).otherwise(F.col("p"))).alias("n"))
    who = _providers(assignment, claims)
    # union of the providers: sizes of both less their intersection, so no source set is gathered
    size = who.groupBy("block", "attr", "cluster").agg(F.count(F.lit(1)).alias("m"))
    wl, wr = (who.select("block", F.col("attr").alias(a), F.col("cluster").alias(c), "source") for a, c in (("attr_l", "cl"), ("attr_r", "cr")))
    common = linked.select(*by).join(wl, ["block", "attr_l", "cl"]).join(wr, ["block", "attr_r", "cr", "source"]).groupBy(*by).agg(F.count(F.lit(1)).alias("common"))
    sl, sr = (size.select("block", F.col("attr").alias(a), F.col("cluster").alias(c), F.col("m").alias(m)) for a, c, m in (("attr_l", "cl", "m_l"), ("attr_r", "cr", "m_r")))
    full = linked.join(common, by, "left").join(sl, ["block", "attr_l", "cl"]).join(sr, ["block", "attr_r", "cr"])
    return full.select(*by, (F.col("n") / (F.col("m_l") + F.col("m_r") - F.coalesce("common", F.lit(0)))).alias("share"))


def association_distance(assignment: DataFrame, shares: DataFrame) -> DataFrame:
    """``<block, ci, cj, d_a>``: mean over attribute pairs of 1 - the stronger direction.

    Inside a cluster a pair of attributes of which it has neither is left out; a pair it has half of has distance 1.
    """
    kinds = shares.select("attr_l", "attr_r").distinct()
    strong = shares.groupBy("block", "attr_l", "attr_r", F.least("cl", "cr").alias("ci"), F.greatest("cl", "cr").alias("cj")).agg(F.max("share").alias("share"))
    has = assignment.select("block", "cluster", "attr").distinct().groupBy("block", "cluster").agg(F.collect_set("attr").alias("has"))
    every = _pairs(assignment).join(F.broadcast(kinds), F.lit(True))  # attribute pairs: a handful of rows
    every = every.join(has.select("block", F.col("cluster").alias("ci"), "has"), ["block", "ci"])
    counted = (F.col("ci") != F.col("cj")) | F.array_contains("has", F.col("attr_l")) | F.array_contains("has", F.col("attr_r"))
    per = every.where(counted).join(strong, ["block", "attr_l", "attr_r", "ci", "cj"], "left")
    return per.groupBy("block", "ci", "cj").agg(F.avg(1 - F.coalesce("share", F.lit(0.0))).alias("d_a"))


def cluster_distances(assignment: DataFrame, links: DataFrame, claims: DataFrame, sims: DataFrame, penalty: str = "none", p_violate: float | DataFrame = 0.2) -> DataFrame:
    """``<block, ci, cj, d_s, d_a, d>`` for ci <= cj of each block."""
    d_a = association_distance(assignment, association(assignment, links, claims, penalty, p_violate))
    both = similarity_distance(assignment, sims).join(d_a, ["block", "ci", "cj"], "left").withColumn("d_a", F.coalesce("d_a", F.lit(1.0)))
    return both.withColumn("d", (F.col("d_s") + F.col("d_a")) / 2)


def _ratios(distances: DataFrame) -> DataFrame:
    own = distances.where("ci = cj").select("block", F.col("ci").alias("c"), F.col("d").alias("own"))
    cross = distances.where("ci <> cj")
    ways = cross.select("block", F.col("ci").alias("c"), F.col("cj").alias("o"), "d").union(cross.select("block", F.col("cj").alias("c"), F.col("ci").alias("o"), "d"))
    joined = ways.join(own, ["block", "c"]).join(own.select("block", F.col("c").alias("o"), F.col("own").alias("other")), ["block", "o"])
    return joined.withColumn("ratio", F.when(F.col("d") == 0, F.lit(float("inf"))).otherwise((F.col("own") + F.col("other")) / F.col("d")))


def db_index(assignment: DataFrame, distances: DataFrame, key: str = "n", phi_over: str = "key") -> DataFrame:
    """``<block, phi>``: mean over clusters (those with a key value, or ``all``) of the largest ratio to another one.

    A block of one cluster has its distance to itself."""
    top = _ratios(distances).groupBy("block", F.col("c").alias("cluster")).agg(F.max("ratio").alias("r"))
    own = distances.where("ci = cj").select("block", F.col("ci").alias("cluster"), F.col("d").alias("own"))
    chosen = assignment.where(F.col("attr") == key) if phi_over == "key" else assignment
    scored = chosen.select("block", "cluster").distinct().join(own, ["block", "cluster"]).join(top, ["block", "cluster"], "left")
    return scored.groupBy("block").agg(F.avg(F.coalesce("r", "own")).alias("phi"))


def dunn_index(distances: DataFrame) -> DataFrame:
    """``<block, dunn>``: least distance between clusters over the largest inside one; to be maximised."""
    return distances.groupBy("block").agg(F.try_divide(F.min(F.when(F.col("ci") != F.col("cj"), F.col("d"))), F.max(F.when(F.col("ci") == F.col("cj"), F.col("d")))).alias("dunn"))


def silhouette(distances: DataFrame) -> DataFrame:
    """``<block, silhouette>`` at cluster level: (nearest other - own) / the larger of the two, averaged."""
    near = _ratios(distances).groupBy("block", "c").agg(F.min("d").alias("b"), F.min("own").alias("a"))
    return near.groupBy("block").agg(F.avg(F.try_divide(F.col("b") - F.col("a"), F.greatest("a", "b"))).alias("silhouette"))


def p_violate(assignment: DataFrame, claims: DataFrame, attr: str = "p", key: str = "n") -> DataFrame:
    """``<source, p>``: of the clusters for which a source gives a key value, the share where it gives several of ``attr``."""
    keyed = claims.join(assignment, ["block", "attr", "rep"])
    per = keyed.groupBy("source", "block", "cluster").agg(F.count_distinct(F.when(F.col("attr") == attr, F.col("rep"))).alias("k"), F.max((F.col("attr") == key).cast("int")).alias("has"))
    return per.where("has = 1").groupBy("source").agg(F.avg((F.col("k") > 1).cast("double")).alias("p"))


def appearance_support(links: DataFrame, looks: DataFrame) -> DataFrame:
    """``<block, attr_l, attr_r, u, v, source, p>``: likelihood that a source means edge (u, v).

    1 where it asserts the edge; else the best appearance similarity of u or v to the value that it gives instead
    beside the other one, if the two are different values. ``looks<block, attr, a, b, sim_a>``: pairs in both
    directions, logically different. Edges that no source asserts may arise.
    """
    by = ["block", "attr_l", "attr_r", "u", "v", "source"]
    right = looks.select("block", F.col("attr").alias("attr_r"), F.col("a").alias("v"), F.col("b").alias("v2"), "sim_a")
    left = looks.select("block", F.col("attr").alias("attr_l"), F.col("a").alias("u"), F.col("b").alias("u2"), "sim_a")
    from_right = links.join(right, ["block", "attr_r", "v"]).select("block", "attr_l", "attr_r", "u", F.col("v2").alias("v"), "source", F.col("sim_a").alias("p"))
    from_left = links.join(left, ["block", "attr_l", "u"]).select("block", "attr_l", "attr_r", F.col("u2").alias("u"), "v", "source", F.col("sim_a").alias("p"))
    every = links.select(*by, F.lit(1.0).alias("p")).union(from_right).union(from_left)
    return every.groupBy(*by).agg(F.max("p").alias("p"))
