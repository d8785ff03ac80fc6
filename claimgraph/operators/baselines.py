"""The three conventional methods: pairwise linkage, support-weighted fusion, and linkage followed by voting.

All work inside blocks of records ``<block, rec_id, source, n, p, a>`` with numeric n and a, exact p.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from claimgraph.operators import blocks
from claimgraph.operators.components import connected_components
from claimgraph.operators.graph import edges

EXTENT, CUT = 10_000_000.0, 0.95


def _sim(a: Column, b: Column, attr: str) -> Column:
    """Null where a value is missing; alike below the cut counts as 0."""
    if attr == "p":
        return (a == b).cast("double")
    s = 1 - F.abs(a - b) / F.lit(EXTENT)
    return F.when(s >= CUT, s).when(s.isNotNull(), F.lit(0.0))


def linked_pairs(records: DataFrame, attrs: tuple[str, ...] = ("n", "p", "a"), link: float = 0.85) -> DataFrame:
    """``<block, rec_a, rec_b, sim>``: mean similarity over the attributes that both records have, ``link`` or more."""
    side = lambda s: records.select("block", F.col("rec_id").alias(f"rec_{s}"), *[F.col(x).alias(f"{x}_{s}") for x in attrs])
    sims = [_sim(F.col(f"{x}_a"), F.col(f"{x}_b"), x) for x in attrs]
    total = sum((F.coalesce(s, F.lit(0.0)) for s in sims), F.lit(0.0))
    n = sum((s.isNotNull().cast("int") for s in sims), F.lit(0))
    pairs = side("a").join(side("b"), "block").where("rec_a < rec_b").withColumn("sim", F.try_divide(total, n))
    return pairs.where(F.col("sim") >= link - 1e-9).select("block", "rec_a", "rec_b", "sim")


def threshold_link(records: DataFrame, attrs: tuple[str, ...] = ("n", "p", "a"), link: float = 0.85) -> DataFrame:
    """``<block, entity, attr, rep>``: linked records, transitively, are an entity; entity: its least record."""
    whole = blocks.link(records, attrs, least=link, extent=EXTENT, cut=CUT)
    cells = F.explode(F.array(*[F.struct(F.lit(x).alias("attr"), F.col(x).cast("string").alias("rep")) for x in attrs])).alias("c")
    return whole.select("block", "entity", "source", cells).select("block", "entity", "source", "c.*").where("rep is not null").distinct()


def same_values(linked: DataFrame, same: float = 0.95, exact: tuple[str, ...] = ("p",)) -> DataFrame:
    """Values of an entity that are ``same`` alike, transitively, are one: ``<block, entity, attr, rep, value>``.

    On a line, values alike by distance are joined by their gaps: sorted, a gap beyond the cut begins a new value."""
    v = linked.select("block", "entity", "attr", "rep").distinct().withColumn("x", F.col("rep").cast("double"))
    order = Window.partitionBy("block", "entity", "attr").orderBy("x")
    gap = F.col("x") - F.lag("x").over(order)
    starts = F.when(gap.isNull() | F.col("attr").isin(*exact) | (1 - gap / F.lit(EXTENT) < same), 1).otherwise(0)
    marked = v.withColumn("s", starts)
    run = marked.withColumn("g", F.sum("s").over(order.rowsBetween(Window.unboundedPreceding, Window.currentRow)))
    least = F.min("x").over(Window.partitionBy("block", "entity", "attr", "g"))
    return run.select("block", "entity", "attr", "rep", least.cast("bigint").cast("string").alias("value"))


def linked_values(linked: DataFrame, same: float = 0.95) -> DataFrame:
    """``<block, value, attr, rep>``: the values of linked entities, each within its entity."""
    return same_values(linked, same).select("block", F.concat_ws("|", F.col("entity").cast("string"), "value").alias("value"), "attr", "rep")


def link_text(reps: DataFrame, pairs: DataFrame, link: float = 0.85) -> DataFrame:
    """``<rec_id, entity>``: records of text whose mean similarity over the attributes both have is ``link`` or more,
    transitively. ``pairs<rec_a, rec_b, s_n, s_p, s_a>``: candidates, so no block is joined with itself."""
    parts = [F.col(c) for c in ("s_n", "s_p", "s_a")]
    mean = F.try_divide(sum((F.coalesce(s, F.lit(0.0)) for s in parts), F.lit(0.0)), sum((s.isNotNull().cast("int") for s in parts), F.lit(0)))
    found = connected_components(pairs.where(mean >= link - 1e-9).select(F.col("rec_a").alias("u"), F.col("rec_b").alias("v")))
    return reps.join(found, F.col("rec_id") == F.col("id"), "left").select("rec_id", F.coalesce("component", "rec_id").alias("entity"))


def link_vote(records: DataFrame, attrs: tuple[str, ...] = ("n", "p", "a"), link: float = 0.85) -> DataFrame:
    """``<block, entity, attr, rep, n_src>``: per entity and attribute the value most sources give; ties: the least."""
    return votes(threshold_link(records, attrs, link))


def votes(linked: DataFrame) -> DataFrame:
    """``link_vote`` of the rows of ``threshold_link``, of which each source has a value of an entity once."""
    counted = linked.groupBy("block", "entity", "attr", "rep").agg(F.count("source").alias("n_src"))
    top = Window.partitionBy("block", "entity", "attr").orderBy(F.col("n_src").desc(), "rep")
    return counted.withColumn("r", F.row_number().over(top)).where("r = 1").drop("r")


def support_fuse(records: DataFrame, attrs: tuple[str, ...] = ("n", "p", "a")) -> DataFrame:
    """``<block, key, attr, rep, support>``: each key value takes the value of most support from like values.

    Support of a candidate: sources of each value that the key has, times its similarity to the candidate.
    Ties: the least value. Source accuracy and copying are left out.
    """
    key = attrs[0]
    e = edges(records, list(attrs), ["block"], [(key, x) for x in attrs[1:]]).select("block", F.col("u").alias("key"), F.col("attr_r").alias("attr"), F.col("v").alias("rep"), "n_src")
    other = e.select("block", "key", "attr", F.col("rep").alias("rep2"), F.col("n_src").alias("w"))
    x, y = F.col("rep").try_cast("double"), F.col("rep2").try_cast("double")  # text is alike to itself alone
    s = 1 - F.abs(x - y) / F.lit(EXTENT)
    sim = F.when(F.col("rep") == F.col("rep2"), 1.0).when((F.col("attr") != "p") & (s >= CUT), s).otherwise(0.0)
    fused = e.join(other, ["block", "key", "attr"]).groupBy("block", "key", "attr", "rep").agg(F.sum(F.col("w") * sim).alias("support"))
    fused = fused.withColumn("support", F.round("support", 9))
    top = Window.partitionBy("block", "key", "attr").orderBy(F.col("support").desc(), "rep")
    return fused.withColumn("r", F.row_number().over(top)).where("r = 1").drop("r")


def fuse_entities(fused: DataFrame) -> DataFrame:
    """Keys that take one value share an entity, over all attributes: ``<block, entity, attr, rep>``."""
    key = F.xxhash64("block", F.lit("key"), "key")
    value = F.xxhash64("block", "attr", "rep")
    named = blocks.join_ends(fused.select("block", "key", "attr", "rep", key.alias("u"), value.alias("v"))).withColumnRenamed("component", "entity")
    return named.select("block", "entity", F.lit("n").alias("attr"), F.col("key").alias("rep")).union(named.select("block", "entity", "attr", "rep")).distinct()
