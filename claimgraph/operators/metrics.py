"""Accuracy by pairs: precision, recall and F of matching values of two attributes and of clustering values of one."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from claimgraph.operators import blocks


def _prf(result: DataFrame, gold: DataFrame) -> DataFrame:
    """``<p, r, f>`` of two sets of rows; 0 results or gold pairs give null."""
    cols = gold.columns
    both = result.select(*cols).distinct().withColumn("mine", F.lit(1)).join(gold.distinct().withColumn("true", F.lit(1)), cols, "full_outer")
    n = both.agg(F.count("mine").alias("m"), F.count("true").alias("g"), F.count(F.when(F.col("mine").isNotNull() & F.col("true").isNotNull(), 1)).alias("b"))
    p, r = F.try_divide("b", "m"), F.try_divide("b", "g")
    return n.select(F.round(p, 9).alias("p"), F.round(r, 9).alias("r"), F.round(F.try_divide(2 * p * r, p + r), 9).alias("f"))


def cross_pairs(entities: DataFrame, left: str, right: str, by: str = "block") -> DataFrame:
    """``<block, u, v>``: values of the two attributes in one entity; ``entities<block, entity, attr, rep>``."""
    l = entities.where(F.col("attr") == left).select(by, "entity", F.col("rep").alias("u"))
    r = entities.where(F.col("attr") == right).select(by, "entity", F.col("rep").alias("v"))
    return l.join(r, [by, "entity"]).select(by, "u", "v").distinct()


def inner_pairs(values: DataFrame, attr: str, by: str = "block") -> DataFrame:
    """``<block, u, v>`` (u < v): values of one attribute in one cluster; ``values<block, value, attr, rep>``."""
    x = values.where(F.col("attr") == attr).select(by, "value", "rep").distinct()
    return x.withColumnRenamed("rep", "u").join(x.withColumnRenamed("rep", "v"), [by, "value"]).where("u < v").select(by, "u", "v").distinct()


def matching(entities: DataFrame, gold: DataFrame, left: str = "n", right: str = "p") -> DataFrame:
    return _prf(cross_pairs(entities, left, right), cross_pairs(gold, left, right))


def matchings(entities: DataFrame, gold: DataFrame, left: str = "n", rights: tuple[str, ...] = ("p", "a")) -> DataFrame:
    """``<measure, p, r, f>``: ``matching`` of ``left`` with each of ``rights``, block by block in arrays."""
    n = blocks.pair_counts(entities, gold, left, rights)
    p, r = F.try_divide("b", "m"), F.try_divide("b", "g")
    return n.select(F.concat(F.lit(f"{left}-"), "attr").alias("measure"), F.round(p, 9).alias("p"), F.round(r, 9).alias("r"), F.round(F.try_divide(2 * p * r, p + r), 9).alias("f"))


def clustering(values: DataFrame, gold: DataFrame, attr: str = "n") -> DataFrame:
    return _prf(inner_pairs(values, attr), inner_pairs(gold, attr))


def averages(measures: DataFrame, by: tuple[str, ...] = ("variant", "measure")) -> DataFrame:
    """``<by.., p, r, f, runs>``: means over data sets or runs of rows that have them; a null figure counts as 0."""
    return measures.groupBy(*by).agg(*[F.round(F.avg(F.coalesce(c, F.lit(0.0))), 9).alias(c) for c in "prf"], F.count(F.lit(1)).alias("runs"))


def gains(measures: DataFrame, over: str, by: tuple[str, ...] = ("measure",)) -> DataFrame:
    """Adds ``gain``: relative gain in F over variant ``over`` on the same measure; null where that has none."""
    base = measures.where(F.col("variant") == over).select(*by, F.col("f").alias("_f"))
    return measures.join(base, list(by), "left").withColumn("gain", F.round(F.try_divide(F.col("f") - F.col("_f"), F.col("_f")), 9)).drop("_f")


def labelled(frame: DataFrame, **labels: str) -> DataFrame:
    return frame.select(*[F.lit(v).alias(k) for k, v in labels.items()], *frame.columns)


def data_statistics(records: DataFrame) -> DataFrame:
    """One row: entities, sources, least and most sources an entity, records, distinct values, erroneous phones."""
    per = records.groupBy("entity").agg(F.count_distinct("source").alias("k"))
    span = per.agg(F.min("k").alias("min_sources"), F.max("k").alias("max_sources"))
    whole = records.agg(
        F.count_distinct("entity").alias("n_entities"), F.count_distinct("source").alias("n_sources"), F.count(F.lit(1)).alias("n_records"),
        F.count_distinct("n").alias("n_names"), F.count_distinct("p").alias("n_phones"), F.count_distinct("a").alias("n_addresses"), F.count_distinct(F.when(F.col("p_kind") > 0, F.col("p"))).alias("n_bad_phones"),
    )
    return whole.join(F.broadcast(span), F.lit(True))  # one row each


def partners(records: DataFrame, left: str, right: str) -> DataFrame:
    """``<violators, mean_partners>``: share of left values with several right ones, and how many those have."""
    k = records.select(left, right).where(F.col(left).isNotNull() & F.col(right).isNotNull()).groupBy(left).agg(F.count_distinct(right).alias("k"))
    return k.agg(F.round(F.avg((F.col("k") > 1).cast("double")), 9).alias("violators"), F.round(F.avg(F.when(F.col("k") > 1, F.col("k"))), 9).alias("mean_partners"))


def gold_entities(records: DataFrame, attrs: tuple[str, ...] = ("n", "p", "a")) -> DataFrame:
    """``<block, entity, attr, rep>``: true values, and for name and address their noisy spellings, of each entity.

    A noisy phone is a false value and belongs to none; another entity's value belongs to the other."""
    parts = [records.where((F.col(f"{x}_kind") == 0) | ((F.col(f"{x}_kind") == 2) & F.lit(x != "p"))).select("block", "entity", F.lit(x).alias("attr"), F.col(x).cast("string").alias("rep")) for x in attrs]
    out = parts[0]
    for x in parts[1:]:
        out = out.union(x)
    return out.distinct()


def gold_assignment(records: DataFrame, attrs: tuple[str, ...] = ("n", "p", "a")) -> DataFrame:
    """``<block, attr, rep, cluster>``: each value's least gold entity, or a cluster of its own."""
    owner = gold_entities(records, attrs).groupBy("block", "attr", "rep").agg(F.min("entity").alias("entity"))
    cells = F.explode(F.array(*[F.struct(F.lit(x).alias("attr"), F.col(x).cast("string").alias("rep")) for x in attrs])).alias("c")
    every = records.select("block", cells).select("block", "c.*").where("rep is not null").distinct()
    name = F.when(F.col("entity").isNotNull(), F.concat(F.lit("e"), F.col("entity"))).otherwise(F.concat("attr", F.lit(":"), "rep"))
    return every.join(owner, ["block", "attr", "rep"], "left").select("block", "attr", "rep", name.alias("cluster"))


def gold_owners(records: DataFrame, attrs: tuple[str, ...] = ("n", "p", "a")) -> DataFrame:
    """``<block, source, attrs.., <attr>_owner..>``: the entity to which each record's value belongs, null if to none; the
    wide form of ``gold_assignment``, for ``blocks.distances``."""
    own = [F.when((F.col(f"{x}_kind") == 0) | ((F.col(f"{x}_kind") == 2) & F.lit(x != "p")), F.col("entity").cast("long")).alias(f"{x}_owner") for x in attrs]
    return records.select(F.col("block").cast("long").alias("block"), F.col("source").cast("long").alias("source"), *[F.col(x).cast("long").alias(x) for x in attrs], *own)
