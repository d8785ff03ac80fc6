"""The k-partite graph of value representations: nodes and edges with their supporting sources."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def to_long(wide: DataFrame, attrs: Sequence[str], keep: Sequence[str] = ("source", "rec_id")) -> DataFrame:
    """Wide records -> ``<keep.., attr, rep>``; nulls are no claims, a repeated claim of a source counts once."""
    cells = F.explode(F.array(*[F.struct(F.lit(a).alias("attr"), F.col(a).cast("string").alias("rep")) for a in attrs])).alias("c")
    return wide.select(*keep, cells).select(*keep, "c.attr", "c.rep").where(F.col("rep").isNotNull()).dropDuplicates()


def explode_values(wide: DataFrame, cols: Sequence[str]) -> DataFrame:
    """A record with several values in a cell becomes the records of their combinations."""
    for c in cols:
        wide = wide.withColumn(c, F.explode_outer(c))
    return wide


def super_identifier(wide: DataFrame, cols: Sequence[str], name: str = "ident") -> DataFrame:
    """Several columns as one identifying value; null where all are."""
    any_ = F.coalesce(*[F.col(c).cast("string") for c in cols]).isNotNull()
    return wide.withColumn(name, F.when(any_, F.concat_ws("\u0001", *[F.coalesce(F.col(c).cast("string"), F.lit("")) for c in cols])))


def nodes(wide: DataFrame, attrs: Sequence[str], by: Sequence[str] = ()) -> DataFrame:
    """``<by.., attr, rep, n_src>``. Distinct (value, source) first: what is shuffled is combined map-side."""
    claims = to_long(wide, attrs, [*by, "source"])
    return claims.groupBy(*by, "attr", "rep").agg(F.count(F.lit(1)).alias("n_src"))


def asserted(wide: DataFrame, attrs: Sequence[str], by: Sequence[str] = (), pairs: Sequence[tuple[str, str]] | None = None) -> DataFrame:
    """``<by.., attr_l, attr_r, u, v, source>``: each source once per edge, whatever its records."""
    every = [(a, b) for i, a in enumerate(attrs) for b in attrs[i + 1 :]]
    chosen = [p for p in every if pairs is None or p in pairs or p[::-1] in pairs]
    cells = F.explode(F.array(*[F.struct(F.lit(a).alias("attr_l"), F.lit(b).alias("attr_r"), F.col(a).cast("string").alias("u"), F.col(b).cast("string").alias("v")) for a, b in chosen])).alias("e")
    return wide.select(*by, "source", cells).select(*by, "e.*", "source").where("u is not null and v is not null").dropDuplicates()


def edges(wide: DataFrame, attrs: Sequence[str], by: Sequence[str] = (), pairs: Sequence[tuple[str, str]] | None = None) -> DataFrame:
    """``<by.., attr_l, attr_r, u, v, n_src>``."""
    return asserted(wide, attrs, by, pairs).groupBy(*by, "attr_l", "attr_r", "u", "v").agg(F.count(F.lit(1)).alias("n_src"))


def source_weights(wide: DataFrame, key: str, attrs: Sequence[str], method: str = "uniform", table: DataFrame | None = None, by: Sequence[str] = ()) -> DataFrame:
    """``<source, weight>``: 1 each (``uniform``), given (``table``), or the share of a source's claims on a key's
    attributes that are those of most sources, ties the least value (``vote_accuracy``)."""
    if method == "uniform":
        return wide.select("source").distinct().withColumn("weight", F.lit(1.0))
    if method == "table":
        return wide.select("source").distinct().join(table.select("source", "weight"), "source", "left").withColumn("weight", F.coalesce("weight", F.lit(1.0)))
    if method != "vote_accuracy":
        raise ValueError(f"no such way to weigh sources: {method}")
    claims = asserted(wide, [key, *attrs], by, [(key, a) for a in attrs])
    votes = claims.groupBy(*by, "attr_r", "u", "v").agg(F.count(F.lit(1)).alias("k"))
    # the value of most votes, the least of equals: one aggregation, no sort
    best = votes.groupBy(*by, "attr_r", "u").agg(F.min(F.struct((-F.col("k")).alias("k"), "v")).alias("best"))
    told = claims.join(best, [*by, "attr_r", "u"])
    return told.groupBy("source").agg(F.avg((F.col("v") == F.col("best.v")).cast("double")).alias("weight"))


def weighted_edges(wide: DataFrame, attrs: Sequence[str], weights: DataFrame, by: Sequence[str] = ()) -> DataFrame:
    """Edges with the sum of ``weights<source, weight>`` in place of a count."""
    return asserted(wide, attrs, by).join(weights, "source").groupBy(*by, "attr_l", "attr_r", "u", "v").agg(F.sum("weight").alias("w"), F.count(F.lit(1)).alias("n_src"))


def source_bitmaps(wide: DataFrame, attrs: Sequence[str]) -> DataFrame:
    """Source sets as bitmaps for hub values: ``<attr, rep, n_src>`` from integer sources of any range."""
    claims = to_long(wide, attrs, ["source"]).withColumn("bucket", F.bitmap_bucket_number(F.col("source").cast("long") + 1))
    per = claims.groupBy("attr", "rep", "bucket").agg(F.bitmap_construct_agg(F.bitmap_bit_position(F.col("source").cast("long") + 1)).alias("bits"))
    return per.groupBy("attr", "rep").agg(F.sum(F.bitmap_count("bits")).alias("n_src"))
