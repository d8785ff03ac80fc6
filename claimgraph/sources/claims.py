"""Claim views over the given tables: wide records of sources, one scan each, dimension tables joined by broadcast."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from claimgraph.functions.hashing import uniform

#: Size of the value domain, entities a block, sources.
EXTENT, ENTITIES, SOURCES = 10_000_000, 4, 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _true(first: Column, slot: Column, var: float) -> Column:
    """The true value of a slot, of a block whose first is given."""
    return (first + slot * F.lit(int(EXTENT * var / ENTITIES))) % EXTENT


def listings(spark: SparkSession, sf_dir: str, *, n_sources: int = SOURCES, provide: float = 0.8, var: float = 0.5, p_same: float | dict = 0.8, p_exist: float | dict = 0.1, noise: float = 0.05, attrs: tuple[str, ...] = ("n", "p", "a"), run: int = 0, violate: float = 0.0, partners: int = 2, shared: float = 0.0, sharers: int = 2) -> DataFrame:
    """Generated records: customers are the entities, nations the sources.

    ``<block, entity, source, rec_id, n, p, a, n_kind, p_kind, a_kind>``; kinds: 0 true, 1 another entity's, 2 noise.
    Every choice is an md5-uniform of (entity, source, attribute), so any engine rebuilds the rows. With ``violate``
    a share of entities has ``partners`` true values of the last attribute, of which each source gives one; with
    ``shared`` in a share of blocks the first ``sharers`` entities have one true value of it.
    """
    share = lambda x, a: x.get(a, 0.0) if isinstance(x, dict) else x
    entities = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("entity"), F.floor(F.col("c_custkey") / ENTITIES).alias("block"), (F.col("c_custkey") % ENTITIES).alias("slot"))
    # what is drawn for a block is worked out before the sources multiply the rows; the small table is dealt, as one file is one task
    entities = entities.repartition(2 * spark.sparkContext.defaultParallelism, "block")
    entities = entities.withColumns({f"_first_{a}": F.floor(uniform(F.col("block"), a, "base", run) * EXTENT) for a in attrs})
    # sources are a few rows of a dimension table
    sources = table(spark, sf_dir, "nation").where(F.col("n_nationkey") < n_sources).select(F.col("n_nationkey").alias("source"))
    rows = entities.join(F.broadcast(sources), F.lit(True), "inner").where(uniform(F.col("entity"), F.col("source"), "rec", "provide", run) < provide)
    u = lambda a, what: uniform(F.col("entity"), F.col("source"), a, what, run)
    kinds = {}
    for a in attrs:
        kind, exist = F.when(u(a, "same") < share(p_same, a), 0), 0.0 if a == "n" else share(p_exist, a)
        kinds[f"{a}_kind"] = (kind.when(u(a, "exist") < exist, 1) if exist > 0 else kind).otherwise(2)
    # a column of its own, as values and kinds both read it
    rows = rows.withColumns(kinds)
    out = [F.col("block"), F.col("entity"), F.col("source"), (F.col("entity") * 100 + F.col("source")).alias("rec_id")]
    for a in attrs:
        first, slot, kind = F.col(f"_first_{a}"), F.col("slot"), F.col(f"{a}_kind")
        other = (slot + 1 + F.floor(u(a, "which") * (ENTITIES - 1))) % ENTITIES
        false = _true(first, other, var)
        if shared and a == attrs[-1]:
            slot = F.when((uniform(F.col("block"), a, "shares", run) < shared) & (slot < sharers), F.lit(0)).otherwise(slot)
        true = _true(first, slot, var)
        if violate and a == attrs[-1]:
            second = F.floor(u(a, "partner") * partners)
            true = F.when(uniform(F.col("entity"), a, "violates", run) < violate, (true + second * F.lit(int(EXTENT / 7))) % EXTENT).otherwise(true)
        noisy = F.greatest(F.lit(0), F.least(F.lit(EXTENT), true + F.floor((2 * u(a, "noise") - 1) * F.lit(EXTENT * noise))))
        out.append(F.when(kind == 0, true).when(kind == 1, false).otherwise(noisy).cast("long").alias(a))
    return rows.select(*out, *[F.col(k) for k in kinds])


def _letters(key: Column, n: int) -> Column:
    return F.translate(F.substring(F.md5(key), 1, n), "0123456789abcdef", "abcdefghijklmnop")


def text_listings(spark: SparkSession, sf_dir: str, *, provide: float = 0.3) -> DataFrame:
    """Listings of text: ``<zip, entity, source, rec_id, n, p, a, n_kind, p_kind, a_kind>``, kinds as in ``listings``.

    Names are misspelt or shortened, phones written in two ways, streets abbreviated; some records have the name, phone
    or number of another business, and phones and addresses may be missing.
    """
    c = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("entity"), F.col("c_nationkey").alias("zip"))
    sources = table(spark, sf_dir, "nation").where(F.col("n_nationkey") < SOURCES).select(F.col("n_nationkey").alias("source"))
    rows = c.join(F.broadcast(sources), F.lit(True), "inner").where(uniform(F.col("entity"), F.col("source"), "rec", "text") < provide)
    u = lambda what: uniform(F.col("entity"), F.col("source"), what, "text")
    e, other = F.col("entity"), F.col("entity") + 1 - 2 * (F.col("entity") % 2)
    salted = lambda salt, x, n: _letters(F.concat(F.lit(f"{salt}|"), x.cast("string")), n)
    kind = lambda x: F.element_at(F.array(*[F.lit(k) for k in ("cafe", "shop", "books", "bank")]), (x % 4 + 1).cast("int"))
    name = lambda x, n=6: F.concat_ws(" ", salted("first", x, 7), salted("second", x, n), kind(x))
    n = F.when(u("name") < 0.7, name(e)).when(u("name") < 0.85, name(e, 5)).when(u("name") < 0.95, F.concat_ws(" ", salted("first", e, 7), salted("second", e, 6))).otherwise(name(other))
    d = F.lpad(((F.when(u("phone") < 0.8, e).otherwise(other) * 7919 + 13) % 10_000_000).cast("string"), 7, "0")
    p = F.when(F.col("source") % 2 == 0, F.concat(F.lit("(201) "), F.substring(d, 1, 3), F.lit("-"), F.substring(d, 4, 4))).otherwise(F.concat(F.lit("201-"), F.substring(d, 1, 3), F.lit("-"), F.substring(d, 4, 4)))
    number = 1 + (F.when(u("addr") < 0.75, e).otherwise(other) * 37) % 900
    style = F.when(u("addr") < 0.6, "st").otherwise("street")
    street = salted("street", F.floor(e / 8), 6)
    a = F.concat_ws(" ", number.cast("string"), street, style)
    return rows.select(
        "zip", "entity", "source", (e * 100 + F.col("source")).alias("rec_id"), n.alias("n"), F.when(u("phone") < 0.9, p).alias("p"), F.when(u("addr") < 0.8, a).alias("a"),
        F.when(u("name") < 0.7, 0).when(u("name") < 0.95, 2).otherwise(1).alias("n_kind"), F.when(u("phone") < 0.8, 0).otherwise(1).alias("p_kind"), F.when(u("addr") < 0.75, 0).otherwise(1).alias("a_kind"),
    )


def pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``<source, rec_id, title, path_id, lead>``: host, lower-cased title, language and number of the path, first paragraph."""
    p = table(spark, sf_dir, "pages")
    return p.select(
        F.regexp_extract("url", r"^https?://([^/]+)/", 1).alias("source"), F.col("page_id").alias("rec_id"),
        F.lower(F.regexp_extract("html", r"<title>([^<]*)</title>", 1)).alias("title"), F.regexp_extract("url", r"^https?://[^/]+/([a-z]+/[0-9]+)", 1).alias("path_id"),
        F.regexp_extract("html", r"<p>([^<]*)</p>", 1).alias("lead"),
    )


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``<source, rec_id, lang, digest, folded>``: md5 of the whole text, and of the text with case and white space folded."""
    squeezed = F.trim(F.regexp_replace(F.translate("text", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"), r"[\x20\x09-\x0D]+", " "))
    return table(spark, sf_dir, "documents").select("source", F.col("doc_id").alias("rec_id"), "lang", F.md5("text").alias("digest"), F.md5(squeezed).alias("folded"))


def supply(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``<source, p_name, p_brand, p_type>`` from lineitem and part; Catalyst broadcasts part where its size allows."""
    part = table(spark, sf_dir, "part").select("p_partkey", "p_name", "p_brand", "p_type")
    return table(spark, sf_dir, "lineitem").select("l_suppkey", "l_partkey").join(part, F.col("l_partkey") == F.col("p_partkey")).select(F.col("l_suppkey").alias("source"), "p_name", "p_brand", "p_type")


def orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = table(spark, sf_dir, "customer").select("c_custkey", "c_name", "c_mktsegment")
    o = table(spark, sf_dir, "orders").select("o_custkey", "o_orderpriority", "o_orderstatus")
    return o.join(c, F.col("o_custkey") == F.col("c_custkey")).select(F.col("o_orderpriority").alias("source"), F.col("c_custkey").alias("rec_id"), "c_name", "o_orderstatus", "c_mktsegment")


def turns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Records with several values in one cell: the words of a turn."""
    return table(spark, sf_dir, "conversations").select(F.col("role").alias("source"), "conv_id", F.array_distinct(F.split(F.lower("text"), r"\s+")).alias("words"))
