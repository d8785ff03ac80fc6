"""Which records are compared at all: candidate pairs from keys that equal values share, verified, closed transitively."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from claimgraph.functions import similarity
from claimgraph.operators.components import connected_components
from claimgraph.plans.scratch import materialize


def near_numbers(df: DataFrame, col: str, rec: str, cut: float, extent: float, by: tuple[str, ...] = ()) -> DataFrame:
    """Pairs ``<rec_a, rec_b, sim>`` of records whose numbers are ``cut`` alike: a range join on buckets of the reach.

    Each side goes to its own bucket, one side to the next as well, so the join is an equality join.
    """
    reach = extent * (1 - cut)
    own = F.floor(F.col(col) / F.lit(reach))
    a = df.select(*by, F.col(rec).alias("rec_a"), F.col(col).alias("va"), F.explode(F.array(own - 1, own, own + 1)).alias("bucket"))
    b = df.select(*by, F.col(rec).alias("rec_b"), F.col(col).alias("vb"), own.alias("bucket"))
    sim = 1 - F.abs(F.col("va") - F.col("vb")) / F.lit(float(extent))
    return a.join(b, [*by, "bucket"]).where("rec_a < rec_b").withColumn("sim", sim).where(F.col("sim") >= cut).select(*by, "rec_a", "rec_b", "sim")


def candidates(records: DataFrame, cut: float = 0.95, extent: float = 10_000_000.0, by: tuple[str, ...] = ()) -> DataFrame:
    """``<rec_id, n, p, a>`` -> ``<rec_a, rec_b>`` by three rules: name and address alike, or the same phone and either.

    Distinct values are compared, not records, so that popular values cost one row each until the last join.
    """
    same_phone = records.where("p is not null").select(*by, F.col("rec_id").alias("rec_a"), "p").join(records.where("p is not null").select(*by, F.col("rec_id").alias("rec_b"), "p"), [*by, "p"]).where("rec_a < rec_b").select(*by, "rec_a", "rec_b")
    name = near_numbers(records.where("n is not null"), "n", "rec_id", cut, extent, by).drop("sim")
    address = near_numbers(records.where("a is not null"), "a", "rec_id", cut, extent, by).drop("sim")
    keys = [*by, "rec_a", "rec_b"]
    return name.join(address, keys).union(name.join(same_phone, keys)).union(address.join(same_phone, keys)).select(*keys).distinct()


def blocks(records: DataFrame, pairs: DataFrame) -> DataFrame:
    """``<rec_id, block>``: the least record id reachable; a record without a partner is a block."""
    found = connected_components(pairs.select(F.col("rec_a").alias("u"), F.col("rec_b").alias("v")))
    return records.select("rec_id").distinct().join(found, F.col("rec_id") == F.col("id"), "left").select("rec_id", F.coalesce("component", "rec_id").alias("block"))


def text_keys(reps: DataFrame, rare: int = 2) -> DataFrame:
    """``<rec_id, n, p, a>`` -> ``<rec_id, key>``: two of phone digits, address numbers and a name's ``rare`` rarest words.

    Each rule of ``text_candidates`` asks for two attributes to be alike, so a key joins two: what many records share,
    a word or a phone, is in no key by itself. Words are ranked by the records that have them, ties by the word.
    """
    words = reps.where("n is not null").select("rec_id", F.explode(F.array_distinct(F.split("n", " "))).alias("word"))
    common = words.groupBy("word").agg(F.count(F.lit(1)).alias("df"))
    # the words of a name: a few rows a window
    ranked = words.join(common, "word").withColumn("r", F.row_number().over(Window.partitionBy("rec_id").orderBy("df", "word"))).where(F.col("r") <= rare)
    word = ranked.groupBy("rec_id").agg(F.collect_list(F.concat(F.lit("w"), "word")).alias("words"))
    phone, numbers = F.concat(F.lit("p"), F.nullif(similarity.digits(F.col("p")), F.lit(""))), F.concat(F.lit("a"), F.nullif(F.concat_ws(" ", similarity.numbers(F.col("a"))), F.lit("")))
    parts = reps.join(word, "rec_id", "left").select("rec_id", F.coalesce("words", F.array().cast("array<string>")).alias("words"), phone.alias("d"), numbers.alias("m"))
    keys = F.concat(F.transform("words", lambda w: F.concat_ws("|", w, F.coalesce("d", F.lit("")))), F.transform("words", lambda w: F.concat_ws("|", w, F.coalesce("m", F.lit("")))), F.array(F.concat("d", F.lit("|"), "m")))
    return parts.select("rec_id", F.explode(F.array_distinct(keys)).alias("key")).where("key is not null and not endswith(key, '|')")


def text_reps(records: DataFrame) -> DataFrame:
    """Records that are alike to the letter are one: ``<n, p, a, rec_id>`` with the least id."""
    return records.groupBy("n", "p", "a").agg(F.min("rec_id").alias("rec_id"))


def text_candidates(reps: DataFrame, cut: float = 0.9, rare: int = 2) -> DataFrame:
    """``<rec_a, rec_b, s_n, s_p, s_a>``: pairs that a rule puts together: names and addresses alike, or the same phone
    and either. Alike: Jaro-Winkler at ``cut`` or above, of addresses with the same numbers. Null is like nothing."""
    keys = text_keys(reps, rare)
    pairs = keys.withColumnRenamed("rec_id", "rec_a").join(keys.withColumnRenamed("rec_id", "rec_b"), "key").where("rec_a < rec_b").select("rec_a", "rec_b").distinct()
    a, b = (reps.select(F.col("rec_id").alias(f"rec_{k}"), *[F.col(c).alias(f"{c}_{k}") for c in "npa"]) for k in "ab")
    both = pairs.join(a, "rec_a").join(b, "rec_b")
    s_p = similarity.phone_logical(F.col("p_a"), F.col("p_b"))
    s_a = similarity.address_logical(F.col("a_a"), F.col("a_b"), similarity.jaro_winkler("a_a", "a_b"))
    told = both.select("rec_a", "rec_b", similarity.jaro_winkler("n_a", "n_b").alias("s_n"), s_p.alias("s_p"), s_a.alias("s_a"))
    name, phone, address = (F.coalesce(F.col(c) >= x, F.lit(False)) for c, x in (("s_n", cut), ("s_p", 1.0), ("s_a", cut)))
    return told.where((name & address) | (name & phone) | (address & phone))


def text_blocks(records: DataFrame, cut: float = 0.9) -> DataFrame:
    """``records`` with ``block``: the least record id that the rules reach, transitively."""
    reps = materialize(text_reps(records), "reps")
    found = blocks(reps, text_candidates(reps, cut))
    named = reps.join(found, "rec_id").select(*[F.col(c).alias(f"_{c}") for c in "npa"], "block")
    same = [F.col(c).eqNullSafe(F.col(f"_{c}")) for c in "npa"]
    return records.drop("block").join(named, same[0] & same[1] & same[2]).drop("_n", "_p", "_a")


def block_sizes(assigned: DataFrame) -> DataFrame:
    """``<n_nodes, n_blocks>`` from ``<block, attr, rep>``."""
    return assigned.groupBy("block").agg(F.count(F.lit(1)).alias("n_nodes")).groupBy("n_nodes").agg(F.count(F.lit(1)).alias("n_blocks"))
