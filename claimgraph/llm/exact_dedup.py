"""Exact deduplication by deterministic block naming, with DataFrame functions only.

A text is cut into blocks of a fixed number of characters. The distinct blocks are sorted (by a 64-bit hash, then by
content) and numbered; that integer names the block in every document. Then the names of adjacent blocks are paired,
the distinct pairs are sorted and numbered in turn, and so on until each document has one name. Equal names mean equal
texts: every number stands for one distinct content, whatever hashes collide.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from claimgraph.llm.text import SPACE, text_or_empty
from claimgraph.plans.scratch import discard, materialize

#: Hash ranges within which names are numbered; each holds 1/4096 of the distinct names.
RANGES = 4096


def normalised(text: Column) -> Column:
    return F.regexp_replace(text, f"[{SPACE}]+", " ")


def _numbered(distinct: DataFrame, order: list[str]) -> DataFrame:
    """Adds ``name``: the place of each row in the order (hash range, ``order``), counted over all ranges."""
    ranged = distinct.withColumn("_r", F.pmod(F.xxhash64(*order), F.lit(RANGES)))
    # offsets are RANGES rows at most, so the window over them and the broadcast are bounded
    offsets = ranged.groupBy("_r").count().select("_r", (F.sum("count").over(Window.orderBy("_r")) - F.col("count")).alias("_o"))
    place = F.row_number().over(Window.partitionBy("_r").orderBy(*order))
    return ranged.withColumn("_p", place).join(F.broadcast(offsets), "_r").withColumn("name", F.col("_o") + F.col("_p") - 1).drop("_r", "_p", "_o")


def _name_blocks(facts: DataFrame) -> DataFrame:
    """``<doc_id, sha, n_blocks, pos, block>`` -> the same with ``name`` in place of ``block``.

    The block texts are shuffled once, combined map-side: per hash, the sorted set of distinct blocks. Its size is 1
    but for a collision, and a block's rank in it is part of its name, so names never merge different blocks.
    """
    facts = facts.withColumn("h", F.xxhash64("block"))
    classes = facts.groupBy("h").agg(F.sort_array(F.collect_set("block")).alias("blocks"))
    sized = materialize(classes.select("h", F.size("blocks").alias("n"), F.when(F.size("blocks") > 1, F.col("blocks")).alias("blocks")), "names")
    names = _numbered(sized.select("h", F.explode(F.sequence(F.lit(0), F.col("n") - 1)).alias("rank")), ["h", "rank"])
    if sized.where("n > 1").isEmpty():
        ranked = facts.withColumn("rank", F.lit(0))
    else:
        clash = sized.where("n > 1").select("h", "blocks")
        ranked = facts.join(clash, "h", "left").withColumn("rank", F.coalesce((F.array_position("blocks", F.col("block")) - 1).cast("int"), F.lit(0)))
    return ranked.drop("block", "blocks").join(names, ["h", "rank"]).drop("h", "rank")


def name_documents(docs: DataFrame, text: str = "text", block_chars: int = 2048) -> DataFrame:
    """``<doc_id, text, ...>`` -> ``<doc_id, text_sha256, level, name>``: one row per input row.

    (level, name) is equal exactly where the normalised texts are. Null texts count as empty, an empty text is one
    empty block; rows that repeat a doc_id are kept apart by their text; extra columns are dropped; no row, no name.
    A null doc_id is an id like any other. The recursion has log2(blocks of the longest text) levels, each one small
    shuffle of integers written to the shared folder.
    """
    # each explode of one value keeps the planner from working its argument out again wherever it is used
    base = docs.select("doc_id", F.explode(F.array(normalised(text_or_empty(text)))).alias("_t"))
    cut = F.when(F.col("_t") == "", F.array(F.lit(""))).otherwise(F.regexp_extract_all("_t", F.lit(r"(?s).{1,%d}" % block_chars), F.lit(0)))
    whole = base.select("doc_id", F.sha2(F.col("_t"), 256).alias("sha"), F.explode(F.array(cut)).alias("_b"))
    facts = whole.select("doc_id", "sha", F.size("_b").alias("n_blocks"), F.posexplode("_b").alias("pos", "block"))
    level, now = 0, materialize(_name_blocks(facts), "level")
    # every input row has one block at position 0, so this is one row per input row
    rows = now.where("pos = 0").select("doc_id", "sha")
    done = now.where("n_blocks = 1").select("doc_id", "sha", F.lit(0).alias("level"), "name").distinct()
    longest = now.agg(F.max("n_blocks")).first()[0] or 1
    now = now.where("n_blocks > 1").distinct()
    keep = None
    while longest > 1:
        level, longest = level + 1, (longest + 1) // 2
        even = F.col("pos") % 2 == 0
        pairs = now.groupBy("doc_id", "sha", "n_blocks", F.floor(F.col("pos") / 2).cast("int").alias("pos")).agg(F.max(F.when(even, F.col("name"))).alias("a"), F.coalesce(F.max(F.when(~even, F.col("name"))), F.lit(-1)).alias("b"))
        pairs = materialize(pairs, "pairs")
        names = _numbered(pairs.select("a", "b").distinct(), ["a", "b"])
        named = materialize(pairs.join(names, ["a", "b"]).select("doc_id", "sha", F.ceil(F.col("n_blocks") / 2).cast("int").alias("n_blocks"), "pos", "name"), "level")
        discard(pairs)
        if keep is not None:
            discard(keep)
        done_here = materialize(named.where("n_blocks = 1").select("doc_id", "sha", F.lit(level).alias("level"), "name"), "named")
        done = done.union(done_here)
        keep, now = named, named.where("n_blocks > 1")
    return rows.join(done, (rows["doc_id"].eqNullSafe(done["doc_id"])) & (rows["sha"] == done["sha"])).select(rows["doc_id"], rows["sha"].alias("text_sha256"), "level", "name")


def exact_dedup(docs: DataFrame, text: str = "text", block_chars: int = 2048) -> DataFrame:
    """One row per document: ``doc_id, keep_id, group_size, kept, text_sha256``.

    Of equal texts the least doc_id stays; of rows that repeat that doc_id with that text all are marked kept, as
    they are one document. A null doc_id is never the least unless all ids of the group are null.
    """
    named = name_documents(docs, text, block_chars)
    groups = named.groupBy("level", "name").agg(F.min("doc_id").alias("keep_id"), F.count(F.lit(1)).alias("group_size"))
    return named.join(groups, ["level", "name"]).select("doc_id", "keep_id", "group_size", F.col("doc_id").eqNullSafe(F.col("keep_id")).alias("kept"), "text_sha256")
