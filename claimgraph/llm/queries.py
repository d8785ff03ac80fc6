"""The registered queries of the text operators and the SQL that checks them where SQL can."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from claimgraph.llm import decontaminate, exact_dedup, language, lm_score, mixing, near_dedup, substring_dedup, token_files, toxicity, warc
from claimgraph.llm.text import fold


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op3_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    plan = mixing.schedule(_table(spark, sf_dir, "documents"))
    return plan.select("doc_id", "size", "source_size", F.round("target", 6).alias("target"), "taken", F.round("finish", 9).alias("virtual_finish"))


def op5_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring_dedup.remove_repeats(_table(spark, sf_dir, "documents"), texts=False).drop("kept")


def op6_lm_score(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    scored = lm_score.score(docs, docs.where(fold("doc_id", 10) != 0))
    return scored.withColumn("held_out", fold("doc_id", 10) == 0)


def op7_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    found = language.identify(docs.select("doc_id", "text"), language.train(docs))
    return found.select("doc_id", (fold("doc_id", 4) == 2).alias("held_out"), "lang_pred", "score")


def op9_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.matches(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark"))


def op8_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.exact_dedup(_table(spark, sf_dir, "documents"))


def op1_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    scored = toxicity.score(docs, toxicity.train(docs, _table(spark, sf_dir, "labels")))
    return scored.select("doc_id", (fold("doc_id", 5) == 0).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def op2_simhash_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = near_dedup.near_duplicates(_table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def op4_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    manifest = warc.write_warc(_table(spark, sf_dir, "pages"))
    return warc.read_warc(manifest, payloads=False).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def tokenizer_path() -> str:
    from claimgraph import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def op10_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_files.read_tokens(token_files.write_tokens(_table(spark, sf_dir, "documents"), tokenizer_path()))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_toxicity": op1_toxicity,
    "op2_simhash_dedup": op2_simhash_dedup,
    "op3_mixing": op3_mixing,
    "op4_warc": op4_warc,
    "op5_substring_dedup": op5_substring_dedup,
    "op6_lm_score": op6_lm_score,
    "op7_language_id": op7_language_id,
    "op8_exact_dedup": op8_exact_dedup,
    "op9_decontamination": op9_decontamination,
    "op10_token_files": op10_token_files,
}

ORACLES: dict[str, str] = {
    "op3_mixing": r"""
WITH sized AS (
  SELECT doc_id, source, md5(concat_ws('|', coalesce(doc_id::VARCHAR, ''), 'mix')) AS ord,
         len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))::BIGINT AS size
  FROM documents),
per AS (
  SELECT source, sum(size)::BIGINT AS source_size,
         [3, 1, 2][1 + (row_number() OVER (ORDER BY source ASC NULLS LAST) - 1) % 3]::BIGINT AS weight
  FROM sized GROUP BY source),
ranked AS (
  SELECT *, source_size * 2.0::DOUBLE / weight AS full_at, sum(source_size) OVER ()::DOUBLE * 1.5::DOUBLE AS budget FROM per),
shared AS (
  SELECT *, (budget - coalesce(sum(source_size) OVER (ORDER BY full_at, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::DOUBLE * 2.0::DOUBLE)
    / sum(weight) OVER (ORDER BY full_at, source NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS share FROM ranked),
quota AS (
  SELECT source, source_size, least(source_size * 2.0::DOUBLE, weight * max(share) OVER ()) AS target, floor(budget)::BIGINT AS budget FROM shared),
queue AS (
  SELECT d.doc_id, d.source, d.ord, d.size, q.source_size, q.target, q.budget,
         sum(d.size) OVER (PARTITION BY d.source ORDER BY d.ord, d.doc_id, d.size ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) - d.size AS before,
         row_number() OVER () AS row
  FROM sized d JOIN quota q ON d.source IS NOT DISTINCT FROM q.source),
passes AS (
  SELECT *, before + k * source_size AS first, greatest(0, least(size, floor(target) - before - k * source_size))::BIGINT AS served
  FROM queue, (VALUES (0), (1)) AS p(k) WHERE size > 0 AND before + k * source_size < target),
packets AS (
  SELECT row, source, before, budget, 2 * k AS packet, served AS words, (first + served)::DOUBLE / target AS ends FROM passes WHERE served > 0
  UNION ALL SELECT row, source, before, budget, 2 * k + 1, size - served, (first + size)::DOUBLE / target FROM passes WHERE size > served),
sent AS (
  SELECT row, greatest(0, least(words, budget - (sum(words) OVER (ORDER BY ends, source NULLS LAST, before, packet ROWS UNBOUNDED PRECEDING) - words))) AS sent FROM packets)
SELECT doc_id, size, source_size, round(target, 6) AS target, coalesce((SELECT sum(sent) FROM sent WHERE sent.row = queue.row), 0)::BIGINT AS taken,
       round(CASE WHEN target > 0 THEN (before + size) / target END, 9) AS virtual_finish
FROM queue""",
    "op4_warc": r"""
WITH p AS (SELECT page_id, strlen(coalesce(html, ''))::BIGINT AS payload_bytes, sha256(coalesce(html, '')) AS payload_digest FROM pages),
m AS (SELECT *, min(page_id) OVER (PARTITION BY payload_digest) AS first FROM p)
SELECT page_id, payload_bytes, payload_digest,
       CASE WHEN payload_bytes < 100 OR first = page_id THEN 'response' ELSE 'revisit' END AS record_type,
       CASE WHEN payload_bytes >= 100 AND first <> page_id THEN first END AS refers_to
FROM m""",
    "op8_exact_dedup": r"""
WITH t AS (SELECT doc_id, regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g') AS norm FROM documents),
g AS (SELECT norm, min(doc_id) AS keep_id, count(*) AS group_size FROM t GROUP BY norm)
SELECT t.doc_id, g.keep_id, g.group_size, t.doc_id IS NOT DISTINCT FROM g.keep_id AS kept, sha256(t.norm) AS text_sha256
FROM t JOIN g USING (norm)""",
}
