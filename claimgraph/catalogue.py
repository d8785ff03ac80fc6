"""The registered queries over the given tables, and the SQL that checks them where SQL can."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from claimgraph import oracles as o
from claimgraph.functions import similarity as sim
from claimgraph.operators import baselines, blocking, blocks, cluster, distance, graph, metrics, softmatch
from claimgraph.operators.components import connected_components
from claimgraph.plans.scratch import materialize
from claimgraph.sources import claims
from claimgraph.spec import LISTINGS, TEXT, AttributeSpec, Schema

ATTRS = ("n", "p", "a")
PAIRS = [("n", "p"), ("n", "a"), ("p", "a")]
QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None) -> Callable:
    def add(f: Callable[[SparkSession, str], DataFrame]) -> Callable:
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return add


def _nine(df: DataFrame, *cols: str) -> DataFrame:
    return df.withColumns({c: F.round(c, 9) for c in cols})


# ---- views and graph


@query("claims_listings", o.with_(o.LISTINGS, "SELECT * FROM listings"))
def claims_listings(spark, d):
    return claims.listings(spark, d)


@query("claims_pages", r"""SELECT regexp_extract(url, '^https?://([^/]+)/', 1) AS source, page_id AS rec_id, lower(regexp_extract(html, '<title>([^<]*)</title>', 1)) AS title,
  regexp_extract(url, '^https?://[^/]+/([a-z]+/[0-9]+)', 1) AS path_id, regexp_extract(html, '<p>([^<]*)</p>', 1) AS lead FROM pages""")
def claims_pages(spark, d):
    return claims.pages(spark, d)


@query("claims_docs", r"SELECT source, doc_id AS rec_id, lang, md5(text) AS digest, md5(trim(regexp_replace(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+', ' ', 'g'))) AS folded FROM documents")
def claims_docs(spark, d):
    return claims.documents(spark, d)


@query("edge_support_docs", "WITH f AS (" + ORACLES["claims_docs"] + ") SELECT folded, digest, count(DISTINCT source) AS n_src FROM f GROUP BY ALL")
def edge_support_docs(spark, d):
    """Spellings of a text that differ in case and white space alone, and how many sources have each."""
    return graph.edges(claims.documents(spark, d), ["folded", "digest"]).select(F.col("u").alias("folded"), F.col("v").alias("digest"), "n_src")


@query("claims_text", o.with_(o.TEXT, "SELECT * FROM tl"))
def claims_text(spark, d):
    return claims.text_listings(spark, d)


SUPPLY = "sup AS (SELECT l_suppkey AS source, p_name, p_brand, p_type FROM lineitem JOIN part ON l_partkey = p_partkey)"


@query("claims_supply", o.with_(SUPPLY, "SELECT * FROM sup"))
def claims_supply(spark, d):
    return claims.supply(spark, d)


@query("claims_orders", "SELECT o_orderpriority AS source, c_custkey AS rec_id, c_name, o_orderstatus, c_mktsegment FROM orders JOIN customer ON o_custkey = c_custkey")
def claims_orders(spark, d):
    return claims.orders(spark, d)


@query("claims_turns_exploded", r"SELECT role AS source, conv_id, token_rep FROM (SELECT role, conv_id, unnest(list_distinct(regexp_split_to_array(lower(text), '\s+'))) AS token_rep FROM conversations)")
def claims_turns_exploded(spark, d):
    return graph.explode_values(claims.turns(spark, d), ["words"]).select("source", "conv_id", F.col("words").alias("token_rep"))


@query("claims_filtered_block", o.with_(o.LISTINGS, "SELECT block, count(*) AS n_records, count(DISTINCT source) AS n_sources FROM listings WHERE block BETWEEN 3 AND 40 AND source IN (1, 2, 3, 5, 8) GROUP BY block"))
def claims_filtered_block(spark, d):
    kept = claims.listings(spark, d).where(F.col("block").between(3, 40) & F.col("source").isin(1, 2, 3, 5, 8))
    return kept.groupBy("block").agg(F.count(F.lit(1)).alias("n_records"), F.count_distinct("source").alias("n_sources"))


@query("super_identifier", "SELECT concat_ws(chr(1), p_brand, p_type) AS ident, count(*) AS n_parts FROM part GROUP BY 1")
def super_identifier(spark, d):
    return graph.super_identifier(claims.table(spark, d, "part"), ["p_brand", "p_type"]).groupBy("ident").agg(F.count(F.lit(1)).alias("n_parts"))


@query("node_support", o.with_(SUPPLY, " UNION ALL ".join(f"SELECT '{a}' AS attr, {a} AS rep, count(DISTINCT source) AS n_src FROM sup GROUP BY 2" for a in ("p_name", "p_brand", "p_type"))))
def node_support(spark, d):
    return graph.nodes(claims.supply(spark, d), ["p_name", "p_brand", "p_type"])


@query("node_support_bitmap", ORACLES["node_support"])
def node_support_bitmap(spark, d):
    return graph.source_bitmaps(claims.supply(spark, d), ["p_name", "p_brand", "p_type"])


def _edge_sql(rel: str, attrs: list[str]) -> str:
    return " UNION ALL ".join(f"SELECT '{a}' AS attr_l, '{b}' AS attr_r, {a} AS u, {b} AS v, count(DISTINCT source) AS n_src FROM {rel} WHERE {a} IS NOT NULL AND {b} IS NOT NULL GROUP BY 3, 4" for i, a in enumerate(attrs) for b in attrs[i + 1 :])


@query("edge_support", o.with_(SUPPLY, _edge_sql("sup", ["p_name", "p_brand", "p_type"])))
def edge_support(spark, d):
    return graph.edges(claims.supply(spark, d), ["p_name", "p_brand", "p_type"])


@query("edge_support_pages", o.with_(f"pg AS ({ORACLES['claims_pages']})", _edge_sql("pg", ["title", "path_id", "lead"])))
def edge_support_pages(spark, d):
    return graph.edges(claims.pages(spark, d), ["title", "path_id", "lead"])


@query("edge_support_weighted", o.with_(SUPPLY + ", wt AS (SELECT s_suppkey AS source, round(s_acctbal * 100)::BIGINT + 100000 AS weight FROM supplier)", "SELECT 'p_brand' AS attr_l, 'p_type' AS attr_r, p_brand AS u, p_type AS v, count(*) AS n_src, round(sum(weight)::BIGINT / 1100000.0::DOUBLE, 6) AS w FROM (SELECT DISTINCT source, p_brand, p_type FROM sup) JOIN wt USING (source) GROUP BY p_brand, p_type"))
def edge_support_weighted(spark, d):
    """Weights are whole cents, so that sums do not depend on their order."""
    w = claims.table(spark, d, "supplier").select(F.col("s_suppkey").alias("source"), (F.round(F.col("s_acctbal") * 100).cast("long") + 100000).alias("weight"))
    return graph.weighted_edges(claims.supply(spark, d), ["p_brand", "p_type"], w).withColumn("w", F.round(F.col("w") / 1100000, 6))


@query("source_weights", o.with_(o.CLAIMS, "SELECT source, round(avg(CASE WHEN v = best THEN 1.0::DOUBLE ELSE 0 END), 9) AS weight FROM (SELECT block, attr_r, u, v, source FROM links WHERE attr_l = 'n') JOIN (SELECT block, attr_r, u, v AS best FROM (SELECT *, row_number() OVER (PARTITION BY block, attr_r, u ORDER BY k DESC, v) AS r FROM (SELECT block, attr_r, u, v, count(*) AS k FROM links WHERE attr_l = 'n' GROUP BY ALL)) WHERE r = 1) USING (block, attr_r, u) GROUP BY source"))
def source_weights(spark, d):
    return _nine(graph.source_weights(claims.listings(spark, d), "n", ("p", "a"), "vote_accuracy", by=("block",)), "weight")


@query("edge_support_approx", o.with_(SUPPLY, "SELECT p_brand, p_type, count(DISTINCT source) AS n_src, TRUE AS close FROM sup GROUP BY ALL"))
def edge_support_approx(spark, d):
    """Sketched counts beside the exact ones: whether each is within a tenth."""
    both = claims.supply(spark, d).groupBy("p_brand", "p_type").agg(F.count_distinct("source").alias("n_src"), F.approx_count_distinct("source", 0.02).alias("about"))
    return both.select("p_brand", "p_type", "n_src", (F.abs(F.col("about") - F.col("n_src")) <= 0.1 * F.col("n_src") + 1).alias("close"))


@query("edge_support_association", o.with_(o.CLAIMS, "SELECT attr_l, attr_r, count(*) AS n_edges, sum(k) AS n_links FROM (SELECT block, attr_l, attr_r, u, v, count(*) AS k FROM links GROUP BY ALL) WHERE attr_l = 'n' GROUP BY ALL"))
def edge_support_association(spark, d):
    e = graph.edges(claims.listings(spark, d), ATTRS, ["block"], [("n", "p"), ("n", "a")])
    return e.groupBy("attr_l", "attr_r").agg(F.count(F.lit(1)).alias("n_edges"), F.sum("n_src").alias("n_links"))


# ---- similarities


def _names(spark, d):
    return claims.table(spark, d, "part").select("p_name").distinct()


_NAME_PAIRS = "nm AS (SELECT DISTINCT p_name FROM part), np AS (SELECT x.p_name AS a, y.p_name AS b FROM nm x JOIN nm y ON x.p_name < y.p_name AND split_part(x.p_name, ' ', 1) = split_part(y.p_name, ' ', 1))"


def _name_pairs(spark, d):
    n = _names(spark, d).withColumn("h", F.substring_index("p_name", " ", 1))
    return n.select("h", F.col("p_name").alias("a")).join(n.select("h", F.col("p_name").alias("b")), "h").where("a < b").drop("h")


@query("sim_levenshtein", o.with_(_NAME_PAIRS, "SELECT a, b, round(1 - levenshtein(a, b) / greatest(length(a), length(b)), 9) AS sim FROM np"))
def sim_levenshtein(spark, d):
    return _name_pairs(spark, d).select("a", "b", F.round(sim.levenshtein(F.col("a"), F.col("b")), 9).alias("sim"))


@query("sim_jaro_winkler", o.with_(_NAME_PAIRS, "SELECT a, b, round(jaro_winkler_similarity(a, b), 9) AS sim FROM np"))
def sim_jaro_winkler(spark, d):
    return _name_pairs(spark, d).select("a", "b", F.round(sim.jaro_winkler("a", "b"), 9).alias("sim"))


@query("sim_numeric", "SELECT x.c_custkey AS a, y.c_custkey AS b, round(1 - abs(x.c_acctbal - y.c_acctbal) / 11000.0::DOUBLE, 9) AS sim FROM customer x JOIN customer y ON x.c_nationkey = y.c_nationkey AND x.c_mktsegment = y.c_mktsegment AND x.c_custkey < y.c_custkey WHERE 1 - abs(x.c_acctbal - y.c_acctbal) / 11000.0::DOUBLE >= 0.99")
def sim_numeric(spark, d):
    """Customers of a nation and segment whose balances are 0.99 alike: a range join, not all pairs of a group."""
    c = claims.table(spark, d, "customer")
    near = blocking.near_numbers(c, "c_acctbal", "c_custkey", 0.99, 11000.0, ("c_nationkey", "c_mktsegment"))
    return near.select(F.col("rec_a").alias("a"), F.col("rec_b").alias("b"), F.round("sim", 9).alias("sim"))


@query("sim_battery", o.with_(_NAME_PAIRS + """, g AS (SELECT p_name, list_distinct([substr('##' || p_name || '##', i, 3) for i in range(1, length(p_name) + 3)]) AS q FROM nm)""", """
SELECT a, b, CASE WHEN a = b THEN 1.0 ELSE 0.0 END AS exact, CASE WHEN l >= 0.5 THEN round(l, 9) ELSE 0 END AS floored,
  round(len(list_intersect(x.q, y.q)) / len(list_distinct(list_concat(x.q, y.q)))::DOUBLE, 9) AS jaccard, round((3 * l + len(list_intersect(x.q, y.q)) / len(list_distinct(list_concat(x.q, y.q)))::DOUBLE) / 4, 9) AS weighted
FROM (SELECT a, b, 1 - levenshtein(a, b) / greatest(length(a), length(b))::DOUBLE AS l FROM np) JOIN g x ON x.p_name = a JOIN g y ON y.p_name = b"""))
def sim_battery(spark, d):
    """Exact, floored, q-gram and weighted similarities of names that share their first word."""
    a, b = F.col("a"), F.col("b")
    l, j = sim.levenshtein(a, b), sim.jaccard(sim.qgrams(a), sim.qgrams(b))
    return _name_pairs(spark, d).select("a", "b", sim.exact(a, b).alias("exact"), F.round(sim.floor(l, 0.5), 9).alias("floored"), F.round(j, 9).alias("jaccard"), F.round(sim.weighted([(l, 3.0), (j, 1.0)]), 9).alias("weighted"))


_ADDRESS_PAIRS = """ap AS (SELECT x.block, x.rep AS a, y.rep AS b, 1 - abs(x.rep::DOUBLE - y.rep::DOUBLE) / 10000000.0::DOUBLE AS sim FROM asg x JOIN asg y ON x.block = y.block AND x.attr = 'a' AND y.attr = 'a' AND x.rep < y.rep WHERE 1 - abs(x.rep::DOUBLE - y.rep::DOUBLE) / 10000000.0::DOUBLE >= 0.95)"""


@query("sim_table", o.with_(o.GOLD + ", " + _ADDRESS_PAIRS, "SELECT l.block, l.a, l.b, round(CASE WHEN l.a = l.b THEN 1.0::DOUBLE ELSE coalesce(t.sim, 0) END, 9) AS sim FROM (SELECT DISTINCT block, u AS a, u AS b FROM links WHERE attr_l = 'n' AND attr_r = 'a' UNION SELECT block, b, a FROM ap) l LEFT JOIN (SELECT block, a, b, sim FROM ap UNION ALL SELECT block, b, a, sim FROM ap) t ON t.block = l.block AND t.a = l.a AND t.b = l.b"))
def sim_table(spark, d):
    """Similarities looked up in a table, in either order; equal values are 1 and pairs that the table has not 0."""
    _, _, links, _, sims = _gold_parts(spark, d)
    own = links.where("attr_l = 'n' and attr_r = 'a'").select("block", F.col("u").alias("a"), F.col("u").alias("b"))
    table = sims.where("attr = 'a'").select("block", "a", "b", "sim")
    return _nine(sim.with_table(own.union(table.select("block", F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), table, ["block"]), "sim")


@query("sim_within_gold", o.with_(o.GOLD + ", " + _ADDRESS_PAIRS, "SELECT block, a, b, round(CASE WHEN EXISTS (SELECT 1 FROM gold x JOIN gold y ON x.block = y.block AND x.entity = y.entity AND x.attr = 'a' AND y.attr = 'a' WHERE x.block = ap.block AND x.rep = ap.a AND y.rep = ap.b) THEN sim ELSE 0 END, 9) AS sim FROM ap"))
def sim_within_gold(spark, d):
    r, _, _, _, sims = _gold_parts(spark, d)
    gold = metrics.gold_entities(r).where("attr = 'a'").select("block", "rep", F.col("entity").alias("value"))
    return _nine(sim.within_gold(sims.where("attr = 'a'").select("block", "a", "b", "sim"), gold, ["block"]), "sim")


@query("sim_date", "SELECT x.o_orderkey AS a, y.o_orderkey AS b, round(greatest(0, 1 - abs(date_diff('day', y.o_orderdate::DATE, x.o_orderdate::DATE)) / 365.0), 9) AS sim FROM orders x JOIN orders y ON x.o_custkey = y.o_custkey AND x.o_orderkey < y.o_orderkey")
def sim_date(spark, d):
    q = claims.table(spark, d, "orders").select("o_custkey", "o_orderkey", F.to_date("o_orderdate").alias("v"))
    x, y = (q.select("o_custkey", F.col("o_orderkey").alias(k), F.col("v").alias(f"v{k}")) for k in "ab")
    return x.join(y, "o_custkey").where("a < b").select("a", "b", F.round(sim.temporal(F.col("va"), F.col("vb"), 365), 9).alias("sim"))


@query("sim_cosine", "SELECT a, b, sim FROM (SELECT *, row_number() OVER (PARTITION BY a ORDER BY sim DESC, b) AS r FROM (SELECT x.vec_id AS a, y.vec_id AS b, round(list_cosine_similarity(x.embedding::DOUBLE[], y.embedding::DOUBLE[]), 5) AS sim FROM embeddings x JOIN embeddings y ON x.vec_id <> y.vec_id WHERE x.vec_id % 50 = 0)) WHERE r <= 10")
def sim_cosine(spark, d):
    """The ten nearest of all vectors for each query, the ids divisible by 50."""
    e = claims.table(spark, d, "embeddings").select(F.col("vec_id").alias("id"), "embedding")
    return sim.nearest(e, e.where("id % 50 = 0"), 10)


@query("sim_soft_tfidf", o.with_(_NAME_PAIRS + """,
tok AS (SELECT DISTINCT p_name, unnest(string_split(p_name, ' ')) AS t FROM nm),
wt AS (SELECT p_name, t, ln(1 + (SELECT count(*) FROM nm) / k::DOUBLE) AS w FROM tok JOIN (SELECT t, count(*) AS k FROM tok GROUP BY t) USING (t)),
size AS (SELECT p_name, sqrt(sum(w * w)) AS z FROM wt GROUP BY p_name),
best AS (
  SELECT a, b, x.w AS wa, y.w AS wb, jaro_winkler_similarity(x.t, y.t) AS s, row_number() OVER (PARTITION BY a, b, x.t ORDER BY jaro_winkler_similarity(x.t, y.t) DESC, y.t) AS r
  FROM np JOIN wt x ON x.p_name = a JOIN wt y ON y.p_name = b)""", "SELECT a, b, round(least(1, sum(CASE WHEN s >= 0.9 THEN wa * wb * s ELSE 0 END) / any_value(p.z * q.z)), 9) AS sim FROM best JOIN size p ON p.p_name = a JOIN size q ON q.p_name = b WHERE r = 1 GROUP BY a, b"))
def sim_soft_tfidf(spark, d):
    """Names of parts with one first word; token weights from their frequency over all names."""
    n = _names(spark, d).withColumn("tokens", F.split("p_name", " "))
    df = n.select(F.explode(F.array_distinct("tokens")).alias("t")).groupBy("t").agg(F.count(F.lit(1)).alias("k"))
    total = n.agg(F.count(F.lit(1)).alias("n"))
    w = n.select("p_name", F.explode("tokens").alias("t")).join(df, "t").join(F.broadcast(total), F.lit(True)).groupBy("p_name").agg(F.array_sort(F.collect_list(F.struct("t", F.log(1 + F.col("n") / F.col("k")).alias("w")))).alias("v"))
    part = lambda s: w.select(F.col("p_name").alias(s), F.col("v.t").alias(f"t{s}"), F.col("v.w").alias(f"w{s}"))
    return _name_pairs(spark, d).join(part("a"), "a").join(part("b"), "b").select("a", "b", F.round(sim.soft_tfidf("ta", "wa", "tb", "wb"), 9).alias("sim"))


@query("phone_digits", r"SELECT doc_id, regexp_replace(m, '[^0-9]', '', 'g') AS phone FROM (SELECT doc_id, unnest(regexp_extract_all(text, '\+[0-9] \([0-9]{3}\) [0-9]{3}-[0-9]{4}')) AS m FROM documents)")
def phone_digits(spark, d):
    found = F.explode(F.regexp_extract_all("text", F.lit(r"\+[0-9] \([0-9]{3}\) [0-9]{3}-[0-9]{4}"), F.lit(0))).alias("m")
    return claims.table(spark, d, "documents").select("doc_id", found).select("doc_id", sim.digits(F.col("m")).alias("phone"))


@query("props_json", "SELECT user_id, json_extract_string(props, '$.k') AS k, count(*) AS n FROM events GROUP BY ALL")
def props_json(spark, d):
    return claims.table(spark, d, "events").groupBy("user_id", F.get_json_object("props", "$.k").alias("k")).agg(F.count(F.lit(1)).alias("n"))


# ---- blocking


@query("numeric_range_pairs", o.with_(o.LISTINGS, "SELECT x.block, x.rec_id AS rec_a, y.rec_id AS rec_b, round(1 - abs(x.n - y.n) / 10000000.0, 9) AS sim FROM listings x JOIN listings y ON x.block = y.block AND x.rec_id < y.rec_id WHERE 1 - abs(x.n - y.n) / 10000000.0::DOUBLE >= 0.98"))
def numeric_range_pairs(spark, d):
    return _nine(blocking.near_numbers(claims.listings(spark, d), "n", "rec_id", 0.98, 10_000_000.0, ("block",)), "sim")


_CANDIDATES = "cand AS (SELECT x.rec_id AS rec_a, y.rec_id AS rec_b FROM listings x JOIN listings y ON x.block = y.block AND x.rec_id < y.rec_id WHERE (CASE WHEN 1 - abs(x.n - y.n) / 10000000.0::DOUBLE >= 0.95 THEN 1 ELSE 0 END + CASE WHEN x.p = y.p THEN 1 ELSE 0 END + CASE WHEN 1 - abs(x.a - y.a) / 10000000.0::DOUBLE >= 0.95 THEN 1 ELSE 0 END) >= 2)"


@query("block_candidates", o.with_(o.LISTINGS + ", " + _CANDIDATES, "SELECT rec_a, rec_b FROM cand"))
def block_candidates(spark, d):
    return blocking.candidates(claims.listings(spark, d), by=("block",)).select("rec_a", "rec_b")


@query("blocks_components", "WITH RECURSIVE " + o.LISTINGS + ", " + _CANDIDATES + ", e2 AS (SELECT rec_a AS x, rec_b AS y FROM cand UNION ALL SELECT rec_b, rec_a FROM cand), reach(x, y) AS (SELECT rec_id, rec_id FROM listings UNION SELECT r.x, e.y FROM reach r JOIN e2 e ON r.y = e.x) SELECT x AS rec_id, min(y) AS block FROM reach GROUP BY x")
def blocks_components(spark, d):
    r = claims.listings(spark, d)
    return blocking.blocks(r, blocking.candidates(r, by=("block",)))


@query("block_size_distribution", o.with_(o.CLAIMS, "SELECT n_nodes, count(*) AS n_blocks FROM (SELECT block, count(DISTINCT attr || ':' || rep) AS n_nodes FROM claims GROUP BY block) GROUP BY n_nodes"))
def block_size_distribution(spark, d):
    return blocking.block_sizes(graph.nodes(claims.listings(spark, d), ATTRS, ["block"]))


@query("text_candidates", o.with_(o.TEXT_PAIRS, "SELECT rec_a, rec_b, round(s_n, 9) AS s_n, s_p, round(s_a, 9) AS s_a FROM tc"))
def text_candidates(spark, d):
    return _nine(blocking.text_candidates(materialize(blocking.text_reps(claims.text_listings(spark, d)), "reps")), "s_n", "s_a")


@query("text_blocks", o.with_(o.TEXT_BLOCKS, "SELECT rec_id, block FROM tb"))
def text_blocks(spark, d):
    return blocking.text_blocks(claims.text_listings(spark, d)).select("rec_id", "block")


@query("text_block_sizes", o.with_(o.TEXT_BLOCKS, "SELECT n_nodes, count(*) AS n_blocks, round(sum(count(*)) OVER (ORDER BY n_nodes) / sum(count(*)) OVER ()::DOUBLE, 9) AS share FROM (SELECT block, count(DISTINCT n) + count(DISTINCT p) + count(DISTINCT a) AS n_nodes FROM tb GROUP BY block) GROUP BY n_nodes"))
def text_block_sizes(spark, d):
    """Graph sizes of the partition found from raw records, and the share of blocks up to each."""
    sizes = materialize(blocking.block_sizes(graph.nodes(blocking.text_blocks(claims.text_listings(spark, d)), ATTRS, ["block"])), "sizes")
    upto = Window.orderBy("n_nodes")  # a row a size
    return sizes.withColumn("share", F.round(F.sum("n_blocks").over(upto) / F.sum("n_blocks").over(Window.partitionBy()), 9))


@query("text_link", o.with_(o.TEXT_BLOCKS + """,
tj AS (SELECT * FROM tc WHERE (coalesce(s_n, 0) + coalesce(s_p, 0) + coalesce(s_a, 0)) / ((s_n IS NOT NULL)::INT + (s_p IS NOT NULL)::INT + (s_a IS NOT NULL)::INT) >= 0.85 - 1e-9),
le AS (SELECT rec_a AS x, rec_b AS y FROM tj UNION ALL SELECT rec_b, rec_a FROM tj),
lreach(x, y) AS (SELECT rec_id, rec_id FROM reps UNION SELECT r.x, e.y FROM lreach r JOIN le e ON r.y = e.x)""", "SELECT x AS rec_id, min(y) AS entity FROM lreach GROUP BY x"))
def text_link(spark, d):
    reps = materialize(blocking.text_reps(claims.text_listings(spark, d)), "reps")
    return baselines.link_text(reps, blocking.text_candidates(reps))


_VALUES = """vals AS (SELECT DISTINCT block, attr, rep, CASE WHEN attr = 'p' THEN NULL ELSE rep::DOUBLE END AS x FROM claims),
starts AS (SELECT *, CASE WHEN x IS NULL OR lag(x) OVER w IS NULL OR 1 - (x - lag(x) OVER w) / 10000000.0::DOUBLE < 0.95 THEN 1 ELSE 0 END AS s FROM vals WINDOW w AS (PARTITION BY block, attr ORDER BY x, rep)),
vc AS (SELECT block, attr, rep, min(CASE WHEN x IS NULL THEN rep ELSE x::BIGINT::VARCHAR END) OVER (PARTITION BY block, attr, g) AS value FROM (SELECT *, sum(s) OVER (PARTITION BY block, attr ORDER BY x, rep ROWS UNBOUNDED PRECEDING) AS g FROM starts)),
vcn AS (SELECT block, attr, rep, first_value(rep) OVER (PARTITION BY block, attr, value ORDER BY rep::BIGINT) AS value FROM vc)"""


@query("value_clusters", o.with_(o.CLAIMS + ", " + _VALUES, "SELECT * FROM vcn"))
def value_clusters(spark, d):
    return cluster.value_clusters(graph.nodes(claims.listings(spark, d), ATTRS, ["block"]))


@query("init_weights", o.with_(o.CLAIMS + ", " + _VALUES, "SELECT l.block, l.attr_r AS attr, k.value AS key_cl, v.value AS val_cl, count(*) AS w FROM links l JOIN vcn k ON k.block = l.block AND k.attr = 'n' AND k.rep = l.u JOIN vcn v ON v.block = l.block AND v.attr = l.attr_r AND v.rep = l.v WHERE l.attr_l = 'n' GROUP BY ALL"))
def init_weights(spark, d):
    """What the first matching maximises: supporting sources, summed over the edges between two value clusters."""
    r = materialize(claims.listings(spark, d), "listings")
    return cluster.init_weights(cluster.value_clusters(graph.nodes(r, ATTRS, ["block"])), graph.edges(r, ATTRS, ["block"], [("n", "p"), ("n", "a")]))


# ---- objective for a given assignment


def _gold_parts(spark, d):
    # the parts are read many times over by the objective: each is worked out once
    r = materialize(claims.listings(spark, d), "listings")
    a = materialize(metrics.gold_assignment(r), "assignment")
    links = materialize(graph.asserted(r, ATTRS, ["block"]), "links")
    c = materialize(graph.to_long(r, ATTRS, ["block", "source"]), "claims")
    return r, a, links, c, materialize(distance.similarity_pairs(a), "sims")


@query("gold_assignment", o.with_(o.GOLD, "SELECT * FROM asg"))
def gold_assignment(spark, d):
    return metrics.gold_assignment(claims.listings(spark, d))


def _distances(spark, d, **how):
    return blocks.distances(metrics.gold_owners(claims.listings(spark, d)), ATTRS, **how)


@query("intra_distance", o.with_(o.DISTANCES, "SELECT block, ci AS c, round(d_s, 9) AS d_s, round(d_a, 9) AS d_a, round(d, 9) AS d FROM dist WHERE ci = cj", fine="1.0::DOUBLE"))
def intra_distance(spark, d):
    return _nine(_distances(spark, d).where("ci = cj").select("block", F.col("ci").alias("c"), "d_s", "d_a", "d"), "d_s", "d_a", "d")


@query("inter_distance", o.with_(o.DISTANCES, "SELECT block, ci, cj, round(d_s, 9) AS d_s, round(d_a, 9) AS d_a, round(d, 9) AS d FROM dist WHERE ci <> cj", fine="1.0::DOUBLE"))
def inter_distance(spark, d):
    return _nine(_distances(spark, d).where("ci <> cj"), "d_s", "d_a", "d")


def _phi(spark, d, over="all", **how):
    return _nine(_distances(spark, d, what="phi", phi_over=over, **how), "phi")


_PHI = "SELECT block, round(phi, 9) AS phi FROM phi_all"


@query("db_index", o.with_(o.DISTANCES, _PHI, fine="1.0::DOUBLE"))
def db_index(spark, d):
    return _phi(spark, d)


@query("db_index_key", o.with_(o.DISTANCES, "SELECT block, round(phi, 9) AS phi FROM phi", fine="1.0::DOUBLE"))
def db_index_key(spark, d):
    """Averaged over the clusters that have a key value."""
    return _phi(spark, d, "key")


@query("db_index_strict", o.with_(o.DISTANCES, _PHI, fine="0.0::DOUBLE"))
def db_index_strict(spark, d):
    return _phi(spark, d, penalty="strict")


@query("db_index_relaxed", o.with_(o.DISTANCES, _PHI, fine="0.2::DOUBLE"))
def db_index_relaxed(spark, d):
    return _phi(spark, d, penalty="relaxed", p_violate=0.2)


@query("dunn_index", o.with_(o.DISTANCES, "SELECT block, round(min(d) FILTER (WHERE ci <> cj) / nullif(max(d) FILTER (WHERE ci = cj), 0), 9) AS dunn FROM dist GROUP BY block", fine="1.0::DOUBLE"))
def dunn_index(spark, d):
    return _nine(_distances(spark, d, what="dunn"), "dunn")


@query("silhouette", o.with_(o.DISTANCES, "SELECT block, round(avg((b - a) / nullif(greatest(a, b), 0)), 9) AS silhouette FROM (SELECT block, c, min(d) AS b, any_value(own) AS a FROM ratio GROUP BY block, c) GROUP BY block", fine="1.0::DOUBLE"))
def silhouette(spark, d):
    return _nine(_distances(spark, d, what="silhouette"), "silhouette")


@query("p_violate_observed", o.with_(o.GOLD, "SELECT source, round(avg(CASE WHEN k > 1 THEN 1.0 ELSE 0.0 END), 9) AS p FROM (SELECT source, block, cluster, count(DISTINCT CASE WHEN attr = 'a' THEN rep END) AS k, max(CASE WHEN attr = 'n' THEN 1 ELSE 0 END) AS has FROM claims JOIN asg USING (block, attr, rep) GROUP BY ALL) WHERE has = 1 GROUP BY source"))
def p_violate_observed(spark, d):
    r = materialize(claims.listings(spark, d), "listings")
    return _nine(distance.p_violate(metrics.gold_assignment(r), graph.to_long(r, ATTRS, ["block", "source"]), "a"), "p")


_LOOKS = """looks AS (
  SELECT x.block, 'p' AS attr, x.rep AS a, y.rep AS b, 1 - abs(x.rep::DOUBLE - y.rep::DOUBLE) / 10000000.0::DOUBLE AS s
  FROM (SELECT DISTINCT block, rep FROM claims WHERE attr = 'p') x JOIN (SELECT DISTINCT block, rep FROM claims WHERE attr = 'p') y ON x.block = y.block AND x.rep <> y.rep
  WHERE 1 - abs(x.rep::DOUBLE - y.rep::DOUBLE) / 10000000.0::DOUBLE >= 0.95)"""


@query("appearance_support", o.with_(o.CLAIMS + ", " + _LOOKS, """SELECT block, attr_l, attr_r, u, v, source, round(max(p), 9) AS p FROM (
  SELECT block, attr_l, attr_r, u, v, source, 1.0::DOUBLE AS p FROM links
  UNION ALL SELECT l.block, l.attr_l, l.attr_r, l.u, k.b, l.source, k.s FROM links l JOIN looks k ON k.block = l.block AND k.attr = l.attr_r AND k.a = l.v
  UNION ALL SELECT l.block, l.attr_l, l.attr_r, k.b, l.v, l.source, k.s FROM links l JOIN looks k ON k.block = l.block AND k.attr = l.attr_l AND k.a = l.u) GROUP BY ALL"""))
def appearance_support(spark, d):
    r = claims.listings(spark, d)
    p = graph.nodes(r, ["p"], ["block"]).select("block", "attr", "rep")
    s = 1 - F.abs(F.col("a").cast("double") - F.col("b").cast("double")) / F.lit(10_000_000.0)
    looks = p.withColumnRenamed("rep", "a").join(p.withColumnRenamed("rep", "b"), ["block", "attr"]).where("a <> b").withColumn("sim_a", s).where("sim_a >= 0.95")
    return _nine(distance.appearance_support(graph.asserted(r, ATTRS, ["block"]), looks), "p")


# ---- soft matching on the collapsed graph of the gold clusters


def _wedges(spark, d):
    r = materialize(claims.listings(spark, d), "listings")
    return materialize(softmatch.collapse(metrics.gold_assignment(r), graph.asserted(r, ATTRS, ["block"])), "wedges")


@query("collapse_weights", o.with_(o.COLLAPSED, "SELECT * FROM w"))
def collapse_weights(spark, d):
    return _wedges(spark, d)


@query("alpha", o.with_(o.COLLAPSED, "SELECT attr, round(alpha, 9) AS alpha FROM alpha"))
def alpha(spark, d):
    return _nine(softmatch.alpha(_wedges(spark, d)), "alpha")


def _scored(spark, d):
    w = _wedges(spark, d)
    al = softmatch.alpha(w)
    return w, al, softmatch.ls2(w, al).withColumn("ls2", F.round("ls2", 9))


@query("ls2_rank", o.with_(o.COLLAPSED, "SELECT attr, side, node, w1, w2, round(ls2, 9) AS ls2 FROM ls2"))
def ls2_rank(spark, d):
    return _nine(_scored(spark, d)[2], "ls2")


_ROUNDED = o.COLLAPSED.replace("(w1 + w2) / (w1 - w2 + greatest(alpha, 1e-9)) AS ls2", "round((w1 + w2) / (w1 - w2 + greatest(alpha, 1e-9)), 9) AS ls2")


@query("ls2_candidates", o.with_(_ROUNDED, "SELECT attr, side, node, rk AS rank FROM cand"))
def ls2_candidates(spark, d):
    return softmatch.candidates(_scored(spark, d)[2], 0.3, 0.3).select("attr", "side", "node", "rank")


@query("degrees", o.with_(_ROUNDED, "SELECT attr, side, node, deg FROM deg"))
def degrees(spark, d):
    w, al, s = _scored(spark, d)
    return softmatch.degrees(w, softmatch.candidates(s, 0.3, 0.3), al)


def _top_two(spark, d):
    w = _wedges(spark, d)
    r = F.row_number().over(Window.partitionBy("attr", "key_cl").orderBy(F.col("w").desc(), "val_cl"))
    return w, w.withColumn("r", r).where("r <= 2").drop("r")


@query("support_gap", o.with_(o.COLLAPSED, "SELECT * FROM gap"))
def support_gap(spark, d):
    return softmatch.support_gap(_top_two(spark, d)[1])


@query("match_score", o.with_(o.COLLAPSED, "SELECT m.attr, round(sum(m.w / (k.gap + v.gap + greatest(alpha, 1e-9))), 4) AS score FROM m JOIN gap k ON k.attr = m.attr AND k.side = 'key' AND k.node = m.key_cl JOIN gap v ON v.attr = m.attr AND v.side = 'val' AND v.node = m.val_cl JOIN alpha ON alpha.attr = m.attr GROUP BY m.attr"))
def match_score(spark, d):
    w, m = _top_two(spark, d)
    return softmatch.score(m, softmatch.alpha(w)).withColumn("score", F.round("score", 4))


@query("violation_rates", o.with_(o.COLLAPSED, "SELECT attr, side, round(avg(CASE WHEN k > 1 THEN 1.0 ELSE 0.0 END), 9) AS rate FROM (SELECT attr, side, node, count(DISTINCT other) AS k FROM msides GROUP BY ALL) GROUP BY ALL"))
def violation_rates(spark, d):
    return _nine(softmatch.violation_rates(_top_two(spark, d)[1]), "rate")


@query("soft_match")
def soft_match(spark, d):
    return softmatch.soft_match(_wedges(spark, d), component="block")


@query("soft_match_supply")
def soft_match_supply(spark, d):
    return softmatch.soft_match(softmatch.collapse_supply(claims.supply(spark, d), "p_name", "p_brand"))


@query("soft_match_single_phase")
def soft_match_single_phase(spark, d):
    return softmatch.soft_match(_wedges(spark, d), component="block", phase1=False)


# ---- baselines


@query("baseline_fuse", o.with_(o.FUSED, "SELECT * FROM fused"))
def baseline_fuse(spark, d):
    return baselines.support_fuse(claims.listings(spark, d))


@query("baseline_link_pairs", o.with_(o.LINKED, "SELECT block, rec_a, rec_b, round(sim, 9) AS sim FROM lp WHERE sim >= 0.85 - 1e-9"))
def baseline_link_pairs(spark, d):
    return _nine(baselines.linked_pairs(claims.listings(spark, d)), "sim")


@query("baseline_link", o.with_(o.LINKED, "SELECT DISTINCT block, entity, attr, rep FROM lent"))
def baseline_link(spark, d):
    return baselines.threshold_link(claims.listings(spark, d)).drop("source").distinct()


@query("baseline_vote", o.with_(o.LINKED, "SELECT * FROM vote"))
def baseline_vote(spark, d):
    return baselines.link_vote(claims.listings(spark, d))


# ---- joint clustering


def _how(name: str) -> dict:
    return {"initial": {"most": 0}, "refined": {"penalty": "none"}, "penalty": {"penalty": "strict"}, "appearance": {"penalty": "strict", "appearance": True}}[name]


@query("joint_cluster")
def joint_cluster(spark, d):
    return cluster.cluster_blocks(claims.listings(spark, d), LISTINGS, penalty="strict")


@query("joint_cluster_entities")
def joint_cluster_entities(spark, d):
    return cluster.entities(joint_cluster(spark, d))


@query("joint_cluster_stats")
def joint_cluster_stats(spark, d):
    return cluster.cluster_blocks(claims.listings(spark, d), LISTINGS, penalty="strict", what="stats")


@query("soft_entities")
def soft_entities(spark, d):
    r = claims.listings(spark, d)
    a = materialize(joint_cluster(spark, d), "clusters")
    return cluster.soften(a, graph.asserted(r, ATTRS, ["block"]), LISTINGS)


@query("joint_cluster_weighted")
def joint_cluster_weighted(spark, d):
    """Associations weigh sources by how often they agree with the most; the driver holds a number a source."""
    r = materialize(claims.listings(spark, d), "listings")
    weights = {x["source"]: x["weight"] for x in graph.source_weights(r, "n", ("p", "a"), "vote_accuracy", by=("block",)).collect()}
    return cluster.cluster_blocks(r, LISTINGS, penalty="strict", weights=weights)


@query("joint_cluster_observed")
def joint_cluster_observed(spark, d):
    """Relaxed penalty, each source's chance to break the constraint estimated from the clusters, and again."""
    return cluster.iterate_p(materialize(claims.listings(spark, d), "listings"), LISTINGS, "p")[0]


def _text_records(spark, d):
    return materialize(cluster.word_weights(blocking.text_blocks(claims.text_listings(spark, d)), ("n", "a")), "blocks")


@query("joint_cluster_text")
def joint_cluster_text(spark, d):
    """From raw records: the partition by the three rules, then climbing in it with the published similarities."""
    return cluster.iterate_p(_text_records(spark, d), TEXT, "p", rounds=2)[0]


@query("joint_cluster_pages")
def joint_cluster_pages(spark, d):
    """Titles, path ids and first paragraphs of pages, in blocks of one path id or title."""
    p = claims.pages(spark, d)
    named = p.select("source", "rec_id", F.col("title").alias("n"), F.col("path_id").alias("p"), F.col("lead").alias("a"))
    ends = named.select(F.xxhash64(F.lit("n"), "n").alias("u"), F.xxhash64(F.lit("p"), "p").alias("v"))
    found = connected_components(ends)
    blocked = named.join(found, F.xxhash64(F.lit("n"), "n") == F.col("id")).select("source", "rec_id", "n", "p", "a", F.col("component").alias("block"))
    schema = Schema((AttributeSpec("n", "string", cut=0.9), AttributeSpec("p", "exact", rule=True), AttributeSpec("a", "exact")))
    return cluster.cluster_blocks(blocked, schema)


@query("text_entities")
def text_entities(spark, d):
    """From raw records to entities: partition, joint clustering, soft matching of phones and addresses."""
    r = _text_records(spark, d)
    found, _ = cluster.iterate_p(r, TEXT, "p", rounds=2)
    return cluster.soften(found, graph.asserted(r, ATTRS, ["block"]), TEXT)


# ---- measures


def _fuse_pairs(fused: DataFrame, attr: str) -> DataFrame:
    return fused.where(F.col("attr") == attr).select("block", F.col("key").alias("u"), F.col("rep").alias("v")).distinct()


def _gold_cross(spark, d, attr):
    return metrics.cross_pairs(metrics.gold_entities(claims.listings(spark, d)), "n", attr)


_FUSE_GOLD = o.GOLD + o.FUSED.removeprefix(o.LISTINGS)


def _metric_sql(prefix: str, result: str) -> str:
    parts = [o.prf(result.replace("{attr}", a), o.GOLD_CROSS.replace("{attr}", a)).replace("{label}", f"'n-{a}' AS measure,") for a in ("p", "a")]
    return o.with_(prefix, " UNION ALL ".join(parts))


_ENTITY_CROSS = "SELECT DISTINCT l.block, l.rep AS u, r.rep AS v FROM {rel} l JOIN {rel} r USING (block, entity) WHERE l.attr = 'n' AND r.attr = '{attr}'"


@query("metrics_fuse", _metric_sql(o.FUSED_ENTITIES, _ENTITY_CROSS.replace("{rel}", "fent")))
def metrics_fuse(spark, d):
    """Pairs inside one entity: keys that take one value share one."""
    return _entity_metrics(spark, d, baselines.fuse_entities(baselines.support_fuse(claims.listings(spark, d))))


def _entity_metrics(spark, d, ents):
    return metrics.matchings(ents, metrics.gold_entities(claims.listings(spark, d)))


_LINK_GOLD = "RECURSIVE " + o.GOLD + o.LINKED.removeprefix("RECURSIVE " + o.LISTINGS)


@query("metrics_link", _metric_sql(_LINK_GOLD, _ENTITY_CROSS.replace("{rel}", "lent")))
def metrics_link(spark, d):
    return _entity_metrics(spark, d, baseline_link(spark, d))


@query("metrics_vote", _metric_sql(_LINK_GOLD, _ENTITY_CROSS.replace("{rel}", "vote")))
def metrics_vote(spark, d):
    return _entity_metrics(spark, d, baselines.link_vote(claims.listings(spark, d)))


@query("metrics_same_value", o.with_(_LINK_GOLD + """,
sx AS (SELECT DISTINCT block, entity, rep, rep::DOUBLE AS x FROM lent WHERE attr = 'n'),
ss AS (SELECT *, CASE WHEN lag(x) OVER w IS NULL OR 1 - (x - lag(x) OVER w) / 10000000.0::DOUBLE < 0.95 THEN 1 ELSE 0 END AS s FROM sx WINDOW w AS (PARTITION BY block, entity ORDER BY x)),
sv AS (SELECT *, sum(s) OVER (PARTITION BY block, entity ORDER BY x ROWS UNBOUNDED PRECEDING) AS g FROM ss)""",
    o.prf("SELECT DISTINCT x.block, x.rep AS u, y.rep AS v FROM sv x JOIN sv y USING (block, entity, g) WHERE x.rep < y.rep", "SELECT DISTINCT x.block, x.rep AS u, y.rep AS v FROM gold x JOIN gold y USING (block, entity) WHERE x.attr = 'n' AND y.attr = 'n' AND x.rep < y.rep").replace("{label}", "'n' AS measure,")))
def metrics_same_value(spark, d):
    """Name clustering of threshold linkage: names of an entity that are 0.95 alike are one value."""
    r = claims.listings(spark, d)
    gold = metrics.gold_entities(r).withColumnRenamed("entity", "value")
    return metrics.labelled(metrics.clustering(baselines.linked_values(baselines.threshold_link(r)), gold, "n"), measure="n")


@query("metrics_average", o.with_(_LINK_GOLD + ", lm AS (" + " UNION ALL ".join(o.prf(_ENTITY_CROSS.replace("{rel}", rel).replace("{attr}", a), o.GOLD_CROSS.replace("{attr}", a)).replace("{label}", f"'{name}' AS variant, 'n-{a}' AS measure,") for rel, name in (("lent", "linkage"), ("vote", "vote")) for a in ("p", "a")) + ")", "SELECT m.variant, round(avg(m.p), 9) AS p, round(avg(m.r), 9) AS r, round(avg(m.f), 9) AS f, count(*) AS runs, round((round(avg(m.f), 9) - round(avg(b.f), 9)) / round(avg(b.f), 9), 9) AS gain FROM lm m JOIN lm b ON b.variant = 'linkage' AND b.measure = m.measure GROUP BY m.variant"))
def metrics_average(spark, d):
    """Mean measures of a method over the tasks, and its relative gain in F over threshold linkage."""
    linked = materialize(baselines.threshold_link(claims.listings(spark, d)), "linked")
    link, vote = (metrics.labelled(materialize(_entity_metrics(spark, d, ents), "measures"), variant=name) for name, ents in (("linkage", linked), ("vote", baselines.votes(linked))))
    return metrics.gains(metrics.averages(link.union(vote), ("variant",)).withColumn("measure", F.lit("mean")), "linkage").drop("measure")


@query("metrics_joint")
def metrics_joint(spark, d):
    from claimgraph.workloads import accuracy

    return accuracy(spark, d)


@query("ablation_components")
def ablation_components(spark, d):
    from claimgraph.workloads import components_ladder

    return components_ladder(spark, d)


@query("metrics_text")
def metrics_text(spark, d):
    from claimgraph.workloads import text_accuracy

    return text_accuracy(spark, d)


@query("blocking_cuts")
def blocking_cuts(spark, d):
    from claimgraph.workloads import blocking_cuts as cuts

    return cuts(spark, d)


@query("block_times")
def block_times(spark, d):
    """The ten slowest blocks: a top-k report."""
    return joint_cluster_stats(spark, d).orderBy(F.col("elapsed_ms").desc(), "block").limit(10)


@query("scale_tenths")
def scale_tenths(spark, d):
    from claimgraph.workloads import scale

    return scale(spark, d)


@query("ablation_attributes")
def ablation_attributes(spark, d):
    from claimgraph.workloads import associations

    return associations(spark, d)


@query("stats_table", o.with_(o.LISTINGS, "SELECT count(DISTINCT entity) AS n_entities, count(DISTINCT source) AS n_sources, count(*) AS n_records, count(DISTINCT n) AS n_names, count(DISTINCT p) AS n_phones, count(DISTINCT a) AS n_addresses, count(DISTINCT CASE WHEN p_kind > 0 THEN p END) AS n_bad_phones, (SELECT min(k) FROM (SELECT count(DISTINCT source) AS k FROM listings GROUP BY entity)) AS min_sources, (SELECT max(k) FROM (SELECT count(DISTINCT source) AS k FROM listings GROUP BY entity)) AS max_sources FROM listings"))
def stats_table(spark, d):
    return metrics.data_statistics(claims.listings(spark, d))


_DIRECTIONS = (("n", "p"), ("p", "n"), ("n", "a"), ("a", "n"))


def _violation_sql(rel: str) -> str:
    return " UNION ALL ".join(f"SELECT '{a}-{b}' AS direction, round(avg(CASE WHEN k > 1 THEN 1.0 ELSE 0.0 END), 9) AS violators, round(avg(CASE WHEN k > 1 THEN k END), 9) AS mean_partners FROM (SELECT {a}, count(DISTINCT {b}) AS k FROM {rel} WHERE {a} IS NOT NULL AND {b} IS NOT NULL GROUP BY {a})" for a, b in _DIRECTIONS)


def _violations(r: DataFrame) -> DataFrame:
    return reduce(DataFrame.union, [metrics.labelled(metrics.partners(r, a, b), direction=f"{a}-{b}") for a, b in _DIRECTIONS])


@query("violations", o.with_(f"pg AS (SELECT title AS n, path_id AS p, lead AS a FROM ({ORACLES['claims_pages']}))", _violation_sql("pg")))
def violations(spark, d):
    p = claims.pages(spark, d)
    return _violations(p.select(F.col("title").alias("n"), F.col("path_id").alias("p"), F.col("lead").alias("a")))


@query("violations_listings", o.with_(o.listings_with(0.25, 0.25) + ", truth AS (SELECT DISTINCT entity AS n, CASE WHEN p_kind = 0 THEN p END AS p, CASE WHEN a_kind = 0 THEN a END AS a FROM listings)", _violation_sql("truth")))
def violations_listings(spark, d):
    """Entities and their true values, where a quarter has two addresses and in a quarter of blocks two share one."""
    r = claims.listings(spark, d, violate=0.25, shared=0.25)
    true = r.select(F.col("entity").alias("n"), *[F.when(F.col(f"{x}_kind") == 0, F.col(x)).alias(x) for x in ("p", "a")]).distinct()
    return _violations(materialize(true, "truth"))


# ---- operators around the methods


_SUPPORT = "sp AS (SELECT DISTINCT l_suppkey AS source, p_brand, p_type FROM lineitem JOIN part ON l_partkey = p_partkey)"


def _support(spark, d):
    return claims.supply(spark, d).select("source", "p_brand", "p_type").distinct()


@query("support_rollup", o.with_(_SUPPORT, "SELECT p_brand, p_type, count(*) AS n_src FROM sp GROUP BY ROLLUP (p_brand, p_type)"))
def support_rollup(spark, d):
    return _support(spark, d).rollup("p_brand", "p_type").agg(F.count(F.lit(1)).alias("n_src"))


@query("support_cube", o.with_(_SUPPORT, "SELECT p_brand, p_type, count(*) AS n_src FROM sp GROUP BY CUBE (p_brand, p_type)"))
def support_cube(spark, d):
    return _support(spark, d).cube("p_brand", "p_type").agg(F.count(F.lit(1)).alias("n_src"))


@query("support_grouping_sets", o.with_(_SUPPORT, "SELECT p_brand, p_type, count(*) AS n_src FROM sp GROUP BY GROUPING SETS ((p_brand), (p_type), ())"))
def support_grouping_sets(spark, d):
    s = _support(spark, d)
    return s.groupingSets([[F.col("p_brand")], [F.col("p_type")], []], F.col("p_brand"), F.col("p_type")).agg(F.count(F.lit(1)).alias("n_src"))


@query("multi_source_semi", o.with_(f"pg AS ({ORACLES['claims_pages']})", "SELECT source, rec_id, title FROM pg WHERE title IN (SELECT title FROM pg GROUP BY title HAVING count(DISTINCT source) > 1)"))
def multi_source_semi(spark, d):
    p = claims.pages(spark, d)
    many = p.groupBy("title").agg(F.count_distinct("source").alias("k")).where("k > 1")
    return p.join(many, "title", "left_semi").select("source", "rec_id", "title")


@query("orphans_anti", o.with_(o.GOLD, "SELECT block, attr, rep FROM asg WHERE NOT EXISTS (SELECT 1 FROM asg k WHERE k.block = asg.block AND k.cluster = asg.cluster AND k.attr = 'n')"))
def orphans_anti(spark, d):
    return cluster.orphans(metrics.gold_assignment(claims.listings(spark, d))).select("block", "attr", "rep")


_FUSE_P = "f AS (SELECT DISTINCT block, key AS u, rep AS v FROM fused WHERE attr = 'p'), g AS (SELECT DISTINCT l.block, l.rep AS u, r.rep AS v FROM gold l JOIN gold r USING (block, entity) WHERE l.attr = 'n' AND r.attr = 'p')"


def _two_sets(spark, d):
    return _fuse_pairs(baselines.support_fuse(claims.listings(spark, d)), "p"), _gold_cross(spark, d, "p")


@query("pairs_union", o.with_(_FUSE_GOLD + ", " + _FUSE_P, "SELECT * FROM f UNION SELECT * FROM g"))
def pairs_union(spark, d):
    f, g = _two_sets(spark, d)
    return f.union(g).distinct()


@query("pairs_intersect", o.with_(_FUSE_GOLD + ", " + _FUSE_P, "SELECT * FROM f INTERSECT SELECT * FROM g"))
def pairs_intersect(spark, d):
    f, g = _two_sets(spark, d)
    return f.intersect(g)


@query("pairs_except", o.with_(_FUSE_GOLD + ", " + _FUSE_P, "SELECT * FROM g EXCEPT SELECT * FROM f"))
def pairs_except(spark, d):
    f, g = _two_sets(spark, d)
    return g.exceptAll(f)


@query("asof_claim", "SELECT event_id, (SELECT max(o_orderdate) FROM orders WHERE o_custkey = user_id AND o_orderdate <= ts) AS last_order FROM events")
def asof_claim(spark, d):
    """The latest order at or before each event of the same customer: one union sorted by time, no join."""
    e = claims.table(spark, d, "events").select(F.col("user_id").alias("k"), F.col("ts").alias("t"), "event_id", F.lit(None).cast("timestamp_ntz").alias("at"))
    q = claims.table(spark, d, "orders").select(F.col("o_custkey").alias("k"), F.col("o_orderdate").alias("t"), F.lit(None).cast("bigint").alias("event_id"), F.col("o_orderdate").alias("at"))
    w = Window.partitionBy("k").orderBy("t", F.col("event_id").isNotNull()).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return q.unionByName(e).withColumn("last_order", F.last("at", ignorenulls=True).over(w)).where("event_id is not null").select("event_id", "last_order")


@query("interval_claim", "SELECT s.event_id, count(*) AS n_events FROM events s JOIN events e ON s.user_id = e.user_id AND e.ts > s.ts AND e.ts <= s.ts + INTERVAL 6 HOUR WHERE s.event_type = 'signup' GROUP BY s.event_id")
def interval_claim(spark, d):
    """Events of a user in the six hours after each signup: an equality join on time buckets, two for an interval."""
    e = claims.table(spark, d, "events").withColumn("at", F.expr("timestampdiff(SECOND, TIMESTAMP_NTZ '1970-01-01 00:00:00', ts) div 21600"))
    s = e.where("event_type = 'signup'").select("event_id", "user_id", F.col("ts").alias("begins"), F.explode(F.array(F.col("at"), F.col("at") + 1)).alias("at"))
    inside = (F.col("ts") > F.col("begins")) & (F.col("ts") <= F.col("begins") + F.expr("INTERVAL 6 HOURS"))
    return s.join(e.select("user_id", "at", "ts"), ["user_id", "at"]).where(inside).groupBy("event_id").agg(F.count(F.lit(1)).alias("n_events"))


@query("window_frames", "SELECT event_id, sum(1) OVER w AS running, lag(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS before, ntile(4) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS quarter FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING)")
def window_frames(spark, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return claims.table(spark, d, "events").select("event_id", F.sum(F.lit(1)).over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("running"), F.lag("event_id").over(w).alias("before"), F.ntile(4).over(w).alias("quarter"))


@query("top_edges", o.with_(_SUPPORT, "SELECT p_brand, p_type, count(*) AS n_src FROM sp GROUP BY ALL ORDER BY n_src DESC, p_brand, p_type LIMIT 10"))
def top_edges(spark, d):
    """A top-k report."""
    return _support(spark, d).groupBy("p_brand", "p_type").agg(F.count(F.lit(1)).alias("n_src")).orderBy(F.col("n_src").desc(), "p_brand", "p_type").limit(10)


def _stream(kind: str) -> Callable:
    def run(spark, d):
        from claimgraph.streaming.support import replay

        return replay(spark, d, kind)

    return run


_EVENTS = "ev AS (SELECT ts, event_type, user_id FROM events)"
query("stream_tumbling", o.with_(_EVENTS, "SELECT time_bucket(INTERVAL 1 DAY, ts) AS start, event_type, count(*) AS n FROM ev GROUP BY ALL"))(_stream("tumbling"))
query("stream_sliding", o.with_(_EVENTS, "SELECT s AS start, event_type, count(*) AS n FROM (SELECT event_type, unnest([time_bucket(INTERVAL 1 DAY, ts), time_bucket(INTERVAL 1 DAY, ts) - INTERVAL 1 DAY]) AS s FROM ev) GROUP BY ALL"))(_stream("sliding"))
query("stream_session", o.with_(_EVENTS, "SELECT user_id, min(ts) AS start, count(*) AS n FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS g FROM (SELECT *, CASE WHEN lag(ts) OVER (PARTITION BY user_id ORDER BY ts) > ts - INTERVAL 1 HOUR THEN 0 ELSE 1 END AS new FROM ev)) GROUP BY user_id, g"))(_stream("session"))
query("stream_dedup", "SELECT DISTINCT user_id, event_type FROM events")(_stream("dedup"))
query("stream_stateful_support", "SELECT user_id, count(DISTINCT event_type) AS n_src FROM events GROUP BY user_id")(_stream("stateful"))
