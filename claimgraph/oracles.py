"""The SQL that checks the registered queries, written against the tables alone, for an engine with md5."""

from __future__ import annotations


def _u(*parts: str) -> str:
    return f"(('0x' || substr(md5(concat_ws('|', {', '.join(parts)})), 1, 8))::BIGINT / 4294967296.0::DOUBLE)"


def _truth(slot: str, attr: str) -> str:
    return f"((floor({_u('block', repr(attr), chr(39) + 'base' + chr(39), chr(39) + '0' + chr(39))} * 10000000)::BIGINT + ({slot}) * 1250000) % 10000000)"


def _value(attr: str) -> str:
    u = lambda what: _u("entity", "source", f"'{attr}'", f"'{what}'", "'0'")
    other = f"((slot + 1 + floor({u('which')} * 3)::BIGINT) % 4)"
    noisy = f"greatest(0, least(10000000, {_truth('slot', attr)} + floor((2 * {u('noise')} - 1) * 500000.0::DOUBLE)::BIGINT))"
    return f"CASE {attr}_kind WHEN 0 THEN {_truth('slot', attr)} WHEN 1 THEN {_truth(other, attr)} ELSE {noisy} END::BIGINT AS {attr}"


def _kind(attr: str) -> str:
    u = lambda what: _u("entity", "source", f"'{attr}'", f"'{what}'", "'0'")
    return f"CASE WHEN {u('same')} < 0.8 THEN 0 WHEN {u('exist')} < {'0.0' if attr == 'n' else '0.1'} THEN 1 ELSE 2 END AS {attr}_kind"


def listings_with(violate: float = 0.0, shared: float = 0.0) -> str:
    """The listings of which a share of entities, or blocks, breaks the uniqueness of the address."""
    slot = f"CASE WHEN {_u('block', chr(39) + 'a' + chr(39), chr(39) + 'shares' + chr(39), chr(39) + '0' + chr(39))} < {shared} AND slot < 2 THEN 0 ELSE slot END" if shared else "slot"
    plain = _truth(slot, "a")
    second = f"floor({_u('entity', 'source', chr(39) + 'a' + chr(39), chr(39) + 'partner' + chr(39), chr(39) + '0' + chr(39))} * 2)::BIGINT"
    true = f"(CASE WHEN {_u('entity', chr(39) + 'a' + chr(39), chr(39) + 'violates' + chr(39), chr(39) + '0' + chr(39))} < {violate} THEN ({plain} + {second} * 1428571) % 10000000 ELSE {plain} END)" if violate else plain
    return LISTINGS.replace(_truth("slot", "a"), true)


LISTINGS = f"""pairs AS (
  SELECT c_custkey AS entity, c_custkey // 4 AS block, c_custkey % 4 AS slot, n_nationkey AS source
  FROM customer, nation WHERE n_nationkey < 20 AND {_u('c_custkey', 'n_nationkey', "'rec'", "'provide'", "'0'")} < 0.8),
kinds AS (SELECT *, {_kind('n')}, {_kind('p')}, {_kind('a')} FROM pairs),
listings AS (SELECT block, entity, source, entity * 100 + source AS rec_id, {_value('n')}, {_value('p')}, {_value('a')}, n_kind, p_kind, a_kind FROM kinds)"""

CLAIMS = LISTINGS + """,
claims AS (
  SELECT DISTINCT block, source, 'n' AS attr, n::VARCHAR AS rep FROM listings UNION SELECT DISTINCT block, source, 'p', p::VARCHAR FROM listings
  UNION SELECT DISTINCT block, source, 'a', a::VARCHAR FROM listings),
links AS (
  SELECT DISTINCT block, 'n' AS attr_l, 'p' AS attr_r, n::VARCHAR AS u, p::VARCHAR AS v, source FROM listings
  UNION ALL SELECT DISTINCT block, 'n', 'a', n::VARCHAR, a::VARCHAR, source FROM listings
  UNION ALL SELECT DISTINCT block, 'p', 'a', p::VARCHAR, a::VARCHAR, source FROM listings)"""

GOLD = CLAIMS + """,
gold AS (
  SELECT DISTINCT block, entity, 'n' AS attr, n::VARCHAR AS rep FROM listings WHERE n_kind IN (0, 2)
  UNION SELECT block, entity, 'p', p::VARCHAR FROM listings WHERE p_kind = 0
  UNION SELECT block, entity, 'a', a::VARCHAR FROM listings WHERE a_kind IN (0, 2)),
asg AS (
  SELECT c.block, c.attr, c.rep, coalesce('e' || min(g.entity), c.attr || ':' || c.rep) AS cluster
  FROM (SELECT DISTINCT block, attr, rep FROM claims) c LEFT JOIN gold g USING (block, attr, rep) GROUP BY c.block, c.attr, c.rep)"""

DISTANCES = GOLD + """,
cl AS (SELECT DISTINCT block, cluster FROM asg),
cp AS (SELECT a.block, a.cluster AS ci, b.cluster AS cj FROM cl a JOIN cl b ON a.block = b.block AND a.cluster <= b.cluster),
kinds3(attr_l, attr_r) AS (VALUES ('n', 'p'), ('n', 'a'), ('p', 'a')),
valpairs AS (
  SELECT x.block, x.attr, x.cluster AS ci, y.cluster AS cj, x.rep AS a, y.rep AS b,
    CASE WHEN x.attr = 'p' THEN 0.0::DOUBLE
         WHEN 1 - abs(x.rep::DOUBLE - y.rep::DOUBLE) / 10000000.0::DOUBLE >= 0.95 THEN 1 - abs(x.rep::DOUBLE - y.rep::DOUBLE) / 10000000.0::DOUBLE ELSE 0.0::DOUBLE END AS sim
  FROM asg x JOIN asg y ON x.block = y.block AND x.attr = y.attr AND x.cluster <= y.cluster
  WHERE x.cluster <> y.cluster OR x.rep <= y.rep),
ds1 AS (
  SELECT block, attr, ci, cj, CASE WHEN count(*) FILTER (WHERE ci <> cj OR a <> b) = 0 THEN 0.0::DOUBLE
    ELSE 1 - avg(sim) FILTER (WHERE ci <> cj OR a <> b) END AS d FROM valpairs GROUP BY ALL),
ds AS (SELECT cp.block, cp.ci, cp.cj, coalesce(avg(ds1.d), 1.0::DOUBLE) AS d_s FROM cp LEFT JOIN ds1 USING (block, ci, cj) GROUP BY ALL),
dir AS (
  SELECT DISTINCT l.block, l.attr_l, l.attr_r, x.cluster AS cl, y.cluster AS cr, l.source FROM links l
  JOIN asg x ON x.block = l.block AND x.attr = l.attr_l AND x.rep = l.u JOIN asg y ON y.block = l.block AND y.attr = l.attr_r AND y.rep = l.v),
prov AS (SELECT DISTINCT block, attr, cluster, source FROM claims JOIN asg USING (block, attr, rep)),
outside AS (
  SELECT DISTINCT block, attr_l, attr_r, cl AS c, source FROM dir WHERE cl <> cr UNION SELECT block, attr_l, attr_r, cr, source FROM dir WHERE cl <> cr),
uni AS (
  SELECT d.block, d.attr_l, d.attr_r, d.cl, d.cr, count(DISTINCT p.source) AS m
  FROM (SELECT DISTINCT block, attr_l, attr_r, cl, cr FROM dir) d
  JOIN prov p ON p.block = d.block AND ((p.attr = d.attr_l AND p.cluster = d.cl) OR (p.attr = d.attr_r AND p.cluster = d.cr)) GROUP BY ALL),
share AS (
  SELECT block, attr_l, attr_r, cl, cr, sum(CASE WHEN cl = cr AND o.source IS NOT NULL THEN {fine} ELSE 1.0::DOUBLE END) / any_value(m) AS share
  FROM dir JOIN uni USING (block, attr_l, attr_r, cl, cr)
  LEFT JOIN outside o ON o.block = dir.block AND o.attr_l = dir.attr_l AND o.attr_r = dir.attr_r AND o.c = dir.cl AND o.source = dir.source
  GROUP BY ALL),
strong AS (SELECT block, attr_l, attr_r, least(cl, cr) AS ci, greatest(cl, cr) AS cj, max(share) AS share FROM share GROUP BY ALL),
da AS (
  SELECT cp.block, cp.ci, cp.cj, avg(1 - coalesce(s.share, 0.0::DOUBLE)) AS d_a FROM cp CROSS JOIN kinds3 k
  LEFT JOIN strong s ON s.block = cp.block AND s.ci = cp.ci AND s.cj = cp.cj AND s.attr_l = k.attr_l AND s.attr_r = k.attr_r
  WHERE cp.ci <> cp.cj OR EXISTS (SELECT 1 FROM asg WHERE asg.block = cp.block AND asg.cluster = cp.ci AND asg.attr IN (k.attr_l, k.attr_r))
  GROUP BY ALL),
dist AS (SELECT block, ci, cj, d_s, coalesce(d_a, 1.0::DOUBLE) AS d_a, (d_s + coalesce(d_a, 1.0::DOUBLE)) / 2 AS d FROM ds LEFT JOIN da USING (block, ci, cj)),
own AS (SELECT block, ci AS c, d AS own FROM dist WHERE ci = cj),
ways AS (SELECT block, ci AS c, cj AS o, d FROM dist WHERE ci <> cj UNION ALL SELECT block, cj, ci, d FROM dist WHERE ci <> cj),
ratio AS (
  SELECT w.block, w.c, w.d, w.o, x.own AS own, CASE WHEN w.d = 0 THEN 'inf'::DOUBLE ELSE (x.own + y.own) / w.d END AS r
  FROM ways w JOIN own x ON x.block = w.block AND x.c = w.c JOIN own y ON y.block = w.block AND y.c = w.o),
tops AS (SELECT own.block, own.c, coalesce(max(r), any_value(own.own)) AS r FROM own LEFT JOIN ratio USING (block, c) GROUP BY ALL),
phi_all AS (SELECT block, avg(r) AS phi FROM tops GROUP BY block),
phi AS (SELECT block, avg(r) AS phi FROM tops WHERE EXISTS (SELECT 1 FROM asg WHERE asg.block = tops.block AND asg.cluster = tops.c AND asg.attr = 'n') GROUP BY block)"""

COLLAPSED = GOLD + """,
w AS (
  SELECT l.block, l.attr_r AS attr, x.cluster AS key_cl, y.cluster AS val_cl, count(DISTINCT l.source) AS w FROM links l
  JOIN asg x ON x.block = l.block AND x.attr = l.attr_l AND x.rep = l.u JOIN asg y ON y.block = l.block AND y.attr = l.attr_r AND y.rep = l.v
  WHERE l.attr_l = 'n' GROUP BY ALL),
sides AS (SELECT attr, 'key' AS side, key_cl AS node, val_cl AS other, w FROM w UNION ALL SELECT attr, 'val', val_cl, key_cl, w FROM w),
alpha AS (
  SELECT attr, sum(sd) AS alpha FROM (
    SELECT attr, side, avg(sd) AS sd FROM (SELECT attr, side, node, coalesce(stddev_samp(w), 0) AS sd FROM sides GROUP BY ALL) GROUP BY ALL) GROUP BY attr),
ranked AS (SELECT *, row_number() OVER (PARTITION BY attr, side, node ORDER BY w DESC, other) AS r FROM sides),
ls2 AS (
  SELECT attr, side, node, w1, w2, (w1 + w2) / (w1 - w2 + greatest(alpha, 1e-9)) AS ls2 FROM (
    SELECT attr, side, node, max(w) FILTER (WHERE r = 1) AS w1, coalesce(max(w) FILTER (WHERE r = 2), 0) AS w2 FROM ranked WHERE r <= 2 GROUP BY ALL) JOIN alpha USING (attr)),
cand AS (
  SELECT attr, side, node, ls2, rk FROM (
    SELECT *, row_number() OVER (PARTITION BY attr, side ORDER BY ls2 DESC, node) AS rk, count(*) OVER (PARTITION BY attr, side) AS n FROM ls2) WHERE rk <= floor(n * 0.3)),
pre AS (
  SELECT attr, side, node, r AS t, sum(w) OVER o / (max(w) OVER o - min(w) OVER o + greatest(alpha, 1e-9)) AS ls
  FROM ranked JOIN cand USING (attr, side, node) JOIN alpha USING (attr)
  WINDOW o AS (PARTITION BY attr, side, node ORDER BY r ROWS UNBOUNDED PRECEDING)),
deg AS (
  SELECT attr, side, node, coalesce(min(CASE WHEN t > 2 AND ls <= prev THEN t END) - 1, max(t)) AS deg
  FROM (SELECT *, lag(ls) OVER (PARTITION BY attr, side, node ORDER BY t) AS prev FROM pre) GROUP BY ALL),
m AS (SELECT attr, key_cl, val_cl, w FROM (SELECT *, row_number() OVER (PARTITION BY attr, key_cl ORDER BY w DESC, val_cl) AS r FROM w) WHERE r <= 2),
msides AS (SELECT attr, 'key' AS side, key_cl AS node, val_cl AS other, w FROM m UNION ALL SELECT attr, 'val', val_cl, key_cl, w FROM m),
gap AS (SELECT attr, side, node, max(w) - min(w) AS gap FROM msides GROUP BY ALL)"""

FUSED = LISTINGS + """,
fe AS (
  SELECT block, n::VARCHAR AS key, 'p' AS attr, p::VARCHAR AS rep, count(DISTINCT source) AS k FROM listings GROUP BY ALL
  UNION ALL SELECT block, n::VARCHAR, 'a', a::VARCHAR, count(DISTINCT source) FROM listings GROUP BY ALL),
sup AS (
  SELECT x.block, x.key, x.attr, x.rep, round(sum(y.k * CASE WHEN x.rep = y.rep THEN 1.0::DOUBLE
    WHEN x.attr <> 'p' AND 1 - abs(x.rep::DOUBLE - y.rep::DOUBLE) / 10000000.0::DOUBLE >= 0.95 THEN 1 - abs(x.rep::DOUBLE - y.rep::DOUBLE) / 10000000.0::DOUBLE ELSE 0.0::DOUBLE END), 9) AS support
  FROM fe x JOIN fe y USING (block, key, attr) GROUP BY ALL),
fused AS (SELECT block, key, attr, rep, support FROM (SELECT *, row_number() OVER (PARTITION BY block, key, attr ORDER BY support DESC, rep) AS r FROM sup) WHERE r = 1)"""

_S = lambda x: f"CASE WHEN 1 - abs(a.{x} - b.{x}) / 10000000.0::DOUBLE >= 0.95 THEN 1 - abs(a.{x} - b.{x}) / 10000000.0::DOUBLE ELSE 0.0::DOUBLE END"
LINKED = "RECURSIVE " + LISTINGS + f""",
lp AS (
  SELECT a.block, a.rec_id AS rec_a, b.rec_id AS rec_b, ({_S('n')} + CASE WHEN a.p = b.p THEN 1.0::DOUBLE ELSE 0.0::DOUBLE END + {_S('a')}) / 3 AS sim
  FROM listings a JOIN listings b ON a.block = b.block AND a.rec_id < b.rec_id),
le AS (SELECT block, rec_a, rec_b FROM lp WHERE sim >= 0.85 - 1e-9),
links2 AS (SELECT rec_a AS x, rec_b AS y FROM le UNION ALL SELECT rec_b, rec_a FROM le),
reach(x, y) AS (SELECT rec_id, rec_id FROM listings UNION SELECT r.x, b.y FROM reach r JOIN links2 b ON r.y = b.x),
comp AS (SELECT x AS rec_id, min(y) AS entity FROM reach GROUP BY x),
lent AS (
  SELECT DISTINCT block, c.entity, source, 'n' AS attr, n::VARCHAR AS rep FROM listings l JOIN comp c USING (rec_id)
  UNION SELECT block, c.entity, source, 'p', p::VARCHAR FROM listings l JOIN comp c USING (rec_id)
  UNION SELECT block, c.entity, source, 'a', a::VARCHAR FROM listings l JOIN comp c USING (rec_id)),
votes AS (SELECT block, entity, attr, rep, count(DISTINCT source) AS n_src FROM lent GROUP BY ALL),
vote AS (SELECT block, entity, attr, rep, n_src FROM (SELECT *, row_number() OVER (PARTITION BY block, entity, attr ORDER BY n_src DESC, rep) AS r FROM votes) WHERE r = 1)"""


FUSED_ENTITIES = "RECURSIVE " + GOLD + FUSED.removeprefix(LISTINGS) + """,
tie AS (SELECT block, 'n:' || key AS x, attr || ':' || rep AS y FROM fused),
ties AS (SELECT * FROM tie UNION SELECT block, y, x FROM tie),
far(block, x, y) AS (SELECT block, x, x FROM ties UNION SELECT f.block, f.x, t.y FROM far f JOIN ties t ON t.block = f.block AND t.x = f.y),
fent AS (SELECT block, min(y) AS entity, substr(x, 1, 1) AS attr, substr(x, 3) AS rep FROM far GROUP BY block, x)"""


def _t(what: str) -> str:
    return _u("entity", "source", f"'{what}'", "'text'")


def _letters(salt: str, x: str, n: int) -> str:
    return f"translate(substr(md5('{salt}|' || ({x})), 1, {n}), '0123456789abcdef', 'abcdefghijklmnop')"


def _named(x: str, n: int = 6) -> str:
    return f"{_letters('first', x, 7)} || ' ' || {_letters('second', x, n)} || ' ' || ['cafe', 'shop', 'books', 'bank'][({x}) % 4 + 1]"


TEXT = f"""tl0 AS (
  SELECT c_custkey AS entity, c_nationkey AS zip, n_nationkey AS source, c_custkey + 1 - 2 * (c_custkey % 2) AS other FROM customer, nation
  WHERE n_nationkey < 20 AND {_u('c_custkey', 'n_nationkey', "'rec'", "'text'")} < 0.3),
tl1 AS (
  SELECT *, lpad(((CASE WHEN {_t('phone')} < 0.8 THEN entity ELSE other END * 7919 + 13) % 10000000)::VARCHAR, 7, '0') AS d,
    (1 + (CASE WHEN {_t('addr')} < 0.75 THEN entity ELSE other END * 37) % 900)::VARCHAR AS number FROM tl0),
tl AS (
  SELECT zip, entity, source, entity * 100 + source AS rec_id,
    CASE WHEN {_t('name')} < 0.7 THEN {_named('entity')} WHEN {_t('name')} < 0.85 THEN {_named('entity', 5)}
         WHEN {_t('name')} < 0.95 THEN {_letters('first', 'entity', 7)} || ' ' || {_letters('second', 'entity', 6)} ELSE {_named('other')} END AS n,
    CASE WHEN {_t('phone')} < 0.9 THEN CASE WHEN source % 2 = 0 THEN '(201) ' ELSE '201-' END || substr(d, 1, 3) || '-' || substr(d, 4, 4) END AS p,
    CASE WHEN {_t('addr')} < 0.8 THEN number || ' ' || {_letters('street', 'entity // 8', 6)} || CASE WHEN {_t('addr')} < 0.6 THEN ' st' ELSE ' street' END END AS a,
    CASE WHEN {_t('name')} < 0.7 THEN 0 WHEN {_t('name')} < 0.95 THEN 2 ELSE 1 END AS n_kind,
    CASE WHEN {_t('phone')} < 0.8 THEN 0 ELSE 1 END AS p_kind, CASE WHEN {_t('addr')} < 0.75 THEN 0 ELSE 1 END AS a_kind
  FROM tl1)"""

TEXT_PAIRS = TEXT + r""",
reps AS (SELECT n, p, a, min(rec_id) AS rec_id, regexp_replace(p, '[^0-9]', '', 'g') AS d, array_to_string(regexp_extract_all(a, '[0-9]+'), ' ') AS m FROM tl GROUP BY n, p, a),
words AS (SELECT DISTINCT rec_id, unnest(string_split(n, ' ')) AS word FROM reps WHERE n IS NOT NULL),
rare AS (
  SELECT rec_id, word FROM (
    SELECT *, row_number() OVER (PARTITION BY rec_id ORDER BY df, word) AS r FROM words JOIN (SELECT word, count(*) AS df FROM words GROUP BY word) USING (word)) WHERE r <= 2),
keys AS (
  SELECT DISTINCT rec_id, word || '|p' || d AS key FROM rare JOIN reps USING (rec_id) WHERE d <> ''
  UNION SELECT rec_id, word || '|a' || m FROM rare JOIN reps USING (rec_id) WHERE m <> '' AND a IS NOT NULL
  UNION SELECT rec_id, 'p' || d || '|a' || m FROM reps WHERE d <> '' AND m <> '' AND a IS NOT NULL),
met AS (SELECT DISTINCT x.rec_id AS rec_a, y.rec_id AS rec_b FROM keys x JOIN keys y ON x.key = y.key AND x.rec_id < y.rec_id),
judged AS (
  SELECT rec_a, rec_b, jaro_winkler_similarity(x.n, y.n) AS s_n, (x.d = y.d)::INT::DOUBLE AS s_p,
    CASE WHEN x.m = y.m AND x.a IS NOT NULL AND y.a IS NOT NULL THEN jaro_winkler_similarity(x.a, y.a) ELSE 0 END AS s_a
  FROM met JOIN reps x ON x.rec_id = rec_a JOIN reps y ON y.rec_id = rec_b),
tc AS (
  SELECT * FROM judged WHERE (CASE WHEN s_n >= 0.9 THEN 1 ELSE 0 END + CASE WHEN s_p = 1 THEN 1 ELSE 0 END + CASE WHEN s_a >= 0.9 THEN 1 ELSE 0 END) >= 2)"""

TEXT_BLOCKS = "RECURSIVE " + TEXT_PAIRS + """,
te AS (SELECT rec_a AS x, rec_b AS y FROM tc UNION ALL SELECT rec_b, rec_a FROM tc),
treach(x, y) AS (SELECT rec_id, rec_id FROM reps UNION SELECT r.x, e.y FROM treach r JOIN te e ON r.y = e.x),
tblock AS (SELECT x AS rec_id, min(y) AS block FROM treach GROUP BY x),
tb AS (
  SELECT tl.*, block FROM tl JOIN reps r ON tl.n IS NOT DISTINCT FROM r.n AND tl.p IS NOT DISTINCT FROM r.p AND tl.a IS NOT DISTINCT FROM r.a JOIN tblock ON tblock.rec_id = r.rec_id)"""


def with_(prefix: str, query: str, **fills: str) -> str:
    for k, v in fills.items():
        prefix = prefix.replace("{" + k + "}", v)
    return f"WITH {prefix.removeprefix('RECURSIVE ')}\n{query}" if not prefix.startswith("RECURSIVE") else f"WITH {prefix}\n{query}"


def prf(result: str, gold: str) -> str:
    """Precision, recall and F of two relations with equal columns."""
    return f"""SELECT {{label}} round(b / nullif(m, 0), 9) AS p, round(b / nullif(g, 0), 9) AS r,
  round(2 * (b / nullif(m, 0)) * (b / nullif(g, 0)) / nullif(b / nullif(m, 0) + b / nullif(g, 0), 0), 9) AS f
FROM (SELECT (SELECT count(*) FROM ({result})) AS m, (SELECT count(*) FROM ({gold})) AS g, (SELECT count(*) FROM ({result} INTERSECT {gold})) AS b)"""


GOLD_CROSS = "SELECT DISTINCT l.block, l.rep AS u, r.rep AS v FROM gold l JOIN gold r USING (block, entity) WHERE l.attr = 'n' AND r.attr = '{attr}'"
