"""SQL fragments that state graphs and motif tables on the given tables."""

from __future__ import annotations

G1 = "e AS (SELECT DISTINCT a.l_partkey AS src, b.l_partkey AS dst FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_partkey < b.l_partkey)"
G2 = """e AS (SELECT src, dst FROM (
  SELECT a.s AS src, b.s AS dst, count(*) AS n
  FROM (SELECT DISTINCT l_orderkey AS k, l_suppkey AS s FROM lineitem) a
  JOIN (SELECT DISTINCT l_orderkey AS k, l_suppkey AS s FROM lineitem) b ON a.k = b.k AND a.s < b.s GROUP BY 1, 2) WHERE n >= 22)"""
G3 = """arcs AS (SELECT DISTINCT src, dst FROM (
  SELECT user_id AS src, lead(user_id) OVER (PARTITION BY event_type ORDER BY ts, event_id) AS dst FROM events) WHERE dst IS NOT NULL AND src <> dst)"""
G3_SYM = G3 + ", e AS (SELECT DISTINCT least(src, dst) AS src, greatest(src, dst) AS dst FROM arcs)"
G4 = """lines AS (SELECT DISTINCT doc_id, trim(line) AS line FROM (
  SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents) WHERE length(trim(line)) >= 20),
often AS (SELECT line FROM lines GROUP BY line HAVING count(*) BETWEEN 2 AND 50),
held AS (SELECT l.doc_id, l.line FROM lines l JOIN often o ON l.line = o.line),
e AS (SELECT DISTINCT a.doc_id AS src, b.doc_id AS dst FROM held a JOIN held b ON a.line = b.line AND a.doc_id < b.doc_id)"""
G6 = """links AS (SELECT DISTINCT page_id, href FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS href FROM pages)),
often AS (SELECT href FROM links GROUP BY href HAVING count(*) BETWEEN 2 AND 45),
held AS (SELECT l.page_id, l.href FROM links l JOIN often o ON l.href = o.href),
e AS (SELECT DISTINCT a.page_id AS src, b.page_id AS dst FROM held a JOIN held b ON a.href = b.href AND a.page_id < b.page_id)"""

BOTH = "b AS (SELECT src AS u, dst AS v FROM e UNION ALL SELECT dst, src FROM e)"
NODES = "nodes AS (SELECT DISTINCT u AS node FROM b)"
DEG = "deg AS (SELECT u AS node, count(*) AS deg FROM b GROUP BY u)"
T3 = "t3 AS (SELECT x.src AS a, x.dst AS b, y.dst AS c FROM e x JOIN e y ON x.dst = y.src JOIN e z ON z.src = x.src AND z.dst = y.dst)"
K4 = """k4 AS (SELECT t.a, t.b, t.c, x.dst AS d FROM t3 t JOIN e x ON x.src = t.c JOIN e y ON y.src = t.a AND y.dst = x.dst
  JOIN e z ON z.src = t.b AND z.dst = x.dst)"""
K5 = """k5 AS (SELECT t.a, t.b, t.c, t.d, x.dst AS f FROM k4 t JOIN e x ON x.src = t.d JOIN e y ON y.src = t.a AND y.dst = x.dst
  JOIN e z ON z.src = t.b AND z.dst = x.dst JOIN e w ON w.src = t.c AND w.dst = x.dst)"""
EGO = "ego AS (SELECT u AS node, v AS member FROM b UNION ALL SELECT node, node FROM nodes)"


def with_(*parts: str) -> str:
    return "WITH " + ",\n".join(parts) + "\n"


def pair_weights(name: str, rows: str, cols: str, n: str = "1") -> str:
    """CTE ``name`` (u, v, weight) in both directions from rows of cliques."""
    c = cols.split()
    pairs = " UNION ALL ".join(f"SELECT {x} AS u, {y} AS v, {n} AS n FROM {rows}" for x in c for y in c if x != y)
    return f"{name} AS (SELECT u, v, CAST(sum(n) AS BIGINT) AS weight FROM ({pairs}) GROUP BY u, v HAVING sum(n) > 0)"


def instances(name: str, rows: str, cols: str) -> str:
    """CTE ``name`` (i, node): the members of numbered instances."""
    c = cols.split()
    return f"{name}_n AS (SELECT row_number() OVER () AS i, * FROM {rows}),\n{name} AS (" + " UNION ALL ".join(f"SELECT i, {x} AS node FROM {name}_n" for x in c) + ")"


def ego_scan(k: int, inst: str) -> str:
    """CTE ``scan`` (node, size, cut, vol, phi, bound_applies) by counting instances in every neighbourhood."""
    return f"""held AS (SELECT g.node, m.i, count(*) AS h FROM ego g JOIN {inst} m ON g.member = m.node GROUP BY 1, 2),
sums AS (SELECT node, sum(CASE WHEN h < {k} THEN 1 ELSE 0 END) AS cut, sum(h) AS vol FROM held GROUP BY node),
sized AS (SELECT node, count(*) AS size FROM ego GROUP BY node),
tot AS (SELECT count(*) AS total FROM {inst}),
raw AS (SELECT z.node, z.size, CAST(coalesce(s.cut, 0) AS BIGINT) AS cut, CAST(coalesce(s.vol, 0) AS BIGINT) AS vol, total
  FROM sized z LEFT JOIN sums s ON z.node = s.node CROSS JOIN tot),
scan AS (SELECT node, size, cut, vol, CASE WHEN least(vol, total - vol) > 0 THEN cut / CAST(least(vol, total - vol) AS DOUBLE) END AS phi,
  (SELECT bool_and(2 * vol <= total) FROM raw) AS bound_applies FROM raw)"""


def coin_sql(salt: str, *cols: str) -> str:
    """The md5 coin in [0, 1)."""
    text = " || '|' || ".join([f"'{salt}'", *(f"CAST({c} AS VARCHAR)" for c in cols)])
    return f"(CAST(CAST('0x' || substr(md5({text}), 1, 8) AS BIGINT) AS DOUBLE) / 4294967296.0)"


def push_sql(weights: str, seeds: str, keep: int, bank: int = 20000, ratio: int = 1000000) -> str:
    """CTEs up to ``ppr`` (seed, node, p, r): the fixed-point push, one round of all active nodes at a time."""
    return f"""wd AS (SELECT u, CAST(sum(weight) AS HUGEINT) AS d FROM {weights} GROUP BY u),
rounds(k, seed, node, p, r) AS (
  SELECT 0, s.seed, s.seed, CAST(0 AS HUGEINT), CAST(1000000000000 AS HUGEINT) FROM {seeds} s JOIN wd ON wd.u = s.seed
  UNION ALL
  SELECT k, seed, node, CAST(sum(p) AS HUGEINT), CAST(sum(r) AS HUGEINT) FROM (
    WITH act AS (
      SELECT q.k, q.seed, q.node, q.r, wd.d, (CAST({keep} AS HUGEINT) * wd.d) // 2 AS half FROM rounds q JOIN wd ON wd.u = q.node
      WHERE q.r >= CAST({keep} AS HUGEINT) * wd.d),
    mv AS (SELECT *, r - half AS x, ((r - half) * {bank}) // {ratio} AS bank FROM act),
    sent AS (SELECT m.seed, m.node, w.v, ((m.x - m.bank) * w.weight) // m.d AS share FROM mv m JOIN {weights} w ON w.u = m.node)
    SELECT q.k + 1 AS k, q.seed, q.node, q.p, q.r FROM rounds q WHERE q.seed IN (SELECT seed FROM act)
    UNION ALL SELECT k + 1, seed, node, bank, -x + (x - bank) FROM mv
    UNION ALL SELECT (SELECT max(k) + 1 FROM act), seed, node, CAST(0 AS HUGEINT), -share FROM sent
    UNION ALL SELECT (SELECT max(k) + 1 FROM act), seed, v, CAST(0 AS HUGEINT), share FROM sent)
  GROUP BY k, seed, node),
ends AS (SELECT seed, max(k) AS k FROM rounds GROUP BY seed),
ppr AS (SELECT q.seed, q.node, CAST(q.p AS BIGINT) AS p, CAST(q.r AS BIGINT) AS r FROM rounds q JOIN ends x ON q.seed = x.seed AND q.k = x.k WHERE q.p > 0 OR q.r > 0)"""
