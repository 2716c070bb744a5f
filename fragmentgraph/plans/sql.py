"""SQL texts of the graphs and problems, for checks by another engine."""

from __future__ import annotations

from ..model import KINDS

K = {k: v << 40 for k, v in KINDS.items()}

PAIRS = "SELECT o_custkey, l_partkey, min(l_quantity)::BIGINT AS q, min(l_discount) AS disc FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY ALL"
TRADE = f"SELECT {K['customer']} + o_custkey AS src, {K['part']} + l_partkey AS dst, q AS weight FROM ({PAIRS})"
SPARSE = f"SELECT DISTINCT {K['customer']} + o_custkey AS src, {K['part']} + l_partkey AS dst, 1::BIGINT AS weight FROM orders JOIN lineitem ON o_orderkey = l_orderkey WHERE l_quantity >= 49"
_SEC = "floor(epoch(ts))::BIGINT"
ROAD = f"""SELECT {K['event']} + event_id AS src, {K['event']} + nxt AS dst, weight FROM (
  SELECT event_id, lead(event_id) OVER w AS nxt, lead({_SEC}) OVER w - {_SEC} + 1 AS weight FROM events WINDOW w AS (PARTITION BY ts::DATE ORDER BY ts, event_id)
) WHERE nxt IS NOT NULL
UNION ALL
SELECT {K['event']} + a.event_id, {K['event']} + b.event_id, 1 + (b.sec - a.sec) % 3600 FROM (
  SELECT event_id, ts::DATE AS day, {_SEC} AS sec, row_number() OVER (PARTITION BY ts::DATE ORDER BY ts, event_id) AS r FROM events) a
JOIN (SELECT event_id, ts::DATE AS day, {_SEC} AS sec, row_number() OVER (PARTITION BY ts::DATE ORDER BY ts, event_id) AS r FROM events) b
ON b.day = a.day + 1 AND b.r = a.r"""
CHAIN = f"""SELECT {K['event']} + event_id AS src, {K['event']} + nxt AS dst, weight FROM (
  SELECT event_id, lead(event_id) OVER w AS nxt, lead({_SEC}) OVER w - {_SEC} + 1 AS weight FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)
) WHERE nxt IS NOT NULL"""
LINKS = "SELECT DISTINCT page_id, unnest(regexp_extract_all(html, 'href=\"(/[^\"]*)\"', 1)) AS href FROM pages"
WEB = f"SELECT DISTINCT {K['page']} + page_id AS src, {K['path']} + ('0x' || substr(md5(href), 1, 9))::BIGINT AS dst, 1::BIGINT AS weight FROM ({LINKS})"
DOCCOPY = f"""SELECT DISTINCT {K['document']} + low AS src, {K['document']} + doc_id AS dst, 1::BIGINT AS weight FROM (
  SELECT DISTINCT doc_id, trim(line, ' ') AS line FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents)) d
JOIN (SELECT line, min(doc_id) AS low, count(*) AS n FROM (SELECT DISTINCT doc_id, trim(line, ' ') AS line FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents)) WHERE length(line) >= 20 GROUP BY line) k
USING (line) WHERE n >= 2 AND doc_id > low"""
THREAD = f"SELECT {K['turn']} + a.conv_id * 1000 + a.turn AS src, {K['turn']} + b.conv_id * 1000 + b.turn AS dst, 1::BIGINT AS weight FROM conversations a JOIN conversations b ON a.conv_id = b.conv_id AND b.turn = a.turn + 1"
_OL = "orders JOIN lineitem ON o_orderkey = l_orderkey"
KB = f"""SELECT DISTINCT src, dst, 1::BIGINT AS weight FROM (
  SELECT {K['customer']} + o_custkey AS src, {K['order']} + o_orderkey AS dst FROM orders
  UNION ALL SELECT {K['order']} + o_orderkey, {K['customer']} + o_custkey FROM orders
  UNION ALL SELECT {K['order']} + o_orderkey, {K['part']} + l_partkey FROM {_OL}
  UNION ALL SELECT {K['order']} + o_orderkey, {K['supplier']} + l_suppkey FROM {_OL}
  UNION ALL SELECT {K['supplier']} + l_suppkey, {K['part']} + l_partkey FROM {_OL}
  UNION ALL SELECT {K['supplier']} + s_suppkey, {K['nation']} + s_nationkey FROM supplier
  UNION ALL SELECT {K['customer']} + c_custkey, {K['nation']} + c_nationkey FROM customer
  UNION ALL SELECT {K['nation']} + n_nationkey, {K['region']} + n_regionkey FROM nation)"""
KB_NODES = f"""SELECT {K['region']} + r_regionkey AS id, 'region:' || r_name AS label FROM region
  UNION ALL SELECT {K['nation']} + n_nationkey, 'nation' FROM nation
  UNION ALL SELECT {K['customer']} + c_custkey, 'customer:' || c_mktsegment FROM customer
  UNION ALL SELECT {K['supplier']} + s_suppkey, 'supplier' FROM supplier
  UNION ALL SELECT {K['part']} + p_partkey, 'part:' || p_brand FROM part
  UNION ALL SELECT {K['order']} + o_orderkey, 'order:' || o_orderstatus FROM orders"""
TRADE100 = f"SELECT DISTINCT src, dst, weight FROM (SELECT * FROM ({TRADE}) UNION ALL SELECT dst, src, weight FROM ({TRADE}))"
TRADE100_NODES = f"SELECT id, 'L' || (((id % 1000003) * 7919 + 17) % 100)::VARCHAR AS label FROM (SELECT DISTINCT unnest([src, dst]) AS id FROM ({TRADE}))"
RATINGS = f"""SELECT {K['customer']} + o_custkey AS src, {K['part']} + l_partkey AS dst, q AS rating_raw,
  1.0::DOUBLE + ((2 * g + 3 * h + g * h) % 5)::DOUBLE + 10::DOUBLE * (disc - 0.05::DOUBLE) AS rating, (31 * o_custkey + 17 * l_partkey) % 10 = 0 AS test
FROM ({PAIRS})
JOIN (SELECT c_custkey, dense_rank() OVER (ORDER BY c_mktsegment) - 1 AS g FROM customer) ON c_custkey = o_custkey
JOIN (SELECT p_partkey, dense_rank() OVER (ORDER BY p_type) - 1 AS h FROM part) ON p_partkey = l_partkey"""


def arcs(edges: str, directed: bool = False) -> str:
    return f"SELECT src, dst, weight FROM ({edges})" if directed else f"SELECT src, dst, weight FROM ({edges}) UNION ALL SELECT dst, src, weight FROM ({edges})"


def nodes(edges: str) -> str:
    return f"SELECT DISTINCT unnest([src, dst]) AS id FROM ({edges})"


def sssp(edges: str, source: str, directed: bool = False, columns: str = "node, dist") -> str:
    """``source`` is a scalar subquery."""
    return f"""WITH RECURSIVE e AS MATERIALIZED ({arcs(edges, directed)}), v AS MATERIALIZED ({nodes(edges)}),
d(node, dist) USING KEY (node) AS (
  SELECT id, 0::BIGINT FROM v WHERE id = ({source})
  UNION
  SELECT e.dst, min(d.dist + e.weight) FROM d JOIN e ON e.src = d.node LEFT JOIN recurring.d AS r ON r.node = e.dst
  WHERE r.dist IS NULL OR d.dist + e.weight < r.dist GROUP BY e.dst
)
SELECT {columns} FROM (SELECT v.id AS node, d.dist AS dist FROM v LEFT JOIN d ON d.node = v.id)"""


def cc(edges: str, columns: str = "node, cid", extra_nodes: str | None = None) -> str:
    v = nodes(edges) if extra_nodes is None else extra_nodes
    return f"""WITH RECURSIVE e AS MATERIALIZED ({arcs(edges)}), v AS MATERIALIZED ({v}),
c(node, cid) USING KEY (node) AS (
  SELECT id, id FROM v
  UNION
  SELECT e.dst, min(c.cid) FROM c JOIN e ON e.src = c.node JOIN recurring.c AS r ON r.node = e.dst WHERE c.cid < r.cid GROUP BY e.dst
)
SELECT {columns} FROM c"""


def sim(edges: str, node_sql: str, labels: tuple, pattern_edges: tuple, columns: str = "u, v") -> str:
    lab = ", ".join(f"({i}, '{x}')" for i, x in enumerate(labels))
    pe = ", ".join(f"({a}, {b})" for a, b in pattern_edges)
    return f"""WITH RECURSIVE e AS MATERIALIZED (SELECT DISTINCT src, dst FROM ({edges})), n AS ({node_sql}),
pl(u, label) AS (VALUES {lab}), pe(u, w) AS (VALUES {pe}),
cand AS MATERIALIZED (SELECT pl.u, n.id AS v FROM n JOIN pl USING (label)),
need AS MATERIALIZED (SELECT c.u, c.v, pe.w FROM cand c JOIN pe ON pe.u = c.u),
succ AS MATERIALIZED (SELECT need.u, need.v, need.w, e.dst FROM need JOIN e ON e.src = need.v JOIN cand c2 ON c2.u = need.w AND c2.v = e.dst),
rem(u, v, hit) USING KEY (u, v) AS (
  SELECT DISTINCT u, v, 1 FROM need WHERE (u, v, w) NOT IN (SELECT u, v, w FROM succ)
  UNION
  SELECT DISTINCT need.u, need.v, 1 FROM need
  JOIN (SELECT DISTINCT s.u, s.v FROM succ s JOIN rem ON rem.u = s.w AND rem.v = s.dst) wake ON wake.u = need.u AND wake.v = need.v
  LEFT JOIN (SELECT s.u, s.v, s.w FROM succ s LEFT JOIN recurring.rem AS r ON r.u = s.w AND r.v = s.dst WHERE r.u IS NULL GROUP BY ALL) ok ON ok.u = need.u AND ok.v = need.v AND ok.w = need.w
  LEFT JOIN recurring.rem AS r2 ON r2.u = need.u AND r2.v = need.v
  WHERE ok.u IS NULL AND r2.u IS NULL
),
alive AS (SELECT u, v FROM cand WHERE (u, v) NOT IN (SELECT u, v FROM rem))
SELECT {columns} FROM alive WHERE (SELECT count(DISTINCT u) FROM alive) = {len(labels)}"""
