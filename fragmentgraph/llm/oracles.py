"""SQL of the corpus operators that SQL can express, for checks by another engine."""

from __future__ import annotations

# Words of lower-cased texts; a window of an item is 10 words, or all of a shorter item.
OP3 = r"""
WITH d AS (SELECT row_number() OVER () AS rid, doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS ws FROM documents),
b AS (SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS ws FROM benchmark),
iw AS (SELECT DISTINCT item_id, least(len(ws), 10) AS n, array_to_string(ws[i:i + least(len(ws), 10) - 1], ' ') AS k FROM (SELECT item_id, ws, unnest(range(1, greatest(len(ws) - 9, 1) + 1)) AS i FROM b WHERE len(ws) > 0)),
dw AS (SELECT rid, i, n, array_to_string(ws[i:i + n - 1], ' ') AS k FROM (SELECT rid, ws, n, unnest(range(1, len(ws) - n + 2)) AS i FROM d, (SELECT DISTINCT n FROM iw) WHERE len(ws) >= n)),
m AS (SELECT rid, i, dw.n, item_id FROM dw JOIN iw ON iw.k = dw.k AND iw.n = dw.n),
h AS (SELECT rid, count(DISTINCT p) AS n_hit FROM (SELECT rid, unnest(range(i, i + n)) AS p FROM m) GROUP BY rid),
t AS (SELECT rid, count(*) AS n_items, string_agg(x, ',' ORDER BY x) AS ids FROM (SELECT DISTINCT rid, item_id::VARCHAR AS x FROM m) GROUP BY rid)
SELECT doc_id, len(ws)::BIGINT AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN h USING (rid) LEFT JOIN t USING (rid)
"""

# Windows of 35 words that start at more than one place; covered words go.
OP10 = r"""
WITH d AS (SELECT row_number() OVER () AS rid, doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS ws FROM documents),
w AS (SELECT rid, i, array_to_string(ws[i:i + 34], ' ') AS k FROM (SELECT rid, ws, unnest(range(1, len(ws) - 33)) AS i FROM d WHERE len(ws) >= 35)),
r AS (SELECT rid, i FROM w WHERE k IN (SELECT k FROM w GROUP BY k HAVING count(*) > 1)),
g AS (SELECT DISTINCT rid, unnest(range(i, i + 35)) AS p FROM r),
a AS (SELECT rid, unnest(ws) AS x, unnest(range(1, len(ws) + 1)) AS p FROM d),
k AS (SELECT rid, string_agg(x, ' ' ORDER BY p) AS kept, count(*) AS n FROM a ANTI JOIN g USING (rid, p) GROUP BY rid)
SELECT doc_id, len(ws)::BIGINT AS n_words, len(ws)::BIGINT - coalesce(n, 0) AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256 FROM d LEFT JOIN k USING (rid)
"""

# Sets of 2-word shingles (one word alone is its own), links at 0.8, smallest id reachable.
OP8 = r"""
WITH RECURSIVE d AS MATERIALIZED (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws FROM documents),
s AS MATERIALIZED (SELECT DISTINCT doc_id, array_to_string(ws[i:i + 1], ' ') AS x FROM (SELECT doc_id, ws, unnest(range(1, greatest(len(ws) - 1, 1) + 1)) AS i FROM d WHERE len(ws) > 0)),
n AS MATERIALIZED (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
l AS MATERIALIZED (SELECT a, b FROM (SELECT p.doc_id AS a, q.doc_id AS b, count(*) AS m FROM s p JOIN s q ON p.x = q.x AND p.doc_id < q.doc_id GROUP BY ALL)
  JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * m >= 80 * (x.n + y.n - m)),
e AS MATERIALIZED (SELECT a, b FROM l UNION ALL SELECT b, a FROM l),
c(node, cid) USING KEY (node) AS (
  SELECT doc_id, doc_id FROM d
  UNION
  SELECT e.b, min(c.cid) FROM c JOIN e ON e.a = c.node JOIN recurring.c AS r ON r.node = e.b WHERE c.cid < r.cid GROUP BY e.b
)
SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles, cid AS component_id, d.doc_id = cid AS kept FROM d JOIN c ON c.node = d.doc_id LEFT JOIN n ON n.doc_id = d.doc_id
"""


def _crc_table() -> str:
    """The table of the reflected polynomial 0xEDB88320, byte by byte."""
    out = []
    for byte in range(256):
        for _ in range(8):
            byte = byte >> 1 ^ (0xEDB88320 if byte & 1 else 0)
        out.append(byte)
    return f"{out}::BIGINT[]"


# Contiguous shards of equal bytes in the order of ids; the checksum is a fold over the text's bytes.
OP6 = f"""
WITH d AS MATERIALIZED (SELECT doc_id, coalesce(octet_length(encode(text)), 0)::BIGINT + 8 AS size, hex(encode(coalesce(text, ''))) AS h FROM documents),
c AS MATERIALIZED (SELECT doc_id, size, xor(list_reduce(list_transform(range(1, length(h), 2), lambda i: ('0x' || substr(h, i, 2))::BIGINT), lambda z, x: xor(z >> 8, ({_crc_table()})[(xor(z, x) & 255) + 1]), 4294967295::BIGINT), 4294967295::BIGINT) AS text_crc32 FROM d),
p AS (SELECT *, sum(size) OVER (ORDER BY doc_id, text_crc32, size ROWS UNBOUNDED PRECEDING)::BIGINT - size AS before, sum(size) OVER ()::BIGINT AS total, row_number() OVER (ORDER BY doc_id, text_crc32, size) AS r FROM c),
s AS (SELECT *, least(23, ((2 * before + size) * 24) // (2 * total))::INTEGER AS shard FROM p)
SELECT doc_id, size, text_crc32, 'bytes' AS law, shard, r - min(r) OVER (PARTITION BY shard) AS slot, NULL::INTEGER AS grown_shard FROM s
"""


def op4_sql(rules: list[tuple[str, str]], link: str, redirect: str, damping: int, rounds: int, unit: int, threshold: int) -> str:
    """Rules, host graph and both propagations, round by round."""
    quoted = lambda x: "'" + x.replace("'", "''") + "'"
    rule = verdict = "NULL"
    for name, what in sorted(rules, key=lambda r: (len(r[0]), r)):
        own, _, rest = name.partition("/")
        fits = f"(host = {quoted(own)} OR ends_with(host, {quoted('.' + own)})) AND starts_with(path, {quoted('/' + rest)})"
        rule, verdict = (f"CASE WHEN {fits} THEN {quoted(x)} ELSE {y} END" for x, y in ((name, rule), (what, verdict)))
    tail = "CASE WHEN instr({0}, '://') > 0 THEN substr({0}, instr({0}, '://') + 3) END"
    host = "coalesce(lower(regexp_extract(" + tail + ", '^[^/?#]*')), '')"
    chains = []
    for name, edges in (("trust", "SELECT src, dst FROM edges"), ("distrust", "SELECT dst AS src, src AS dst FROM edges")):
        share = "good" if name == "trust" else "bad"
        chains.append(f"{name}_e AS MATERIALIZED (SELECT src, dst, count(*) OVER (PARTITION BY src) AS degree FROM ({edges}))")
        chains.append(f"{name}_0 AS MATERIALIZED (SELECT host, ({share} * {unit}) // n AS score FROM hosts WHERE {share} > 0)")
        for k in range(1, rounds + 1):
            sent = f"SELECT e.dst AS host, (s.score * {damping}) // (100 * e.degree) AS got FROM {name}_e e JOIN {name}_{k - 1} s ON s.host = e.src"
            base = f"SELECT host, (score * {100 - damping}) // 100 FROM {name}_0"
            chains.append(f"{name}_{k} AS MATERIALIZED (SELECT host, CAST(sum(got) AS BIGINT) AS score FROM ({sent} UNION ALL {base}) GROUP BY host HAVING sum(got) > 0)")
    found = f"list_concat(coalesce(regexp_extract_all(html, {quoted(link)}, 1), []), coalesce(regexp_extract_all(html, {quoted(redirect)}, 1), []))"
    return f"""
WITH u AS MATERIALIZED (
  SELECT page_id, html, {host.format("url")} AS host,
         coalesce(regexp_extract(regexp_replace({tail.format("url")}, '^[^/?#]*', ''), '^[^?#]*'), '') AS path
  FROM pages),
judged AS MATERIALIZED (SELECT page_id, host, path, {rule} AS rule, {verdict} AS ruled FROM u),
hosts AS MATERIALIZED (
  SELECT host, count(*) AS n, count(*) FILTER (ruled = 'allow') AS good, count(*) FILTER (ruled = 'block') AS bad
  FROM judged WHERE host <> '' GROUP BY host),
raw AS (SELECT host AS src, unnest({found}) AS link FROM u),
linked AS (
  SELECT DISTINCT src, {host.format("full_link")} AS dst
  FROM (SELECT src, CASE WHEN starts_with(link, '//') THEN 'x:' || link ELSE link END AS full_link FROM raw)
  WHERE src <> ''),
named AS MATERIALIZED (SELECT host FROM hosts UNION SELECT dst FROM linked WHERE dst <> ''),
labels AS (SELECT string_split(host, '.') AS part FROM named WHERE regexp_matches(host, '[a-z]$')),
above AS (
  SELECT DISTINCT array_to_string(part[k:], '.') AS src, array_to_string(part[k + 1:], '.') AS dst
  FROM (SELECT part, unnest(range(1, len(part) - 1)) AS k FROM labels WHERE len(part) > 2)),
edges AS MATERIALIZED (
  SELECT src, dst FROM linked WHERE dst <> '' UNION SELECT host, host FROM named
  UNION SELECT src, dst FROM above UNION SELECT dst, src FROM above),
{(","+chr(10)).join(chains)}
SELECT j.page_id, j.host, j.path, j.rule,
       coalesce(j.ruled, CASE WHEN coalesce(d.score, 0) - coalesce(t.score, 0) >= {unit * threshold // 100} THEN 'block' ELSE 'allow' END) AS verdict,
       coalesce(t.score, 0) AS trust, coalesce(d.score, 0) AS distrust
FROM judged j LEFT JOIN trust_{rounds} t ON t.host = j.host LEFT JOIN distrust_{rounds} d ON d.host = j.host
"""
