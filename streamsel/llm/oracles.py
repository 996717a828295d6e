"""DuckDB SQL for the queries that SQL can express; the others are tested against brute force."""

from __future__ import annotations

JACCARD = r"""
WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS (SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 4 THEN [array_to_string(w, ' ')]
      ELSE list_transform(range(1, len(w) - 2), lambda i: w[i] || ' ' || w[i + 1] || ' ' || w[i + 2] || ' ' || w[i + 3]) END) AS g FROM w),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
c AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS shared FROM s a JOIN s b ON a.g = b.g AND a.doc_id <> b.doc_id GROUP BY ALL),
e AS (SELECT x, y FROM c JOIN n p ON p.doc_id = x JOIN n q ON q.doc_id = y WHERE 100 * shared >= 85 * (p.n + q.n - shared)),
reach AS (SELECT doc_id, doc_id AS r FROM n UNION SELECT reach.doc_id, e.y FROM reach JOIN e ON e.x = reach.r),
least AS (SELECT doc_id, min(r) AS r FROM reach GROUP BY doc_id)
SELECT d.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, coalesce(least.r, d.doc_id) AS component_id FROM documents d LEFT JOIN n USING (doc_id) LEFT JOIN least USING (doc_id)"""


def _level(name: str, below: str, level: int) -> str:
    return f"""
{name} AS (SELECT r, file, {level} AS level, node // 16 AS node, NULL::BIGINT AS page_id, min(a) AS a, max(z) AS z, sum(n)::BIGINT AS n,
  sha256(string_agg(a || ':' || z || ':' || digest, '|' ORDER BY node)) AS digest FROM {below} GROUP BY r, file, node // 16)"""


MERKLE = f"""
WITH p AS (SELECT page_id, coalesce(url, '') AS url, coalesce(html, '') AS html FROM pages),
pair AS (SELECT 'ours' AS r, * FROM p UNION ALL SELECT 'theirs', page_id, url, CASE page_id % 997 WHEN 1 THEN '!' || substr(html, 2) WHEN 2 THEN substr(html, 1, 64) ELSE html END FROM p),
raw AS (SELECT r, page_id, page_id // 4096 AS file, replace('WARC/1.1~WARC-Type: response~WARC-Target-URI: ', '~', chr(13) || chr(10)) || url || replace('~Content-Type: text/html~Content-Length: ', '~', chr(13) || chr(10)) || strlen(html) || replace('~~', '~', chr(13) || chr(10)) || html || replace('~~', '~', chr(13) || chr(10)) AS data FROM pair),
rec AS (SELECT r, page_id, file, strlen(data) AS size, sha256(data) AS digest FROM raw),
l0 AS (SELECT r, file, 0 AS level, row_number() OVER w - 1 AS node, page_id, sum(size) OVER w - size AS a, sum(size) OVER w AS z, 1::BIGINT AS n, digest FROM rec WINDOW w AS (PARTITION BY r, file ORDER BY page_id, digest, size ROWS UNBOUNDED PRECEDING)),
{_level("l1", "l0", 1)},{_level("l2", "l1", 2)},{_level("l3", "l2", 3)},
deep AS (SELECT CASE WHEN m < 16 THEN 1 WHEN m < 256 THEN 2 ELSE 3 END AS d FROM (SELECT max(node) AS m FROM l0)),
t AS (SELECT * FROM l0 UNION ALL SELECT * FROM l1 UNION ALL SELECT * FROM l2 UNION ALL SELECT * FROM l3)
SELECT o.file, o.level::BIGINT AS level, o.node, o.page_id, o.a::BIGINT AS start, o.z::BIGINT AS "end", o.n AS n_records, o.digest,
  CASE WHEN o.digest = x.digest AND o.a = x.a AND o.z = x.z THEN 'sound' ELSE 'differs' END AS status
FROM t o JOIN t x ON x.r = 'theirs' AND x.file = o.file AND x.level = o.level AND x.node = o.node, deep WHERE o.r = 'ours' AND o.level <= d"""


def oracle_sql() -> dict[str, str]:
    return {"op5_jaccard_join": JACCARD, "op8_merkle_audit": MERKLE}
