"""DuckDB SQL that checks operators whose results SQL can express."""

LOWER = "translate(coalesce({}, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
PLAIN_WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"

OP3 = rf"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, regexp_extract_all({LOWER.format("text")}, '{PLAIN_WORD}') AS w FROM documents),
b AS (SELECT CAST(item_id AS VARCHAR) AS item, regexp_extract_all({LOWER.format("text")}, '{PLAIN_WORD}') AS w FROM benchmark WHERE item_id IS NOT NULL),
pattern AS (
  SELECT DISTINCT item, least(len(w), 10) AS size, array_to_string(w[i : i + least(len(w), 10) - 1], ' ') AS p
  FROM (SELECT item, w, unnest(range(1, greatest(len(w) - 10, 0) + 2)) AS i FROM b WHERE len(w) > 0)
),
sizes AS (SELECT DISTINCT size FROM pattern),
win AS (
  SELECT r, size, i, array_to_string(w[i : i + size - 1], ' ') AS p
  FROM (SELECT r, w, size, unnest(range(1, len(w) - size + 2)) AS i FROM d, sizes WHERE len(w) >= size)
),
hit AS (SELECT win.r, win.size, win.i, item FROM win JOIN pattern USING (size, p)),
pos AS (SELECT DISTINCT r, unnest(range(i, i + size)) AS k FROM hit),
n AS (SELECT r, count(*) AS n_hit FROM pos GROUP BY r),
its AS (SELECT r, count(DISTINCT item) AS n_items, string_agg(DISTINCT item, ',' ORDER BY item) AS items FROM hit GROUP BY r)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items,
  sha256(coalesce(items, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN n USING (r) LEFT JOIN its USING (r)
"""

OP8 = """
WITH p AS (SELECT page_id, encode(coalesce(html, '')) AS payload FROM pages),
o AS (SELECT payload, max(page_id) AS owner FROM p WHERE octet_length(payload) >= 1000 GROUP BY payload)
SELECT page_id, octet_length(p.payload) AS payload_bytes, sha1(p.payload) AS payload_digest,
  CASE WHEN owner IS NOT NULL AND owner IS DISTINCT FROM page_id THEN 'revisit' ELSE 'response' END AS record_type,
  CASE WHEN owner IS NOT NULL AND owner IS DISTINCT FROM page_id THEN owner END AS refers_to
FROM p LEFT JOIN o USING (payload)
"""
