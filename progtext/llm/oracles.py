"""DuckDB SQL for the operators that SQL can express over whole tables."""

from __future__ import annotations

UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
WORDS = rf"regexp_extract_all(translate(text, '{UPPER}', '{UPPER.lower()}'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"

OP9 = f"""WITH w AS (SELECT doc_id, coalesce({WORDS}, []) AS ws FROM documents),
it AS (SELECT item_id, {WORDS} AS ws FROM benchmark WHERE text IS NOT NULL AND item_id IS NOT NULL),
im AS (SELECT item_id, ws, least(13, len(ws)) AS m FROM it WHERE len(ws) > 0),
pats AS (SELECT DISTINCT item_id, m, array_to_string(ws[k:k + m - 1], ' ') AS p FROM (SELECT *, unnest(range(1, len(ws) - m + 2)) AS k FROM im)),
lens AS (SELECT DISTINCT m FROM pats),
places AS (SELECT doc_id, m, k, array_to_string(ws[k:k + m - 1], ' ') AS p FROM (SELECT doc_id, ws, m, unnest(range(1, len(ws) - m + 2)) AS k FROM w, lens WHERE len(ws) >= m)),
occ AS (SELECT doc_id, k, m, item_id FROM places JOIN pats USING (m, p)),
hits AS (SELECT doc_id, count(DISTINCT spot) AS n_hit FROM (SELECT doc_id, unnest(range(k, k + m)) AS spot FROM occ) GROUP BY doc_id),
found AS (SELECT doc_id, count(*) AS n_items, sha256(string_agg(item, ',' ORDER BY item)) AS items_sha256 FROM (SELECT DISTINCT doc_id, item_id::VARCHAR AS item FROM occ) GROUP BY doc_id)
SELECT doc_id, len(ws)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items, coalesce(items_sha256, sha256('')) AS items_sha256, coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(ws) AS contaminated
FROM w LEFT JOIN hits USING (doc_id) LEFT JOIN found USING (doc_id)"""

ORACLES = {"op9_decontamination": OP9}
