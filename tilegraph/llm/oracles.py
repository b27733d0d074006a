"""SQL of the text queries that SQL can express over whole tables."""

from __future__ import annotations

_BIT = "substr(bits, 5 * i::INTEGER + {k}, 1)::INTEGER * {v}"
_FIVE = " + ".join(_BIT.format(k=k + 1, v=16 >> k) for k in range(5))

WARC = f"""
WITH p AS (SELECT page_id, coalesce(html, '') AS html FROM pages),
d AS (SELECT page_id, html, array_to_string(list_transform(string_split(sha1(html), ''), lambda c: lpad(bin((position(c IN '0123456789abcdef') - 1)::INTEGER), 4, '0')), '') AS bits FROM p),
f AS (SELECT html, min(page_id) AS keeper FROM p GROUP BY html)
SELECT page_id, octet_length(encode(html))::BIGINT AS payload_bytes,
array_to_string(list_transform(range(32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', 1 + {_FIVE}, 1)), '') AS payload_digest,
CASE WHEN page_id = keeper THEN 'response' ELSE 'revisit' END AS record_type,
CASE WHEN page_id <> keeper THEN keeper END AS refers_to
FROM d JOIN f USING (html)
"""

NEAR = r"""
WITH RECURSIVE w AS (SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS words FROM documents),
s AS MATERIALIZED (SELECT DISTINCT doc_id, unnest(CASE WHEN len(words) = 0 THEN [] WHEN len(words) < 5 THEN [array_to_string(words, ' ')] ELSE list_transform(range(1, len(words) - 3), lambda i: array_to_string(words[i : i + 4], ' ')) END) AS g FROM w),
n AS MATERIALIZED (SELECT w.doc_id, count(g) AS n FROM w LEFT JOIN s ON s.doc_id = w.doc_id GROUP BY w.doc_id),
links AS MATERIALIZED (SELECT a, b FROM (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS c FROM s x JOIN s y ON x.g = y.g AND x.doc_id <> y.doc_id GROUP BY 1, 2) JOIN n p ON p.doc_id = a JOIN n q ON q.doc_id = b WHERE 100 * c >= 75 * (p.n + q.n - c)),
r(a, b) AS (SELECT a, b FROM links UNION SELECT r.a, l.b FROM r JOIN links l ON l.a = r.b)
SELECT doc_id, n.n::BIGINT AS n_shingles, least(doc_id, coalesce(m, doc_id)) AS component_id, doc_id <= coalesce(m, doc_id) AS kept
FROM n LEFT JOIN (SELECT a, min(b) AS m FROM r GROUP BY a) ON a = doc_id
"""


def oracle_sql() -> dict[str, str]:
    return {"op2_warc_segments": WARC, "op3_near_dedup": NEAR}
