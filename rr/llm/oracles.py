"""DuckDB SQL for the queries that SQL can express."""

from __future__ import annotations

_WORD = r"[^\x20\x09-\x0D]+"

_QUALITY = rf"""
WITH w AS (SELECT doc_id, source, coalesce(text, '') AS t, regexp_extract_all(coalesce(text, ''), '{_WORD}') AS ws FROM documents),
runs AS (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, run) AS often
         FROM (SELECT doc_id, i, array_to_string(ws[i:i + 4], ' ') AS run FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - 3)) AS i FROM w))),
covered AS (SELECT doc_id, count(DISTINCT i + j) AS n FROM runs, range(5) AS r(j) WHERE often > 1 GROUP BY doc_id),
m AS (SELECT w.doc_id, source, len(ws)::BIGINT AS n_words, coalesce(list_sum(list_transform(ws, lambda x: length(x))), 0)::BIGINT AS word_chars,
        length(regexp_replace(t, '[^#*$%&|<>]', '', 'g'))::BIGINT AS n_symbols,
        (len(list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '{_WORD}'))) - len(list_distinct(list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '{_WORD}')))))::BIGINT AS n_dup_lines,
        coalesce(covered.n, 0)::BIGINT AS n_repeat_words
      FROM w LEFT JOIN covered ON covered.doc_id = w.doc_id),
f AS (SELECT *, n_words < 10 OR 100 * n_repeat_words > 20 * n_words AS base_failed FROM m),
h AS (SELECT source, count(*) AS host_docs, sum(base_failed::INT)::BIGINT AS host_fails FROM f GROUP BY source),
p AS (SELECT sum(host_fails) / sum(host_docs) AS mean, var_samp(host_fails / host_docs) AS v, avg(1 / host_docs) AS inv FROM h),
q AS (SELECT mean, CASE WHEN v IS NOT NULL AND mean > 0 AND mean < 1 AND v - mean * (1 - mean) * inv > 0 THEN greatest(mean * (1 - mean) / (v - mean * (1 - mean) * inv) - 1, 1e-6) ELSE 10.0 END AS weight FROM p)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
       NOT base_failed AND NOT ((host_fails + mean * weight) / (host_docs + weight) > 0.5) AS kept, host_docs, host_fails
FROM f JOIN h ON f.source IS NOT DISTINCT FROM h.source CROSS JOIN q
"""

_NEAR = rf"""
WITH RECURSIVE w AS MATERIALIZED (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '{_WORD}') AS ws FROM documents),
s AS MATERIALIZED (SELECT DISTINCT doc_id, array_to_string(ws[i:i + 3], ' ') AS g FROM (SELECT doc_id, ws, unnest(range(1, greatest(len(ws) - 3, 1) + 1)) AS i FROM w WHERE len(ws) > 0)),
z AS MATERIALIZED (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
x AS MATERIALIZED (SELECT a.doc_id AS p, b.doc_id AS q, count(*) AS k FROM s a JOIN s b ON a.g = b.g AND a.doc_id <> b.doc_id GROUP BY 1, 2),
l AS MATERIALIZED (SELECT p, q FROM x JOIN z a ON a.doc_id = p JOIN z b ON b.doc_id = q WHERE 100 * k >= 80 * (a.n + b.n - k)),
d(id, c) USING KEY (id) AS (
    SELECT doc_id, doc_id FROM documents
    UNION
    SELECT l.q, min(d.c) FROM d JOIN l ON l.p = d.id JOIN recurring.d r ON r.id = l.q GROUP BY l.q HAVING min(d.c) < min(r.c))
SELECT d.id AS doc_id, coalesce(z.n, 0)::BIGINT AS n_shingles, d.c AS component_id, d.id = d.c AS kept FROM d LEFT JOIN z ON z.doc_id = d.id
"""

_WARC = """
WITH p AS (SELECT page_id, strlen(coalesce(html, ''))::BIGINT AS payload_bytes, sha256(coalesce(html, '')) AS payload_digest FROM pages),
f AS (SELECT *, min(page_id) OVER (PARTITION BY payload_digest) AS low FROM p)
SELECT page_id, payload_bytes, payload_digest, CASE WHEN payload_bytes >= 100 AND page_id <> low THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN payload_bytes >= 100 AND page_id <> low THEN low END AS refers_to
FROM f
"""

SQL: dict[str, str] = {"op1_host_quality": _QUALITY, "op2_near_dup": _NEAR, "op7_warc": _WARC}
