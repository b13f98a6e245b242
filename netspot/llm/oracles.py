"""DuckDB twins of the operators that SQL can express. The others have no form there: places of matches (3, 5), XXH64 with
a seed and components (4), image files (2), merges by rank (6), trees (9), a dynamic programme (10)."""

from __future__ import annotations

WORDS = r"regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')"

OP1 = rf"""
WITH d AS (SELECT doc_id, source, len({WORDS})::BIGINT AS size, substr(md5('17|' || doc_id || '|' || coalesce(length(text), -1)), 1, 15) AS h FROM documents),
s AS (SELECT source, sum(size)::BIGINT AS source_size FROM d GROUP BY source),
w AS (SELECT *, ((row_number() OVER (ORDER BY source ASC NULLS LAST) - 1) % 3 + 1)::DOUBLE AS weight FROM s),
r AS (SELECT *, source_size * 3.0::DOUBLE AS cap, source_size * 3.0::DOUBLE / weight AS ratio FROM w),
l AS (SELECT *, ((sum(source_size) OVER ())::DOUBLE - coalesce(sum(cap) OVER (ORDER BY ratio, source ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)) / sum(weight) OVER (ORDER BY ratio, source ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS level FROM r),
t AS (SELECT source, source_size, least(cap, weight * max(CASE WHEN level <= ratio THEN level END) OVER ()) AS target FROM l),
n AS (SELECT *, CASE WHEN source_size > 0 THEN floor(target / source_size)::BIGINT ELSE 0 END AS whole FROM t),
m AS (SELECT *, round(target - whole * source_size)::BIGINT AS need FROM n),
c AS (SELECT d.*, sum(size) OVER (PARTITION BY source ORDER BY h RANGE BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS upto, sum(size) OVER (PARTITION BY source, h) AS same FROM d)
SELECT doc_id, size, source_size, target, (size * (whole + CASE WHEN need > 0 AND 2 * (need - (upto - same)) >= same THEN 1 ELSE 0 END))::BIGINT AS taken
FROM c JOIN m ON c.source IS NOT DISTINCT FROM m.source
"""

OP7 = r"""
WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents),
a AS (SELECT doc_id, unnest(string_split(t, chr(10))) AS x, generate_subscripts(string_split(t, chr(10)), 1) - 1 AS line FROM d),
b AS (SELECT doc_id, line, regexp_replace(x, '^[\x20\x09-\x0D]+|[\x20\x09-\x0D]+$', '', 'g') AS x FROM a),
l AS (SELECT doc_id, line, x, len(regexp_extract_all(x, '[^\x20\x09-\x0D]+')) AS n, row_number() OVER (PARTITION BY doc_id ORDER BY line) AS k FROM b WHERE x <> ''),
c AS (SELECT *, sum(n) OVER (PARTITION BY doc_id ORDER BY k) AS upto FROM l),
f AS (SELECT s.doc_id, s.k AS lo, min(e.k) AS hi FROM c s JOIN c e ON e.doc_id = s.doc_id AND e.k BETWEEN s.k AND s.k + 49 AND e.upto - s.upto + s.n >= 50 GROUP BY ALL),
g AS (SELECT e.doc_id, max(s.k) AS lo, e.k AS hi FROM c s JOIN c e ON e.doc_id = s.doc_id AND s.k BETWEEN e.k - 49 AND e.k AND e.upto - s.upto + s.n >= 50 GROUP BY ALL),
w AS (SELECT DISTINCT * FROM (SELECT doc_id, lo, hi FROM f UNION ALL SELECT doc_id, lo, hi FROM g)),
v AS (SELECT w.doc_id, lo, hi, string_agg(x, chr(10) ORDER BY k) AS body FROM w JOIN c ON c.doc_id = w.doc_id AND c.k BETWEEN lo AND hi GROUP BY ALL),
r AS (SELECT *, row_number() OVER (PARTITION BY body ORDER BY doc_id, lo) AS place FROM v),
z AS (SELECT DISTINCT c.doc_id, c.line FROM r JOIN c ON c.doc_id = r.doc_id AND c.k BETWEEN lo AND hi WHERE place > 1),
o AS (SELECT a.doc_id, count(*) AS n_lines, count(z.line) AS n_removed, coalesce(string_agg(CASE WHEN z.line IS NOT NULL THEN z.line::VARCHAR END, ',' ORDER BY a.line), '') AS removed, coalesce(string_agg(CASE WHEN z.line IS NULL THEN a.x END, chr(10) ORDER BY a.line), '') AS kept FROM a LEFT JOIN z ON z.doc_id = a.doc_id AND z.line = a.line GROUP BY a.doc_id)
SELECT doc_id, n_lines, n_removed, removed, length(kept)::BIGINT AS n_chars_kept, sha256(kept) AS kept_sha256 FROM o
"""

OP8 = rf"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, source AS host, coalesce(text, '') AS t, {WORDS} AS ws FROM documents),
l AS (SELECT r, doc_id, host, unnest(string_split(t, chr(10))) AS x FROM d),
f AS (SELECT r, doc_id, host, x, len(regexp_extract_all(x, '[^\x20\x09-\x0D]+')) AS n, trim(regexp_replace(regexp_replace(lower(x), '[0-9]+', '0', 'g'), '[\x20\x09-\x0D]+', ' ', 'g')) AS line FROM l WHERE regexp_matches(x, '[^\x20\x09-\x0D]')),
q AS (SELECT host, line FROM f GROUP BY host, line HAVING count(DISTINCT coalesce(doc_id::VARCHAR, 'row ' || r)) > 10),
b AS (SELECT r, sum(n)::BIGINT AS n FROM f JOIN q ON q.host IS NOT DISTINCT FROM f.host AND q.line = f.line GROUP BY r),
u AS (SELECT r, count(*) - count(DISTINCT x) AS n FROM f GROUP BY r),
g AS (SELECT r, unnest(range(1, len(ws) - 1)) AS i, ws FROM d WHERE len(ws) > 3),
e AS (SELECT r, i, count(*) OVER (PARTITION BY r, ws[i], ws[i + 1], ws[i + 2]) AS n FROM g),
p AS (SELECT r, count(DISTINCT k) AS n FROM (SELECT r, unnest([i, i + 1, i + 2]) AS k FROM e WHERE n > 1) GROUP BY r),
s AS (SELECT d.doc_id, len(ws)::BIGINT AS n_words, length(array_to_string(ws, ''))::BIGINT AS word_chars, len(regexp_extract_all(t, '[#*$%&|<>]'))::BIGINT AS n_symbols, coalesce(u.n, 0)::BIGINT AS n_dup_lines, coalesce(p.n, 0)::BIGINT AS n_repeat_words, coalesce(b.n, 0)::BIGINT AS n_boilerplate_words FROM d LEFT JOIN u USING (r) LEFT JOIN p USING (r) LEFT JOIN b USING (r))
SELECT *, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed, NOT (n_words < 50 OR 100 * n_repeat_words > 50 * n_words) AND 2 * n_boilerplate_words <= n_words AS kept FROM s
"""
