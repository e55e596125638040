"""SQL of the queries that SQL can express, for small tables: it compares all pairs and closes links by recursion."""

from __future__ import annotations

#: Components of rows (r, id) under links (a, b), both ways: for each row the smallest id that it reaches.
_REACH = """reach AS (SELECT r AS a, r AS b FROM {rows} UNION SELECT reach.a, l.b FROM reach JOIN links l ON l.a = reach.b),
low AS (SELECT a AS r, min(id) AS component_id FROM reach JOIN {rows} x ON x.r = reach.b GROUP BY 1)"""

EMBEDDING_LINKS = f"""WITH RECURSIVE v AS MATERIALIZED (SELECT row_number() OVER () AS r, vec_id AS id, label, CAST(embedding AS DOUBLE[]) AS e FROM embeddings),
good AS (SELECT *, sqrt(list_dot_product(e, e)) AS norm FROM v WHERE id IS NOT NULL AND label IS NOT NULL AND e IS NOT NULL
    AND len([x FOR x IN e IF x IS NULL OR NOT isfinite(x)]) = 0 AND len([x FOR x IN e IF x <> 0]) > 0),
links AS MATERIALIZED (SELECT x.r AS a, y.r AS b FROM good x JOIN good y ON x.label = y.label AND x.r <> y.r AND len(x.e) = len(y.e) AND list_dot_product(x.e, y.e) / (x.norm * y.norm) >= 0.93),
{_REACH.format(rows='v')},
degree AS (SELECT a AS r, count(*) AS n FROM links GROUP BY 1)
SELECT v.id AS vec_id, coalesce(n, 0) AS n_links, component_id, coalesce(v.id = component_id, true) AS kept FROM v JOIN low USING (r) LEFT JOIN degree USING (r)"""

_ESCAPED = r"regexp_replace(regexp_replace({}, '<(\\*)\|', '<\1\\|', 'g'), '\|(\\*)>', '|\1\\>', 'g')"

CHAT_VIEWS = f"""WITH t AS (SELECT conv_id, {_ESCAPED.format("regexp_replace(role, '[' || chr(13) || chr(10) || ']+', ' ', 'g')")} AS role, {_ESCAPED.format('text')} AS text,
    row_number() OVER (PARTITION BY conv_id ORDER BY turn NULLS FIRST, role, text) - 1 AS place FROM (SELECT conv_id, turn, coalesce(role, 'unknown') AS role, coalesce(text, '') AS text FROM conversations)),
s AS (SELECT DISTINCT conv_id, role AS perspective FROM t),
x AS (SELECT t.conv_id, perspective, place, role = perspective AS own, CASE WHEN role = perspective THEN '<|assistant|>' || chr(10) ELSE '<|user name=' || role || '|>' || chr(10) END AS head, text || '<|end|>' || chr(10) AS body
    FROM t JOIN s ON t.conv_id IS NOT DISTINCT FROM s.conv_id),
y AS (SELECT *, CAST(sum(length(head) + length(body)) OVER (PARTITION BY conv_id, perspective ORDER BY place) AS BIGINT) AS upto FROM x)
SELECT conv_id, perspective, place // 256 AS part, min(upto - length(head) - length(body)) AS start, CAST(count(*) AS INTEGER) AS n_turns, string_agg(head || body, '' ORDER BY place) AS rendered,
    coalesce(string_agg(CASE WHEN own THEN (upto - length(body)) || ':' || upto END, ',' ORDER BY place), '') AS mask, CAST(sum(CASE WHEN own THEN length(body) ELSE 0 END) AS BIGINT) AS n_masked
FROM y GROUP BY 1, 2, 3"""

SHINGLE_LINKS = rf"""WITH RECURSIVE w AS MATERIALIZED (SELECT row_number() OVER () AS r, doc_id AS id, coalesce(regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+'), []) AS ws FROM documents),
d AS MATERIALIZED (SELECT r, id, CASE WHEN len(ws) >= 5 THEN list_distinct([array_to_string(ws[i : i + 4], ' ') FOR i IN range(1, len(ws) - 3)]) WHEN len(ws) > 0 THEN [array_to_string(ws, ' ')] ELSE [] END AS sh FROM w),
s AS (SELECT r, len(sh) AS n, unnest(sh) AS x FROM d),
links AS MATERIALIZED (SELECT p.r AS a, q.r AS b FROM s p JOIN s q ON p.x = q.x AND p.r <> q.r GROUP BY p.r, q.r, p.n, q.n HAVING 100 * count(*) >= 75 * (p.n + q.n - count(*))),
{_REACH.format(rows='d')}
SELECT d.id AS doc_id, CAST(len(sh) AS BIGINT) AS n_shingles, component_id FROM d JOIN low USING (r)"""
