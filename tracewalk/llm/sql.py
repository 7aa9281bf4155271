"""DuckDB statements of the queries that SQL can express."""

_WORDS = r"regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+')"

NGRAM_JOIN = rf"""
WITH RECURSIVE w AS (SELECT doc_id, {_WORDS} AS ws FROM documents),
s AS (
  SELECT DISTINCT doc_id, unnest(CASE WHEN len(ws) = 0 THEN [] WHEN len(ws) < 5 THEN [array_to_string(ws, ' ')]
    ELSE list_transform(range(1, len(ws) - 3), lambda i: array_to_string(ws[i:i + 4], ' ')) END) AS g
  FROM w),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
p AS (
  SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS k
  FROM s a JOIN s b ON a.g = b.g AND a.doc_id <> b.doc_id GROUP BY 1, 2),
e AS (
  SELECT p.a, p.b FROM p JOIN n x ON x.doc_id = p.a JOIN n y ON y.doc_id = p.b
  WHERE 100 * p.k >= 80 * (x.n + y.n - p.k)),
r AS (
  SELECT doc_id AS node, doc_id AS root FROM documents
  UNION
  SELECT e.b, r.root FROM r JOIN e ON e.a = r.node)
SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles, c.root AS component_id, t.low AS set_id
FROM documents d LEFT JOIN n ON n.doc_id = d.doc_id
JOIN (SELECT node, min(root) AS root FROM r GROUP BY node) c ON c.node = d.doc_id
JOIN (
  SELECT w.doc_id, CASE WHEN len(ws) = 0 THEN w.doc_id ELSE min(w.doc_id) OVER (PARTITION BY q.k) END AS low
  FROM w LEFT JOIN (SELECT doc_id, list_sort(list(g)) AS k FROM s GROUP BY doc_id) q ON q.doc_id = w.doc_id) t ON t.doc_id = d.doc_id
"""

RUN_DEDUP = r"""
WITH w AS (
  SELECT doc_id, regexp_extract_all(text, '[^\x20\x09-\x0D]+') AS ws, regexp_extract_all(text, '[\x20\x09-\x0D]*[^\x20\x09-\x0D]+') AS pieces,
    regexp_extract(text, '[\x20\x09-\x0D]*$') AS tail FROM documents WHERE text IS NOT NULL),
k AS (SELECT doc_id, s, array_to_string(ws[s + 1:s + 50], ' ') AS c FROM (SELECT doc_id, ws, unnest(range(len(ws) - 49)) AS s FROM w WHERE len(ws) >= 50)),
o AS (
  SELECT doc_id, s, first_value(doc_id) OVER f AS d0, first_value(s) OVER f AS s0
  FROM k WINDOW f AS (PARTITION BY c ORDER BY doc_id, s)),
r AS (
  SELECT doc_id, CASE WHEN d0 = doc_id THEN greatest(s, s0 + 50) ELSE s END AS p, s + 50 AS q
  FROM o WHERE d0 <> doc_id OR s0 <> s),
gone AS (SELECT DISTINCT doc_id, unnest(range(p, q)) AS i FROM r),
v AS (SELECT doc_id, unnest(pieces) AS piece, unnest(ws) AS word, unnest(range(len(ws))) AS i FROM w),
m AS (SELECT v.*, gone.i IS NOT NULL AS cut, substr(piece, 1, length(piece) - length(word)) AS gap FROM v LEFT JOIN gone ON gone.doc_id = v.doc_id AND gone.i = v.i),
e AS (SELECT *, cut AND NOT coalesce(lag(cut) OVER t, false) AS opens, coalesce(lag(cut) OVER t, false) AS after FROM m WINDOW t AS (PARTITION BY doc_id ORDER BY i)),
g AS (SELECT *, last_value(CASE WHEN opens THEN gap END IGNORE NULLS) OVER (PARTITION BY doc_id ORDER BY i ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS before FROM e),
x AS (
  SELECT doc_id, count(*) FILTER (WHERE cut) AS n_removed, count(*) AS n_words,
    string_agg(CASE WHEN after THEN before ELSE gap END || word, '' ORDER BY i) FILTER (WHERE NOT cut) AS body
  FROM g GROUP BY doc_id)
SELECT d.doc_id, coalesce(x.n_words, 0) AS n_words, coalesce(x.n_removed, 0) AS n_removed,
  CASE WHEN coalesce(x.n_removed, 0) = 0 THEN d.text WHEN x.body IS NULL THEN '' ELSE x.body || w.tail END AS text
FROM documents d LEFT JOIN w ON w.doc_id = d.doc_id LEFT JOIN x ON x.doc_id = d.doc_id
"""
