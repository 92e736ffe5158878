"""DuckDB SQL for the text operators whose results SQL can express on whole tables."""

from __future__ import annotations

from .warc import ORACLE_SQL as WARC

#: What the contract takes for a word, and the letters that are lower-cased.
WORD = r"[^\x20\x09-\x0D]+"
LOWER = "translate({}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

NEAR_DUP = f"""
WITH RECURSIVE
words AS (SELECT doc_id, regexp_extract_all({LOWER.format("coalesce(text, '')")}, '{WORD}') AS w FROM documents),
sets AS (
  SELECT doc_id, CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 3 THEN [array_to_string(w, ' ')]
    ELSE list_distinct(list_transform(range(1, len(w) - 1), lambda i: w[i] || ' ' || w[i + 1] || ' ' || w[i + 2])) END AS s
  FROM words),
flat AS (SELECT doc_id, len(s) AS n, unnest(s) AS x FROM sets),
links AS (
  SELECT a.doc_id AS a, b.doc_id AS b FROM flat a JOIN flat b ON a.x = b.x AND a.doc_id <> b.doc_id AND 100 * least(a.n, b.n) >= 85 * greatest(a.n, b.n)
  GROUP BY a.doc_id, b.doc_id, a.n, b.n HAVING 100 * count(*) >= 85 * (a.n + b.n - count(*))),
reach(doc_id, c) AS (SELECT doc_id, doc_id FROM sets UNION SELECT l.b, r.c FROM reach r JOIN links l ON l.a = r.doc_id),
part AS (SELECT doc_id, min(c) AS component_id FROM reach GROUP BY doc_id)
SELECT doc_id, len(s)::BIGINT AS n_shingles, component_id, doc_id = component_id AS kept FROM sets JOIN part USING (doc_id)
"""

LINE_DEDUP = f"""
WITH cut AS (SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line, unnest(range(len(string_split(coalesce(text, ''), chr(10))))) AS line_no FROM documents),
lines AS (SELECT doc_id, line_no, list_sort(list_distinct(regexp_extract_all({LOWER.format("line")}, '{WORD}'))) AS w FROM cut),
filled AS (SELECT *, row_number() OVER (ORDER BY doc_id, line_no) AS k FROM lines WHERE len(w) > 0),
class AS (SELECT w, min(k) AS k FROM filled GROUP BY w),
flat AS (SELECT k, len(w) AS n, unnest(w) AS x FROM class),
near AS (
  SELECT DISTINCT b.k FROM flat a JOIN flat b ON a.x = b.x AND a.k < b.k AND 10 * least(a.n, b.n) >= 8 * greatest(a.n, b.n)
  GROUP BY a.k, b.k, a.n, b.n HAVING 10 * count(*) >= 8 * (a.n + b.n - count(*))),
gone AS (SELECT k FROM near UNION SELECT f.k FROM filled f JOIN class c ON f.w = c.w AND f.k <> c.k),
per AS (
  SELECT doc_id, count(*) AS n_lines, count(g.k) AS n_removed, string_agg(CASE WHEN g.k IS NOT NULL THEN line_no::VARCHAR END, ',' ORDER BY line_no) AS removed
  FROM filled f LEFT JOIN gone g ON f.k = g.k GROUP BY doc_id)
SELECT doc_id, coalesce(n_lines, 0)::BIGINT AS n_lines, coalesce(n_removed, 0)::BIGINT AS n_removed, coalesce(removed, '') AS removed
FROM documents LEFT JOIN per USING (doc_id)
"""

ORACLES = {"op1_near_dup": NEAR_DUP, "op2_line_dedup": LINE_DEDUP, "op7_warc": WARC}
