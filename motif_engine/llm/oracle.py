"""DuckDB SQL of the corpus operators that SQL can express: definitions over all pairs or windows, for small tables."""

from __future__ import annotations

_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
_WORD = r"[^\x20\x09-\x0D]+"

#: Smallest node that each node reaches over ``links(x, y)``.
_REACH = """
both_ways AS (SELECT x, y FROM links UNION SELECT y, x FROM links),
reach AS (SELECT x AS node, x AS seen FROM both_ways UNION SELECT r.node, b.y FROM reach r JOIN both_ways b ON b.x = r.seen),
lowest AS (SELECT node, min(seen) AS component FROM reach GROUP BY node)"""

_EMBEDDINGS = f"""
WITH RECURSIVE vectors AS (
  SELECT vec_id, embedding::DOUBLE[] AS v,
    coalesce(len(embedding) > 0 AND list_count(embedding) = len(embedding)
      AND len(list_filter(embedding, lambda c: NOT isfinite(c))) = 0 AND len(list_filter(embedding, lambda c: c <> 0)) > 0, false) AS usable
  FROM embeddings),
good AS (SELECT vec_id, v, sqrt(list_inner_product(v, v)) AS norm FROM vectors WHERE usable),
links AS (
  SELECT a.vec_id AS x, b.vec_id AS y FROM good a JOIN good b ON a.vec_id < b.vec_id AND len(a.v) = len(b.v)
  WHERE list_inner_product(a.v, b.v) / (a.norm * b.norm) >= 0.9),
{_REACH},
degree AS (SELECT x AS node, count(*) AS n FROM both_ways GROUP BY x)
SELECT vec_id, coalesce(n, 0)::BIGINT AS n_links, coalesce(component, vec_id)::BIGINT AS component_id, coalesce(component, vec_id) = vec_id AS kept
FROM vectors LEFT JOIN degree d ON d.node = vec_id LEFT JOIN lowest l ON l.node = vec_id"""

_REPEATS = f"""
WITH texts AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '{_WORD}') AS ws FROM documents),
words AS (SELECT doc_id, unnest(ws) AS word, unnest(range(1, len(ws) + 1)) AS place FROM texts),
windows AS (
  SELECT doc_id, place, hit FROM (
    SELECT doc_id, place, count(*) OVER ahead AS n, string_agg(word, ' ') OVER ahead AS hit
    FROM words WINDOW ahead AS (PARTITION BY doc_id ORDER BY place ROWS BETWEEN CURRENT ROW AND 12 FOLLOWING))
  WHERE n = 13),
earliest AS (SELECT hit, min(doc_id) AS low FROM windows GROUP BY hit),
covered AS (
  SELECT DISTINCT doc_id, place + k AS place
  FROM windows JOIN earliest USING (hit), (SELECT unnest(range(0, 13)) AS k) WHERE doc_id > low),
kept AS (
  SELECT w.doc_id, count(*) AS n, string_agg(w.word, ' ' ORDER BY w.place) AS left_over
  FROM words w ANTI JOIN covered c ON w.doc_id = c.doc_id AND w.place = c.place GROUP BY w.doc_id)
SELECT t.doc_id, len(ws)::BIGINT AS n_words, (len(ws) - coalesce(n, 0))::BIGINT AS n_removed, sha256(coalesce(left_over, '')) AS kept_sha256
FROM texts t LEFT JOIN kept k ON k.doc_id = t.doc_id"""

_NEAR = f"""
WITH RECURSIVE texts AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), '{_UPPER}', '{_LOWER}'), '{_WORD}') AS ws FROM documents),
words AS (SELECT doc_id, len(ws) AS total, unnest(ws) AS word, unnest(range(1, len(ws) + 1)) AS place FROM texts),
shingled AS (
  SELECT DISTINCT doc_id, shingle FROM (
    SELECT doc_id, total, count(*) OVER ahead AS n, place, string_agg(word, ' ') OVER ahead AS shingle
    FROM words WINDOW ahead AS (PARTITION BY doc_id ORDER BY place ROWS BETWEEN CURRENT ROW AND 2 FOLLOWING))
  WHERE n = 3 OR (total < 3 AND place = 1)),
sizes AS (SELECT doc_id, count(*) AS n FROM shingled GROUP BY doc_id),
entries AS (SELECT doc_id, n, shingle FROM shingled JOIN sizes USING (doc_id)),
links AS (
  SELECT a.doc_id AS x, b.doc_id AS y FROM entries a JOIN entries b ON a.shingle = b.shingle AND a.doc_id < b.doc_id
  GROUP BY a.doc_id, b.doc_id, a.n, b.n HAVING 100 * count(*) >= 85 * (a.n + b.n - count(*))),
{_REACH}
SELECT t.doc_id, coalesce(n, 0)::BIGINT AS n_shingles, coalesce(component, t.doc_id)::BIGINT AS component_id, coalesce(component, t.doc_id) = t.doc_id AS kept
FROM texts t LEFT JOIN sizes s ON s.doc_id = t.doc_id LEFT JOIN lowest l ON l.node = t.doc_id"""

ORACLE_SQL = {"op4_embedding_dedup": _EMBEDDINGS, "op6_substring": _REPEATS, "op8_minhash": _NEAR}
