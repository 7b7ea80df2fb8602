"""DuckDB SQL of the similarity operators: all pairs by inverted lists or by brute force, components by closure."""

from __future__ import annotations

_CLOSURE = """
reach AS (
  SELECT id, id AS r FROM nodes
  UNION
  SELECT e.b AS id, reach.r FROM reach JOIN e ON e.a = reach.id
), comp AS (SELECT id, min(r) AS component_id FROM reach GROUP BY id)
"""

NEAR_TEXT = rf"""
WITH RECURSIVE w AS (
  SELECT doc_id AS id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws
  FROM documents
), nodes AS (SELECT id, len(ws) AS n FROM w), s AS (
  SELECT DISTINCT id, list_slice(ws, i, i + 3) AS sh FROM (SELECT id, ws, unnest(range(1, len(ws) - 2)) AS i FROM w WHERE len(ws) >= 4)
  UNION ALL
  SELECT id, ws FROM w WHERE len(ws) BETWEEN 1 AND 3
), c AS (SELECT id, count(*) AS n FROM s GROUP BY id), m AS (
  SELECT x.id AS a, y.id AS b, count(*) AS both FROM s x JOIN s y ON x.sh = y.sh AND x.id <> y.id GROUP BY x.id, y.id
), e AS (
  SELECT m.a, m.b FROM m JOIN c ca ON ca.id = m.a JOIN c cb ON cb.id = m.b WHERE 100 * m.both >= 80 * (ca.n + cb.n - m.both)
), {_CLOSURE}
SELECT nodes.id AS doc_id, coalesce(c.n, 0) AS n_shingles, comp.component_id, nodes.id = comp.component_id AS kept
FROM nodes JOIN comp USING (id) LEFT JOIN c USING (id)
"""

NEAR_VECTORS = f"""
WITH RECURSIVE nodes AS (SELECT vec_id AS id, CAST(embedding AS DOUBLE[]) AS v FROM embeddings), ok AS (
  SELECT id, v, sqrt(list_dot_product(v, v)) AS len FROM nodes
  WHERE v IS NOT NULL AND len(list_filter(v, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND list_dot_product(v, v) > 0
), e AS (
  SELECT x.id AS a, y.id AS b FROM ok x JOIN ok y ON x.id <> y.id AND len(x.v) = len(y.v)
  WHERE list_dot_product(x.v, y.v) / (x.len * y.len) >= 0.9
), n AS (SELECT a AS id, count(*) AS n_links FROM e GROUP BY a), {_CLOSURE}
SELECT nodes.id AS vec_id, coalesce(n.n_links, 0) AS n_links, comp.component_id, nodes.id = comp.component_id AS kept
FROM nodes JOIN comp USING (id) LEFT JOIN n USING (id)
"""

WARC = """
WITH p AS (SELECT page_id, encode(coalesce(html, '')) AS body FROM pages), d AS (
  SELECT page_id, octet_length(body) AS n, sha256(body) AS h FROM p
), f AS (SELECT h, min(page_id) AS first FROM d WHERE n >= 100 GROUP BY h)
SELECT d.page_id, CAST(d.n AS BIGINT) AS payload_bytes, d.h AS payload_digest,
  CASE WHEN f.first <> d.page_id THEN 'revisit' ELSE 'response' END AS record_type,
  CASE WHEN f.first <> d.page_id THEN f.first END AS refers_to
FROM d LEFT JOIN f USING (h)
"""
