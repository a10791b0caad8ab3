"""SQL (DuckDB) for the registered queries that SQL can express."""

from __future__ import annotations

WORD = r"[^\x20\x09-\x0D]+"
WHITE = "' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)"

OP1 = rf"""
WITH RECURSIVE d AS (
  SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '{WORD}'))::BIGINT AS size FROM documents
), s AS (
  SELECT source, sum(size)::BIGINT AS source_size, [5.0, 2.0, 1.0][((row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1)::INT]::DOUBLE AS weight
  FROM d GROUP BY source
), fill AS (
  SELECT 0 AS round, 0.0::DOUBLE AS level
  UNION ALL
  SELECT f.round + 1, greatest(f.level, (SELECT (sum(source_size)::DOUBLE - coalesce(sum(3.0 * source_size) FILTER (3.0 * source_size / weight < f.level), 0.0)::DOUBLE)
                             / nullif(sum(weight) FILTER (NOT (3.0 * source_size / weight < f.level)), 0) FROM s))
  FROM fill f WHERE f.round < (SELECT count(*) + 1 FROM s)
), t AS (
  SELECT source, source_size, least(3.0 * source_size, weight * (SELECT max(level) FROM fill))::DOUBLE AS target FROM s
), h AS (
  SELECT d.doc_id, d.source, d.size, t.source_size, t.target, floor(CASE WHEN t.source_size > 0 THEN t.target / t.source_size ELSE 0 END)::BIGINT AS copies,
         ('0x' || substr(md5(coalesce(d.doc_id::VARCHAR, 'null') || ':17'), 1, 15))::BIGINT AS h
  FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source
), p AS (
  SELECT *, greatest(0, least(size, round(target)::BIGINT - copies * source_size
         - coalesce(sum(size) OVER (PARTITION BY source ORDER BY h, doc_id, size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)))::BIGINT AS part
  FROM h
)
SELECT doc_id, size, source_size, target, (copies * size + part)::BIGINT AS taken, copies, part FROM p
"""

OP3 = f"""
WITH lines AS (
  SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line, generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) AS pos FROM documents
), keyed AS (
  SELECT *, translate(trim(line, {WHITE}), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS key FROM lines
), hot AS (
  SELECT key FROM keyed WHERE length(key) >= 1 GROUP BY key HAVING count(DISTINCT doc_id) >= 10
), marked AS (
  SELECT k.doc_id, k.pos, k.line, h.key IS NOT NULL AS gone FROM keyed k LEFT JOIN hot h ON k.key = h.key
)
SELECT doc_id, count(*)::BIGINT AS n_lines, count(*) FILTER (gone)::BIGINT AS n_dropped,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (NOT gone), '')) AS kept_sha256
FROM marked GROUP BY doc_id
"""

OP9 = """
WITH p AS (
  SELECT page_id, octet_length(encode(coalesce(html, '')))::BIGINT AS payload_bytes, sha1(coalesce(html, '')) AS hex FROM pages
), f AS (
  SELECT hex, max(page_id) AS first FROM p GROUP BY hex
)
SELECT page_id, payload_bytes,
       list_aggregate(list_transform(range(32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567',
         (('0x' || substr(p.hex, (i // 4 * 5 + 1)::BIGINT, 5))::BIGINT // [32768, 1024, 32, 1][(i % 4 + 1)::INT]) % 32 + 1, 1)), 'string_agg', '') AS payload_digest,
       CASE WHEN page_id = first THEN 'response' ELSE 'revisit' END AS record_type,
       CASE WHEN page_id = first THEN NULL ELSE first END AS refers_to
FROM p JOIN f USING (hex)
"""

SQL = {"op9_warc": OP9, "op1_mix_sources": OP1, "op3_line_dedup": OP3}

SQL["op7_exact_top_k"] = """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: floor(256 * x::DOUBLE)::DOUBLE) AS v FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x::DOUBLE))) = 0
), s AS (
  SELECT q.vec_id AS query_id, c.vec_id, list_inner_product(q.v, c.v)::BIGINT AS score
  FROM v q JOIN v c ON q.vec_id % 50 = 0 AND q.vec_id <> c.vec_id
)
SELECT query_id, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id)::INT AS rank, vec_id, score
FROM s QUALIFY rank <= 5
"""

SQL["op5_substring_dedup"] = rf"""
WITH w AS (
  SELECT doc_id, regexp_extract_all(coalesce(text, ''), '{WORD}') AS ws FROM documents
), win AS (
  SELECT doc_id, i, array_to_string(ws[i:i + 49], ' ') AS k FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - 48)) AS i FROM w)
), f AS (
  SELECT k, min(doc_id) AS first FROM win GROUP BY k
), gone AS (
  SELECT DISTINCT doc_id, i + j AS word FROM (SELECT win.doc_id, win.i, unnest(range(50)) AS j FROM win JOIN f USING (k) WHERE f.first < win.doc_id)
), g AS (
  SELECT doc_id, list(word) AS words FROM gone GROUP BY doc_id
)
SELECT w.doc_id, len(ws)::BIGINT AS n_words, coalesce(len(g.words), 0)::BIGINT AS n_removed,
       sha256(coalesce(array_to_string(list_transform(list_filter(range(1, len(ws) + 1), lambda i: g.words IS NULL OR NOT list_contains(g.words, i)), lambda i: ws[i]), ' '), '')) AS kept_sha256
FROM w LEFT JOIN g USING (doc_id)
"""
