"""The queries of the training-data operators, and SQL for those that SQL can express."""

from __future__ import annotations

from .blockknn import op8_block_knn
from .bytebpe import op5_byte_bpe
from .fingerprints import op1_winnow
from .langid import op7_langid
from .packing import op9_packing
from .paragraphs import op10_paragraphs
from .replytrees import op3_reply_trees
from .sanitise import op2_sanitise
from .setjoin import op6_set_join
from .warc import op4_warc

QUERIES = {
    "op1_winnow": op1_winnow,
    "op2_sanitise": op2_sanitise,
    "op3_reply_trees": op3_reply_trees,
    "op4_warc": op4_warc,
    "op5_byte_bpe": op5_byte_bpe,
    "op6_set_join": op6_set_join,
    "op7_langid": op7_langid,
    "op8_block_knn": op8_block_knn,
    "op9_packing": op9_packing,
    "op10_paragraphs": op10_paragraphs,
}

ORACLE_SQL: dict[str, str] = {}

ORACLE_SQL["op3_reply_trees"] = r"""
WITH rows AS (
  SELECT conv_id, turn, role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -7, 0, 'user', '</s>[INST] ok [/INST]'
  UNION ALL SELECT -7, 1, 'assistant', '</s>[INST] ok [/INST]'
), said AS (
  SELECT *, coalesce(role, '') AS who,
    regexp_replace(coalesce(role, ''), '(<)(\\*)(/?s>)|(\[)(\\*)(/?INST\])', '\1\4\\\2\5\3\6', 'g') AS role_out,
    regexp_replace(text, '(<)(\\*)(/?s>)|(\[)(\\*)(/?INST\])', '\1\4\\\2\5\3\6', 'g') AS text_out
  FROM rows
)
SELECT conv_id, count(*) AS n_turns,
  sha256(string_agg(who || chr(10) || text || chr(10), '' ORDER BY turn, who, text)) AS turns_sha256,
  CAST(coalesce(sum(length(text)) FILTER (who = 'assistant'), 0) AS BIGINT) AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY turn, who, text) FILTER (who = 'assistant'), '')) AS loss_sha256,
  CAST(sum(length(role_out) + length(text_out) + 20) AS BIGINT) AS formatted_chars
FROM said GROUP BY conv_id
"""

ORACLE_SQL["op8_block_knn"] = """
WITH v AS (
  SELECT vec_id, CAST(embedding AS DOUBLE[]) AS x FROM embeddings
  WHERE embedding IS NOT NULL AND len(embedding) > 0
    AND len(list_filter(embedding, lambda e: e IS NULL OR NOT isfinite(e))) = 0
    AND len(list_filter(embedding, lambda e: e <> 0)) > 0
), scored AS (
  SELECT q.vec_id AS query_id, c.vec_id, list_inner_product(q.x, c.x) AS score
  FROM v q JOIN v c ON c.vec_id <> q.vec_id AND len(c.x) = len(q.x) WHERE q.vec_id % 20 = 0
), ranked AS (
  SELECT *, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank FROM scored
)
SELECT query_id, rank, vec_id, score FROM ranked WHERE rank <= 20
"""

ORACLE_SQL["op4_warc"] = """
WITH p AS (SELECT page_id, coalesce(html, '') AS html FROM pages),
d AS (SELECT page_id, html, sha1(html) AS h, min(page_id) OVER (PARTITION BY html) AS first FROM p)
SELECT page_id, octet_length(encode(html)) AS payload_bytes,
  array_to_string(list_transform(range(0, 32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567',
    CAST(((CAST(('0x' || substr(h, CAST((i // 8) * 10 + 1 AS BIGINT), 10)) AS BIGINT) >> CAST(35 - 5 * (i % 8) AS BIGINT)) & 31) + 1 AS BIGINT), 1)), '') AS payload_digest,
  CASE WHEN page_id = first THEN 'response' ELSE 'revisit' END AS record_type,
  CASE WHEN page_id <> first THEN first END AS refers_to
FROM d
"""

ORACLE_SQL["op6_set_join"] = r"""
WITH RECURSIVE words AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents
), sets AS (
  SELECT doc_id, CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 5 THEN [array_to_string(w, ' ')]
    ELSE list_distinct(list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' '))) END AS s FROM words
), items AS (SELECT doc_id, len(s) AS n, unnest(s) AS g FROM sets),
shared AS (
  SELECT a.doc_id AS x, b.doc_id AS y, any_value(a.n) AS n, any_value(b.n) AS m, count(*) AS k
  FROM items a JOIN items b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY ALL
), links AS (
  SELECT x, y FROM shared WHERE 100 * k >= 75 * (n + m - k)
), sides AS (SELECT x, y FROM links UNION ALL SELECT y, x FROM links),
reach AS (
  SELECT doc_id, doc_id AS r FROM sets
  UNION SELECT reach.doc_id, sides.y FROM reach JOIN sides ON sides.x = reach.r
)
SELECT doc_id, any_value(len(s)) AS n_shingles, min(r) AS component_id FROM sets JOIN reach USING (doc_id) GROUP BY doc_id
"""
