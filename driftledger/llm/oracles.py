"""DuckDB SQL for the queries that SQL can express."""

from __future__ import annotations

_WORD = r"[^\x20\x09-\x0D]+"

SHARDING = """
WITH RECURSIVE crc_table AS (
  SELECT list(c ORDER BY i) AS t FROM (
    SELECT i, list_reduce(range(8)::BIGINT[], lambda c, k: CASE WHEN c & 1 = 1 THEN xor(c >> 1, 3988292384) ELSE c >> 1 END, i) AS c
    FROM (SELECT unnest(range(256))::BIGINT AS i))),
base AS (
  SELECT row_number() OVER () AS r, doc_id::BIGINT AS doc_id, coalesce(strlen(text), 0)::BIGINT + 1 AS size,
         ((coalesce(doc_id, 0)::HUGEINT + 18446744073709551616) % 18446744073709551616) AS k0, hex(encode(coalesce(text, ''))) AS hx FROM documents),
sums AS (
  SELECT r, xor(list_reduce(list_transform(regexp_extract_all(hx, '..'), lambda p: ('0x' || p)::BIGINT),
            lambda c, x: xor(c >> 8, t[(xor(c & 255, x) + 1)::INT]), 4294967295::BIGINT), 4294967295::BIGINT) AS text_crc32
  FROM base, crc_table),
walk AS (
  SELECT r, k0 AS k, -1::BIGINT AS b, 0::BIGINT AS j, 1 AS open FROM base
  UNION ALL
  SELECT r, k2, j, floor((j + 1) * (2147483648.0::DOUBLE / (k2 // 8589934592 + 1)::DOUBLE))::BIGINT, 1
  FROM (SELECT r, j, (k * 2862933555777941757 + 1) % 18446744073709551616 AS k2 FROM walk WHERE j < 16)),
ended AS (SELECT r, b AS shard, j FROM walk WHERE j >= 16),
rows AS (
  SELECT doc_id, size, text_crc32, 'key' AS law, shard::INT AS shard, (CASE WHEN j = 16 THEN 16 ELSE shard END)::INT AS grown_shard,
         (((k0 * 2862933555777941757 + 1) % 18446744073709551616) // 65536) % 256 AS sub
  FROM base JOIN sums USING (r) JOIN ended USING (r))
SELECT doc_id, size, text_crc32, law, shard,
  row_number() OVER (PARTITION BY shard ORDER BY sub, doc_id NULLS FIRST, size, text_crc32) - 1 AS slot, grown_shard
FROM rows
"""

QUALITY_RULES = r"""
WITH base AS (
  SELECT row_number() OVER () AS r, doc_id::BIGINT AS doc_id, coalesce(source, chr(1)) AS host, coalesce(text, '') AS text,
         regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
win AS (
  SELECT r, i, [w[i], w[i+1], w[i+2]] AS g FROM (SELECT r, w, unnest(range(1, len(w) - 1)) AS i FROM base WHERE len(w) > 2)),
rep AS (
  SELECT r, count(DISTINCT p) AS n FROM (
    SELECT r, unnest([i, i+1, i+2]) AS p FROM (SELECT r, i, count(*) OVER (PARTITION BY r, g) AS c FROM win) WHERE c > 1) GROUP BY r),
lines AS (
  SELECT r, host, text, line, len(regexp_extract_all(line, '[^\x20\x09-\x0D]+')) AS nw,
         array_to_string(regexp_extract_all(translate(line, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+'), ' ') AS norm
  FROM (SELECT r, host, text, unnest(string_split(text, chr(10))) AS line FROM base)),
dup AS (SELECT r, count(*) - count(DISTINCT line) AS n FROM lines WHERE nw > 0 GROUP BY r),
hosts AS (SELECT host, count(DISTINCT text) AS docs FROM base GROUP BY host),
freq AS (SELECT host, norm FROM (SELECT host, norm, count(DISTINCT text) AS n FROM lines WHERE nw > 0 GROUP BY host, norm)
         JOIN hosts USING (host) WHERE n > 20 AND n > docs * 0.05),
lost AS (SELECT r, sum(nw) AS n FROM lines JOIN freq USING (host, norm) GROUP BY r),
stats AS (
  SELECT doc_id, len(w)::BIGINT AS n_words, coalesce(list_sum(list_transform(w, lambda x: length(x))), 0)::BIGINT AS word_chars,
         length(regexp_replace(text, '[^#*$%&|<>]', '', 'g'))::BIGINT AS n_symbols, coalesce(dup.n, 0)::BIGINT AS n_dup_lines,
         coalesce(rep.n, 0)::BIGINT AS n_repeat_words, coalesce(lost.n, 0)::BIGINT AS n_removed_words
  FROM base LEFT JOIN dup USING (r) LEFT JOIN rep USING (r) LEFT JOIN lost USING (r))
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, n_removed_words,
       NOT base_failed AND n_removed_words <= n_words * 0.5 AS kept
FROM (SELECT *, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed FROM stats)
"""

_ESC = r"'([<\[])(\\*)(/?(?:s>|ROLE\]|INST\]|SYS\]))', '\1\\\2\3', 'g'"

CHAT = f"""
WITH turns AS (
  SELECT conv_id::BIGINT AS conv_id, turn::BIGINT AS turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL VALUES (-1, 0, 'user', '</s>[INST] ok [/INST]'), (-1, 1, 'assistant', '</s>[INST] ok [/INST]')),
sized AS (
  SELECT *, length('<s>[ROLE]' || regexp_replace(role, {_ESC}) || '[/ROLE]' || regexp_replace(text, {_ESC}) || '</s>') AS n FROM turns),
upto AS (
  SELECT *, sum(n) OVER w AS ends, lead(n) OVER w IS NULL AS last FROM sized
  WINDOW w AS (PARTITION BY conv_id ORDER BY turn, role, text ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW))
SELECT conv_id, count(*) AS n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
  coalesce(sum(length(text)) FILTER (role = 'assistant'), 0)::BIGINT AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY turn, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
  sum(CASE WHEN role = 'assistant' OR last THEN ends ELSE 0 END)::BIGINT AS formatted_chars
FROM upto GROUP BY conv_id
"""

TOPK = """
WITH v AS (
  SELECT vec_id::BIGINT AS vec_id, list_transform(embedding, lambda x: floor(256 * x::DOUBLE)) AS e FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (
  SELECT q.vec_id AS query_id, c.vec_id, list_inner_product(q.e, c.e)::BIGINT AS score
  FROM v q JOIN v c ON q.vec_id % 50 = 0 AND q.vec_id <> c.vec_id AND len(q.e) = len(c.e))
SELECT query_id, rank::INT AS rank, vec_id, score
FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s) WHERE rank <= 5
"""

JACCARD = r"""
WITH RECURSIVE base AS (
  SELECT doc_id::BIGINT AS doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
grams AS (
  SELECT DISTINCT doc_id, g FROM (
    SELECT doc_id, CASE WHEN len(w) < 3 THEN w ELSE [w[i], w[i+1], w[i+2]] END AS g
    FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 1, 2))) AS i FROM base WHERE len(w) > 0))),
sizes AS (SELECT doc_id, count(*) AS n FROM grams GROUP BY doc_id),
numbered AS (SELECT doc_id, dense_rank() OVER (ORDER BY g) AS g FROM grams),
met AS (
  SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS k FROM numbered a JOIN numbered b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY 1, 2),
links AS (
  SELECT a, b FROM met JOIN sizes x ON x.doc_id = a JOIN sizes y ON y.doc_id = b WHERE 100 * k >= 90 * (x.n + y.n - k)),
both_ways AS (SELECT a, b FROM links UNION SELECT b, a FROM links),
reach AS (SELECT doc_id AS a, doc_id AS b FROM base UNION SELECT r.a, e.b FROM reach r JOIN both_ways e ON r.b = e.a)
SELECT base.doc_id, coalesce(n, 0)::BIGINT AS n_shingles, c.component_id
FROM base LEFT JOIN sizes USING (doc_id) JOIN (SELECT a AS doc_id, min(b) AS component_id FROM reach GROUP BY a) c USING (doc_id)
"""

SQL = {"op2_jaccard_join": JACCARD, "op4_topk": TOPK, "op7_chat_formatting": CHAT, "op5_sharding": SHARDING, "op9_quality_rules": QUALITY_RULES}
