"""DuckDB twins of the queries that SQL can express, over the same tables."""

WORDS = r"[^\x20\x09-\x0D]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

MIX = rf"""
WITH sized AS (
  SELECT doc_id, coalesce('s' || source, 'n') AS k, coalesce(len(regexp_extract_all(text, '{WORDS}')), 0)::BIGINT AS size
  FROM documents),
dealt AS (
  SELECT *, CASE WHEN size < 8 THEN size ELSE length(bin(size)) * 8 + ((size >> (length(bin(size)) - 4)::INT) & 7) END AS class,
         md5(coalesce(doc_id::VARCHAR, '')) AS h
  FROM sized),
src AS (SELECT k, sum(size)::BIGINT AS source_size FROM sized GROUP BY k),
weighed AS (
  SELECT *, list_extract([3.0, 1.0, 2.0]::DOUBLE[], ((row_number() OVER (ORDER BY (k = 'n')::INT, k)) - 1) % 3 + 1) AS w, source_size::DOUBLE * 2.0 AS cap
  FROM src),
levels AS (
  SELECT *, (1.5::DOUBLE * (sum(source_size) OVER ())::DOUBLE - coalesce(sum(cap) OVER b, 0.0)) / (sum(w) OVER () - coalesce(sum(w) OVER b, 0.0)) AS level
  FROM weighed
  WINDOW b AS (ORDER BY cap / w, k ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
targets AS (
  SELECT k, source_size, least(cap, (max(level) OVER ()) * w) AS target,
         (('0x' || substr(md5('mix:' || k), 1, 13))::BIGINT::DOUBLE + 0.5) / 4503599627370496.0::DOUBLE AS u
  FROM levels),
ranked AS (
  SELECT doc_id, size, source_size, target, u, CASE WHEN source_size = 0 THEN 0.0::DOUBLE ELSE target / source_size::DOUBLE END AS e,
         row_number() OVER (PARTITION BY k ORDER BY class, h, doc_id, size) AS r
  FROM dealt JOIN targets USING (k))
SELECT doc_id, size, source_size, target,
       ((floor(r::DOUBLE * e + u) - floor((r - 1)::DOUBLE * e + u)) * size)::BIGINT AS taken,
       (floor(r::DOUBLE * e + u) - floor((r - 1)::DOUBLE * e + u))::BIGINT AS copies
FROM ranked
"""

LINES = rf"""
WITH split AS (
  SELECT doc_id, md5(coalesce(text, '')) AS h, string_split(text, chr(10)) AS parts FROM documents),
line AS (SELECT doc_id, h, unnest(parts) AS line, generate_subscripts(parts, 1) - 1 AS no FROM split),
bag AS (
  SELECT doc_id, h, no, line, list_distinct(list_filter(regexp_split_to_array(translate(line, '{UPPER}', '{LOWER}'), '[\x20\x09-\x0D]+'), lambda x: x <> '')) AS w
  FROM line),
long AS (SELECT row_number() OVER (ORDER BY doc_id, h, no) AS place, doc_id, h, no, w, len(w) AS n FROM bag WHERE len(w) >= 1),
tok AS (SELECT place, n, unnest(w) AS t FROM long),
freq AS (SELECT t, count(*) AS df FROM tok GROUP BY t),
pre AS (
  SELECT place, n, t
  FROM (SELECT *, row_number() OVER (PARTITION BY place ORDER BY df, t) AS r FROM tok JOIN freq USING (t))
  WHERE r <= n - ceil(0.8 * n - 1e-9) + 1),
pair AS (
  SELECT DISTINCT a.place AS a, b.place AS b
  FROM pre a JOIN pre b ON a.t = b.t AND a.place < b.place AND least(a.n, b.n) >= 0.8 * greatest(a.n, b.n) - 1e-9),
gone AS (
  SELECT DISTINCT y.doc_id, y.h, y.no, true AS gone
  FROM pair JOIN long x ON x.place = a JOIN long y ON y.place = b
  WHERE len(list_intersect(x.w, y.w)) >= 0.8 * (x.n + y.n - len(list_intersect(x.w, y.w))) - 1e-9)
SELECT doc_id, count(*)::INT AS n_lines, count(gone)::INT AS n_removed,
       md5(coalesce(string_agg(line, chr(10) ORDER BY no) FILTER (WHERE gone IS NULL), '')) AS kept_md5
FROM line LEFT JOIN gone USING (doc_id, h, no)
GROUP BY doc_id, h
"""

PIECE = r"[A-Za-z]+|[0-9]|[^\x00-\x7F]+|[!-/:-@\[-`{-~]"
ROLLUP = rf"""
WITH facts AS (
  SELECT source, lang, coalesce(len(regexp_extract_all(text, '{WORDS}')), 0) AS w,
         coalesce(len(regexp_extract_all(regexp_replace(text, '[0-9]+', '', 'g'), '{PIECE}')), 0) AS r
  FROM (SELECT *, row_number() OVER (PARTITION BY md5(text) ORDER BY doc_id) AS k FROM documents)
  WHERE k = 1 OR text IS NULL),
images AS (
  SELECT source, lang, 'words-1' AS version, w AS tokens FROM facts
  UNION ALL SELECT source, lang, 'pieces-2', r FROM facts)
SELECT source, lang, version, count(*)::BIGINT AS documents, sum(tokens)::BIGINT AS tokens FROM images GROUP BY ALL
"""

TURNS = r"""
WITH said AS (
  SELECT conv_id, turn, coalesce(role, 'unknown') AS speaker,
         replace(replace(regexp_replace(coalesce(role, 'unknown'), '<(\\*)\|', '<\\\1|', 'g'), chr(10), '\n'), chr(13), '\r') AS name,
         regexp_replace(coalesce(text, ''), '<(\\*)\|', '<\\\1|', 'g') AS content
  FROM conversations),
people AS (SELECT DISTINCT conv_id, speaker AS perspective FROM said WHERE speaker <> 'system'),
roles AS (
  SELECT said.*, perspective, CASE WHEN speaker = 'system' THEN 'system' WHEN speaker = perspective THEN 'assistant' ELSE 'user' END AS role
  FROM said JOIN people ON said.conv_id IS NOT DISTINCT FROM people.conv_id),
heads AS (SELECT *, '<|im_start|>' || role || CASE WHEN role = 'user' THEN ' name=' || name ELSE '' END || chr(10) AS head FROM roles),
turns AS (
  SELECT conv_id, perspective, turn, role, name, content, head || content || '<|im_end|>' || chr(10) AS segment,
         length(head)::INT AS mask_start, (length(head) + CASE WHEN role = 'assistant' THEN length(content) + 10 ELSE 0 END)::INT AS mask_end
  FROM heads)
"""
CHAT_TURNS = TURNS + "SELECT * FROM turns"
CHAT = TURNS + """,
placed AS (
  SELECT *, (turn // 64)::BIGINT AS part,
         coalesce(sum(length(segment)) OVER (PARTITION BY conv_id, perspective, turn // 64 ORDER BY turn, name, content ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS off
  FROM turns),
parts AS (
  SELECT conv_id, perspective, part, string_agg(segment, '' ORDER BY turn, name, content) AS text,
         coalesce(string_agg((off + mask_start) || '-' || (off + mask_end), ',' ORDER BY turn, name, content) FILTER (WHERE mask_end > mask_start), '') AS spans
  FROM placed GROUP BY ALL)
SELECT conv_id, perspective, part, 0 AS slice,
       coalesce(sum(length(text)) OVER (PARTITION BY conv_id, perspective ORDER BY part ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS start, text, spans
FROM parts
"""

TOPK = """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: floor(x::DOUBLE * 1024)) AS v FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
scored AS (
  SELECT q.vec_id AS query_id, c.vec_id, list_dot_product(q.v, c.v)::BIGINT AS score
  FROM v q JOIN v c ON q.vec_id <> c.vec_id AND len(q.v) = len(c.v) WHERE q.vec_id % 100 = 0)
SELECT query_id, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id)::INT AS rank, vec_id, score
FROM scored QUALIFY rank <= 10
"""


def oracle_sql() -> dict[str, str]:
    return {"op1_mix_sources": MIX, "op4_line_dedup": LINES, "pattern_rollups": ROLLUP, "op7_chat_perspectives": CHAT, "chat_turns": CHAT_TURNS, "op9_threshold_topk": TOPK}
