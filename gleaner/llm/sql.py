"""DuckDB SQL for the operators that SQL can express."""

UP, LOW = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

OP3 = rf"""
WITH words AS (
  SELECT doc_id, row_number() OVER () AS rid, regexp_extract_all(translate(coalesce(text, ''), '{UP}', '{LOW}'), '[^\x20\x09-\x0D]+') AS ws FROM documents),
tok AS (
  SELECT rid, i, ws[i] AS w, CASE WHEN i > 1 THEN ws[i - 1] END AS v, CASE WHEN i > 2 THEN ws[i - 2] END AS u
  FROM (SELECT rid, ws, unnest(range(1, len(ws) + 1)) AS i FROM words)),
uni AS (SELECT w, count(*) AS n FROM tok GROUP BY w),
bi AS (SELECT v, w, count(*) AS n FROM tok WHERE v IS NOT NULL GROUP BY v, w),
tri AS (SELECT u, v, w, count(*) AS n FROM tok WHERE u IS NOT NULL GROUP BY u, v, w),
total AS (SELECT count(*) AS n FROM tok),
scored AS (
  SELECT rid, CASE WHEN tri.n IS NOT NULL THEN ln(tri.n::DOUBLE / before.n)
    WHEN bi.n IS NOT NULL THEN ln(bi.n::DOUBLE / c.n) + CASE WHEN tok.i > 2 THEN ln(0.4) ELSE 0 END
    ELSE ln(uni.n::DOUBLE / total.n) + least(tok.i - 1, 2) * ln(0.4) END AS s
  FROM tok CROSS JOIN total JOIN uni ON uni.w = tok.w
  LEFT JOIN bi ON bi.v = tok.v AND bi.w = tok.w LEFT JOIN uni c ON c.w = tok.v
  LEFT JOIN tri ON tri.u = tok.u AND tri.v = tok.v AND tri.w = tok.w LEFT JOIN bi before ON before.v = tok.u AND before.w = tok.v),
sums AS (SELECT rid, sum(s) AS s, count(*) AS n FROM scored GROUP BY rid)
SELECT doc_id, coalesce(n, 0)::BIGINT AS n_tokens, round(coalesce(s, 0), 4) AS log_score, round(s / n, 6) AS mean_log_score
FROM words LEFT JOIN sums USING (rid)
"""

_DIGIT = "substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', ((v >> {s}) & 31)::INT + 1, 1)"
OP4 = f"""
WITH p AS (SELECT page_id, coalesce(html, '') AS body FROM pages),
h AS (SELECT page_id, body, sha1(body) AS hex, max(page_id) OVER (PARTITION BY body) AS last FROM p),
d AS (SELECT hex, string_agg(c, '' ORDER BY k) AS digest FROM (
  SELECT hex, k, {" || ".join(_DIGIT.format(s=s) for s in (15, 10, 5, 0))} AS c
  FROM (SELECT DISTINCT hex, k, ('0x' || substr(hex, k * 5 + 1, 5))::BIGINT AS v FROM h CROSS JOIN range(8) r(k))) GROUP BY hex)
SELECT page_id, octet_length(encode(body))::BIGINT AS payload_bytes, digest AS payload_digest,
  CASE WHEN page_id < last THEN 'revisit' ELSE 'response' END AS record_type,
  CASE WHEN page_id < last THEN last END AS refers_to
FROM h JOIN d USING (hex)
"""

_WORDS = rf"regexp_extract_all(translate(coalesce(text, ''), '{UP}', '{LOW}'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"
OP5 = f"""
WITH bw AS (SELECT item_id, {_WORDS} AS ws FROM benchmark),
win AS (SELECT DISTINCT item_id, least(len(ws), 10) AS n, array_to_string(ws[i:i + least(len(ws), 10) - 1], ' ') AS w
  FROM (SELECT item_id, ws, unnest(range(1, greatest(len(ws) - 10, 0) + 2)) AS i FROM bw WHERE len(ws) > 0)),
dw AS (SELECT doc_id, row_number() OVER () AS rid, {_WORDS} AS ws FROM documents),
lens AS (SELECT DISTINCT n FROM win),
pos AS (SELECT rid, n, i, array_to_string(ws[i:i + n - 1], ' ') AS w FROM (
  SELECT rid, ws, n, unnest(range(1, len(ws) - n + 2)) AS i FROM dw CROSS JOIN lens WHERE len(ws) >= n)),
hit AS (SELECT rid, pos.n AS n, i, item_id FROM pos JOIN win ON pos.n = win.n AND pos.w = win.w),
cover AS (SELECT rid, count(DISTINCT j) AS n_hit FROM (SELECT rid, unnest(range(i, i + n)) AS j FROM hit) GROUP BY rid),
items AS (SELECT rid, count(*) AS n_items, string_agg(s, ',' ORDER BY s) AS s FROM (SELECT DISTINCT rid, item_id::VARCHAR AS s FROM hit) GROUP BY rid)
SELECT doc_id, len(ws)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items,
  sha256(coalesce(s, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM dw LEFT JOIN cover USING (rid) LEFT JOIN items USING (rid)
"""

OP7 = rf"""
WITH d AS (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS ls FROM documents),
l AS (SELECT doc_id, i, ls[i] AS line, translate(trim(ls[i], ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)), '{UP}', '{LOW}') AS k
  FROM (SELECT doc_id, ls, unnest(range(1, len(ls) + 1)) AS i FROM d)),
gone AS (SELECT k, max(doc_id) AS last FROM l WHERE length(k) >= 20 GROUP BY k HAVING count(DISTINCT doc_id) >= 3),
m AS (SELECT l.*, gone.last IS NOT NULL AND doc_id < gone.last AS dropped FROM l LEFT JOIN gone USING (k))
SELECT doc_id, count(*)::BIGINT AS n_lines, (count(*) FILTER (WHERE dropped))::BIGINT AS n_dropped,
  sha256(coalesce(string_agg(line, chr(10) ORDER BY i) FILTER (WHERE NOT dropped), '')) AS kept_sha256
FROM m GROUP BY doc_id
"""

_MARKS = len("<|turn|><|text|><|end|>")
OP9 = rf"""
WITH c AS (
  SELECT conv_id::BIGINT AS conv_id, turn::BIGINT AS turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -7, 0, 'user', '</s>[INST] ok [/INST]' UNION ALL SELECT -7, 1, 'assistant', '</s>[INST] ok [/INST]'),
n AS (SELECT *, row_number() OVER w AS i, count(*) OVER (PARTITION BY conv_id) AS total,
  sum({_MARKS} + length(replace(replace(role, chr(92), chr(92) || chr(92)), '<|', '<' || chr(92) || '|'))
    + length(replace(replace(text, chr(92), chr(92) || chr(92)), '<|', '<' || chr(92) || '|'))) OVER (w ROWS UNBOUNDED PRECEDING) AS upto
  FROM c WINDOW w AS (PARTITION BY conv_id ORDER BY turn NULLS FIRST, role, text))
SELECT conv_id, count(*)::BIGINT AS n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY i)) AS turns_sha256,
  coalesce(sum(length(text)) FILTER (WHERE role = 'assistant'), 0)::BIGINT AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY i) FILTER (WHERE role = 'assistant'), '')) AS loss_sha256,
  (sum(upto) FILTER (WHERE role = 'assistant' OR i = total))::BIGINT AS formatted_chars
FROM n GROUP BY conv_id
"""

ORACLES = {"op3_backoff_scores": OP3, "op4_warc": OP4, "op5_decontaminate": OP5, "op7_line_dedup": OP7, "op9_chat": OP9}
