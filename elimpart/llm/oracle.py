"""DuckDB SQL for the queries that SQL can express, with the queries' column names."""

OP3 = r"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, coalesce(text, '') AS text FROM documents),
w AS (SELECT r, unnest(list) AS word, generate_subscripts(list, 1) AS i FROM (SELECT r, regexp_extract_all(text, '[^\x20\x09-\x0D]+') AS list FROM d)),
c AS (SELECT r, count(*) AS n_words, sum(length(word)) AS word_chars FROM w GROUP BY r),
g AS (SELECT r, i, word || chr(10) || lead(word, 1) OVER p || chr(10) || lead(word, 2) OVER p AS g FROM w WINDOW p AS (PARTITION BY r ORDER BY i)),
t AS (SELECT r, i FROM (SELECT r, i, count(*) OVER (PARTITION BY r, g) AS n FROM g WHERE g IS NOT NULL) WHERE n > 1),
p AS (SELECT r, count(DISTINCT i + k) AS n_repeat_words FROM t, (VALUES (0), (1), (2)) AS o(k) GROUP BY r),
l AS (SELECT r, unnest(string_split(text, chr(10))) AS line FROM d),
u AS (SELECT r, count(*) AS n_lines, count(*) - count(DISTINCT line) AS n_dup_lines FROM l WHERE regexp_matches(line, '[^\x20\x09-\x0D]') GROUP BY r),
f AS (SELECT d.doc_id, coalesce(c.n_words, 0) AS n_words, coalesce(c.word_chars, 0)::BIGINT AS word_chars, len(regexp_extract_all(d.text, '[#*$%&|<>]'))::BIGINT AS n_symbols,
  coalesce(u.n_dup_lines, 0) AS n_dup_lines, coalesce(u.n_lines, 0) AS n_lines, coalesce(p.n_repeat_words, 0) AS n_repeat_words
  FROM d LEFT JOIN c USING (r) LEFT JOIN u USING (r) LEFT JOIN p USING (r))
SELECT * EXCLUDE (n_lines), n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed,
  NOT (n_words < 50 OR 100 * n_repeat_words > 50 * n_words OR 100 * n_symbols > 10 * word_chars OR 100 * n_dup_lines > 30 * n_lines OR word_chars > 20 * n_words OR word_chars < 2 * n_words) AS kept
FROM f
"""

OP5 = r"""
WITH p AS (SELECT page_id, octet_length(encode(coalesce(html, '')))::BIGINT AS payload_bytes, sha1(coalesce(html, '')) AS h FROM pages),
q AS (SELECT *, max(page_id) OVER (PARTITION BY h) AS best,
  array_to_string([array_to_string([substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', 1 + ((('0x' || substr(h, 1 + 5 * k, 5))::INTEGER >> s) & 31), 1) for s in [15, 10, 5, 0]], '') for k in range(8)], '') AS payload_digest FROM p)
SELECT page_id, payload_bytes, payload_digest, CASE WHEN page_id < best THEN 'revisit' ELSE 'response' END AS record_type, CASE WHEN page_id < best THEN best END AS refers_to FROM q
"""

_LOWER = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

OP1 = rf"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, regexp_extract_all({_LOWER}, '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
i AS (SELECT item_id, regexp_extract_all({_LOWER}, '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark),
win AS (SELECT DISTINCT item_id, least(len(w), 10) AS n, array_to_string(w[s : s + least(len(w), 10) - 1], ' ') AS g FROM (SELECT item_id, w, unnest(range(1, greatest(len(w) - 10, 0) + 2)) AS s FROM i WHERE len(w) > 0)),
occ AS (SELECT r, s, n, array_to_string(w[s : s + n - 1], ' ') AS g FROM (SELECT r, w, n, unnest(range(1, len(w) - n + 2)) AS s FROM d, (SELECT DISTINCT n FROM win) WHERE len(w) >= n)),
hit AS (SELECT r, s, n, item_id FROM occ JOIN win USING (n, g)),
p AS (SELECT r, count(DISTINCT s + k) AS n_hit FROM hit, range(10) AS t(k) WHERE k < n GROUP BY r),
pos AS MATERIALIZED (SELECT r, unnest(w) AS word, generate_subscripts(w, 1) AS s FROM d),
ir AS (SELECT row_number() OVER () AS k, item_id, w FROM (SELECT DISTINCT item_id, w FROM i)),
iw AS (SELECT k, item_id, word, min(s) AS s FROM (SELECT k, item_id, unnest(w) AS word, generate_subscripts(w, 1) AS s FROM ir) GROUP BY k, item_id, word),
rare AS (SELECT k, item_id, word FROM (SELECT *, row_number() OVER (PARTITION BY k ORDER BY df, s) AS rn, count(*) OVER (PARTITION BY k) AS n FROM iw JOIN (SELECT word, count(*) AS df FROM pos GROUP BY word) USING (word)) WHERE rn <= 5 AND n >= 5),
oc AS MATERIALIZED (SELECT r, k, item_id, s, word FROM pos JOIN rare USING (word)),
nr AS (SELECT r, count(DISTINCT item_id) AS n_near FROM (SELECT a.r, a.item_id FROM oc a JOIN oc b ON a.r = b.r AND a.k = b.k AND b.s BETWEEN a.s AND a.s + 19 GROUP BY a.r, a.k, a.item_id, a.s, a.word HAVING count(DISTINCT b.word) = 5) GROUP BY r),
f AS (SELECT r, count(DISTINCT item_id) AS n_items, sha256(string_agg(DISTINCT item_id::VARCHAR, ',' ORDER BY item_id::VARCHAR)) AS items_sha256 FROM hit GROUP BY r)
SELECT doc_id, len(w)::BIGINT AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, coalesce(items_sha256, sha256('')) AS items_sha256, coalesce(n_near, 0) AS n_near, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN p USING (r) LEFT JOIN f USING (r) LEFT JOIN nr USING (r)
"""

OP10 = rf"""
WITH RECURSIVE d AS MATERIALIZED (SELECT row_number() OVER () AS r, doc_id, regexp_extract_all({_LOWER}, '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS MATERIALIZED (SELECT DISTINCT r, array_to_string(w[k : k + 3], ' ') AS g FROM (SELECT r, w, unnest(range(1, greatest(len(w) - 3, 1) + 1)) AS k FROM d WHERE len(w) > 0)),
n AS MATERIALIZED (SELECT r, count(*) AS n FROM s GROUP BY r),
links AS MATERIALIZED (SELECT a, b FROM (SELECT x.r AS a, y.r AS b, count(*) AS c FROM s x JOIN s y ON x.g = y.g AND x.r <> y.r GROUP BY x.r, y.r) JOIN n p ON p.r = a JOIN n q ON q.r = b WHERE 100 * c >= 85 * (p.n + q.n - c)),
reach AS (SELECT r, r AS o FROM d UNION SELECT reach.r, b FROM reach JOIN links ON a = o)
SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles, c.component_id FROM d LEFT JOIN n USING (r) JOIN (SELECT reach.r, min(doc_id) AS component_id FROM reach JOIN d ON d.r = reach.o GROUP BY reach.r) c USING (r)
"""

OP9 = """
WITH c AS (SELECT conv_id::VARCHAR AS conv_id, turn::BIGINT AS turn, role, coalesce(text, '') AS text FROM conversations),
u AS (SELECT conv_id, turn, min(text) AS text, count(*) AS copies, turn - 2 * row_number() OVER (PARTITION BY conv_id, turn % 2 ORDER BY turn) AS run FROM c WHERE role = 'user' AND conv_id IS NOT NULL AND turn IS NOT NULL GROUP BY conv_id, turn),
l AS (SELECT *, row_number() OVER (PARTITION BY conv_id, turn % 2, run ORDER BY turn) - 1 AS level FROM u),
a AS (SELECT conv_id, turn - 1 AS turn, min(text) AS text FROM c WHERE role = 'assistant' AND conv_id IS NOT NULL AND turn IS NOT NULL GROUP BY conv_id, turn)
SELECT coalesce(l.conv_id, a.conv_id) AS conv_id, 'call-' || coalesce(l.turn, a.turn) AS call_id, CASE WHEN l.turn IS NULL THEN 'orphan' ELSE 'call' END AS kind, l.turn, l.level,
  l.turn IS NOT NULL AS is_call, l.turn IS NOT NULL AND a.turn IS NOT NULL AS linked, l.turn IS NOT NULL AS valid, coalesce(l.copies, 0) AS copies, a.turn + 1 AS result_turn,
  '{"arguments":' || CASE WHEN l.turn IS NULL THEN 'null' ELSE '{"prompt":' || to_json(l.text)::VARCHAR || '}' END || ',"call_id":"call-' || coalesce(l.turn, a.turn) || '","name":' || CASE WHEN l.turn IS NULL THEN 'null' ELSE '"respond"' END
    || ',"result":' || coalesce(to_json(a.text)::VARCHAR, 'null') || '}' AS json
FROM l FULL JOIN a ON l.conv_id = a.conv_id AND l.turn = a.turn
UNION ALL
SELECT conv_id::VARCHAR, NULL, 'message', turn::BIGINT, NULL, false, false, false, 1, NULL, '{"content":' || coalesce(to_json(text)::VARCHAR, 'null') || ',"role":' || coalesce(to_json(role)::VARCHAR, 'null') || '}'
FROM conversations WHERE coalesce(role NOT IN ('user', 'assistant'), true) OR conv_id IS NULL OR turn IS NULL
"""

ORACLES = {"op9_tool_calls": OP9, "op1_decontaminate": OP1, "op3_quality_rules": OP3, "op5_warc": OP5, "op10_jaccard_join": OP10}
