"""DuckDB texts that state results of the corpus operators by their contracts alone, sharing no code with them."""

from __future__ import annotations

#: Every turn of every conversation and of the added one.
_TURNS = r"""t AS (
  SELECT CAST(conv_id AS BIGINT) AS conv_id, CAST(turn AS BIGINT) AS turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT * FROM (VALUES (CAST(-7 AS BIGINT), CAST(0 AS BIGINT), 'user', '\### Assistant: </turn> ok'), (-7, 1, 'assistant', '\### Assistant: </turn> ok')) v
)"""

OP1 = rf"""WITH {_TURNS}, p AS (
  SELECT *, 14 + length(role) + length(text) + length(role) - length(translate(role, '\#<:', '')) + length(text) - length(translate(text, '\#<', '')) AS chars FROM t
), g AS (
  SELECT conv_id, count(*) AS n_turns, CAST(sum(chars) AS BIGINT) AS formatted_chars,
    string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn NULLS FIRST, role, text) AS turns,
    coalesce(string_agg(text, '' ORDER BY turn NULLS FIRST, role, text) FILTER (WHERE role = 'assistant'), '') AS loss
  FROM p GROUP BY conv_id
)
SELECT conv_id, n_turns, sha256(turns) AS turns_sha256, length(loss) AS loss_chars, sha256(loss) AS loss_sha256, formatted_chars FROM g"""

_LOWER = "translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

OP2 = rf"""WITH RECURSIVE w AS MATERIALIZED (
  SELECT doc_id, regexp_extract_all(coalesce({_LOWER}, ''), '[^\x20\x09-\x0D]+') AS ws FROM documents
), d AS MATERIALIZED (
  SELECT doc_id, CASE WHEN len(ws) = 0 THEN [] WHEN len(ws) < 5 THEN [array_to_string(ws, ' ')]
    ELSE list_distinct([array_to_string(ws[i : i + 4], ' ') for i in range(1, len(ws) - 3)]) END AS sh FROM w
), s AS MATERIALIZED (SELECT doc_id, unnest(sh) AS x FROM d), n AS MATERIALIZED (SELECT doc_id, len(sh) AS n FROM d),
links AS MATERIALIZED (
  SELECT c.a, c.b FROM (SELECT p.doc_id AS a, q.doc_id AS b, count(*) AS both_n FROM s p JOIN s q ON p.x = q.x AND p.doc_id <> q.doc_id GROUP BY ALL) c
  JOIN n m ON m.doc_id = c.a JOIN n k ON k.doc_id = c.b WHERE 100 * c.both_n >= 75 * (m.n + k.n - c.both_n)
), r(a, b) AS (SELECT doc_id, doc_id FROM d UNION SELECT r.a, l.b FROM r JOIN links l ON r.b = l.a),
c AS (SELECT a AS doc_id, min(b) AS component_id FROM r GROUP BY a)
SELECT n.doc_id, CAST(n.n AS BIGINT) AS n_shingles, c.component_id, n.doc_id = c.component_id AS kept FROM n JOIN c ON n.doc_id = c.doc_id"""

OP3 = """WITH v AS MATERIALIZED (
  SELECT vec_id, [floor(256 * CAST(x AS DOUBLE)) for x in embedding] AS q FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
), s AS (
  SELECT a.vec_id AS query_id, b.vec_id, CAST(list_inner_product(a.q, b.q) AS BIGINT) AS score
  FROM v a JOIN v b ON a.vec_id <> b.vec_id AND len(a.q) = len(b.q) WHERE a.vec_id % 50 = 0
)
SELECT query_id, CAST(rank AS INTEGER) AS rank, vec_id, score FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s) x WHERE rank <= 5"""

OP9 = rf"""WITH dw AS MATERIALIZED (
  SELECT doc_id, regexp_extract_all(coalesce({_LOWER}, ''), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS ws FROM documents
), iw AS (SELECT CAST(item_id AS VARCHAR) AS item, regexp_extract_all(coalesce({_LOWER}, ''), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS ws FROM benchmark),
win AS MATERIALIZED (
  SELECT DISTINCT item, least(len(ws), 13) AS size, unnest([array_to_string(ws[i : i + least(len(ws), 13) - 1], ' ') for i in range(1, len(ws) - least(len(ws), 13) + 2)]) AS x FROM iw WHERE len(ws) > 0
), lens AS (SELECT DISTINCT size FROM win),
spots AS (SELECT doc_id, size, unnest(range(1, len(ws) - size + 2)) AS i, ws FROM dw JOIN lens ON len(ws) >= size),
hit AS MATERIALIZED (SELECT spots.doc_id, spots.i, spots.size, win.item FROM spots JOIN win ON spots.size = win.size AND array_to_string(spots.ws[spots.i : spots.i + spots.size - 1], ' ') = win.x),
covered AS (SELECT doc_id, count(*) AS n_hit FROM (SELECT DISTINCT doc_id, unnest(range(i, i + size)) AS p FROM (SELECT DISTINCT doc_id, i, size FROM hit) h) c GROUP BY doc_id),
named AS (SELECT doc_id, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS items FROM (SELECT DISTINCT doc_id, item FROM hit) h GROUP BY doc_id)
SELECT dw.doc_id, CAST(len(dw.ws) AS BIGINT) AS n_words, coalesce(c.n_hit, 0) AS n_hit, coalesce(m.n_items, 0) AS n_items,
  sha256(coalesce(m.items, '')) AS items_sha256, coalesce(c.n_hit, 0) > 0 AND 20 * coalesce(c.n_hit, 0) >= len(dw.ws) AS contaminated
FROM dw LEFT JOIN covered c ON c.doc_id = dw.doc_id LEFT JOIN named m ON m.doc_id = dw.doc_id"""

SQL = {"op1_reply_tree_chat": OP1, "op2_hyperminhash_near_duplicates": OP2, "op3_bit_sliced_top_k": OP3, "op9_benchmark_decontamination": OP9}
