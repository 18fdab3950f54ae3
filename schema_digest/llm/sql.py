"""DuckDB SQL for the queries that SQL can express on whole tables."""

from .pivot_search import SQL as _PIVOT

#: op4: every window's smallest document, then the words covered by windows of later documents.
_PASSAGES = """
WITH split AS (SELECT doc_id, list_filter(string_split_regex(coalesce(text, ''), '[\\x20\\x09-\\x0D]+'), lambda w: w <> '') AS w FROM documents),
starts AS (SELECT doc_id, unnest(range(1, len(w) - 11)) AS p, w FROM split WHERE len(w) >= 13 AND doc_id IS NOT NULL),
windows AS (SELECT doc_id, p, md5(array_to_string(w[p:p + 12], ' ')) AS h FROM starts),
least AS (SELECT h, min(doc_id) AS m FROM windows GROUP BY h),
gone AS (SELECT DISTINCT doc_id, unnest(range(p, p + 13)) AS p FROM windows JOIN least USING (h) WHERE m < doc_id),
gathered AS (SELECT doc_id, list(p) AS ps FROM gone GROUP BY doc_id)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(len(ps), 0) AS BIGINT) AS n_removed,
  sha256(array_to_string(CASE WHEN ps IS NULL THEN w ELSE list_filter(w, lambda x, i: NOT list_contains(ps, i)) END, ' ')) AS kept_sha256
FROM split LEFT JOIN gathered USING (doc_id)
"""

#: op6: digests of the source itself, which the text read back must equal; the template's length from its rule.
_CHAT = """
WITH t AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -7, 0, 'user', '\\### Assistant: </turn> ok' UNION ALL SELECT -7, 1, 'assistant', '\\### Assistant: </turn> ok')
SELECT conv_id, count(*) AS n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
  CAST(coalesce(sum(length(text)) FILTER (role = 'assistant'), 0) AS BIGINT) AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
  CAST(sum(length(text) + length(role) + 15 + len(regexp_extract_all(text, '### (System|User|Assistant|"([^"\\\\\\n]|\\\\[^\\n])*"):|</turn>'))) AS BIGINT) AS formatted_chars
FROM t GROUP BY conv_id
"""

_LOWER = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

#: op1: full sets, their pairs by shared shingles, and what can be reached over links.
_NEAR = f"""
WITH RECURSIVE split AS (SELECT doc_id, list_filter(string_split_regex({_LOWER}, '[\\x20\\x09-\\x0D]+'), lambda w: w <> '') AS w FROM documents),
sets AS MATERIALIZED (SELECT DISTINCT doc_id, md5(array_to_string(w[p:p + least(5, len(w)) - 1], ' ')) AS k FROM (SELECT doc_id, w, unnest(range(1, len(w) - least(5, len(w)) + 2)) AS p FROM split WHERE len(w) > 0)),
size AS MATERIALIZED (SELECT doc_id, count(*) AS n FROM sets GROUP BY doc_id),
met AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS i FROM sets a JOIN sets b USING (k) WHERE a.doc_id < b.doc_id GROUP BY ALL),
half AS MATERIALIZED (SELECT x, y FROM met JOIN size p ON p.doc_id = x JOIN size q ON q.doc_id = y WHERE 100 * i >= 85 * (p.n + q.n - i)),
link AS MATERIALIZED (SELECT x, y FROM half UNION ALL SELECT y, x FROM half),
reach AS (SELECT x, y FROM link UNION SELECT r.x, l.y FROM reach r JOIN link l ON r.y = l.x),
lowest AS (SELECT x, min(y) AS c FROM reach GROUP BY x)
SELECT d.doc_id, coalesce(n, 0) AS n_shingles, least(d.doc_id, coalesce(c, d.doc_id)) AS component_id, d.doc_id <= coalesce(c, d.doc_id) AS kept
FROM documents d LEFT JOIN size s ON s.doc_id = d.doc_id LEFT JOIN lowest l ON l.x = d.doc_id
"""

#: op9: windows of items and documents as joined words; the longest match from runs on one diagonal.
_HITS = f"""
WITH docs AS (SELECT row_number() OVER () AS r, doc_id, regexp_extract_all({_LOWER}, '[0-9a-z\\x{{80}}-\\x{{10FFFF}}]+') AS w FROM documents),
items AS (SELECT row_number() OVER () AS i, CAST(item_id AS VARCHAR) AS item, regexp_extract_all({_LOWER}, '[0-9a-z\\x{{80}}-\\x{{10FFFF}}]+') AS w FROM benchmark),
asked AS MATERIALIZED (SELECT i, item, spot, size, array_to_string(w[spot:spot + size - 1], ' ') AS k FROM (SELECT i, item, w, least(10, len(w)) AS size, unnest(range(1, len(w) - least(10, len(w)) + 2)) AS spot FROM items WHERE len(w) > 0)),
given AS (SELECT r, p, size, array_to_string(w[p:p + size - 1], ' ') AS k FROM (SELECT r, w, size, unnest(range(1, len(w) - size + 2)) AS p FROM docs, (SELECT DISTINCT size FROM asked) WHERE len(w) >= size)),
hits AS MATERIALIZED (SELECT r, p, size, i, item, p - spot AS diagonal FROM given JOIN asked USING (size, k)),
covered AS (SELECT r, count(DISTINCT q) AS n FROM (SELECT r, unnest(range(p, p + size)) AS q FROM hits) GROUP BY r),
found AS (SELECT r, count(DISTINCT item) AS n, string_agg(DISTINCT item, ',' ORDER BY item) AS l FROM hits GROUP BY r),
run AS (SELECT r, max(p) + any_value(size) - min(p) AS n FROM (SELECT *, p - row_number() OVER (PARTITION BY r, i, diagonal ORDER BY p) AS g FROM hits) GROUP BY r, i, diagonal, g)
SELECT doc_id, len(w) AS n_words, coalesce(c.n, 0) AS n_hit, coalesce(f.n, 0) AS n_items, sha256(coalesce(l, '')) AS items_sha256, coalesce(c.n, 0) > 0 AS contaminated, CAST(coalesce(m.n, 0) AS BIGINT) AS longest
FROM docs LEFT JOIN covered c USING (r) LEFT JOIN found f USING (r) LEFT JOIN (SELECT r, max(n) AS n FROM run GROUP BY r) m USING (r)
"""

#: op7: every window of 400 bytes, as hexadecimal digits from pieces of 512 starts; runs of windows that start elsewhere too, and what is left around them.
_BYTES = """
WITH docs AS MATERIALIZED (SELECT row_number() OVER () AS r, doc_id, hex(encode(coalesce(text, ''))) AS x FROM documents),
pieces AS (SELECT r, 512 * c AS base, substr(x, 1024 * c + 1, 1822) AS y FROM (SELECT r, x, unnest(range(0, (len(x) // 2 + 511) // 512)) AS c FROM docs)),
windows AS MATERIALIZED (SELECT r, base + q AS p, md5_number(substr(y, 2 * q + 1, 800)) AS h FROM (SELECT r, base, y, unnest(range(0, least(512, len(y) // 2 - 399))) AS q FROM pieces WHERE len(y) >= 800)),
hits AS (SELECT r, p FROM windows WHERE h IN (SELECT h FROM windows GROUP BY h HAVING count(*) > 1)),
runs AS (SELECT r, p, sum(fresh) OVER (PARTITION BY r ORDER BY p) AS g FROM (SELECT r, p, CASE WHEN p > lag(p) OVER (PARTITION BY r ORDER BY p) + 400 THEN 1 ELSE 0 END AS fresh FROM hits)),
spans AS (SELECT r, min(p) AS s, max(p) + 400 AS e FROM runs GROUP BY r, g),
around AS (SELECT r, s, e, coalesce(lag(e) OVER (PARTITION BY r ORDER BY s), 0) AS f FROM spans),
kept AS (SELECT r, count(*) AS n, sum(e - s) AS gone, string_agg(substr(x, 2 * f + 1, 2 * (s - f)), '' ORDER BY s) || any_value(substr(x, 2 * z + 1)) AS k
  FROM around JOIN docs USING (r) JOIN (SELECT r, max(e) AS z FROM spans GROUP BY r) USING (r) GROUP BY r)
SELECT doc_id, CAST(len(x) // 2 AS BIGINT) AS n_bytes, CAST(coalesce(gone, 0) AS BIGINT) AS n_removed, coalesce(n, 0) AS n_spans, sha256(unhex(coalesce(k, x))) AS kept_sha256
FROM docs LEFT JOIN kept USING (r)
"""

SQL = {"op7_run_length_index": _BYTES, "op1_bbit_minhash": _NEAR, "op9_decontaminate": _HITS, "op2_pivot_search": _PIVOT, "op4_repeated_passages": _PASSAGES, "op6_chat_format": _CHAT}
