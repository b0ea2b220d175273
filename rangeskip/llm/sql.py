"""DuckDB statements for the queries that SQL can express."""

OP9 = """
WITH RECURSIVE words AS (
  SELECT doc_id, [x FOR x IN regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\\x20\\x09-\\x0D]+') IF x <> ''] AS w
  FROM documents),
sets AS (
  SELECT doc_id, CASE WHEN len(w) = 0 THEN []
    WHEN len(w) < 4 THEN [array_to_string(w, ' ')]
    ELSE list_distinct([array_to_string(w[i:i+3], ' ') FOR i IN range(1, len(w) - 2)]) END AS s
  FROM words),
sizes AS (SELECT doc_id, len(s) AS n FROM sets),
tokens AS (SELECT doc_id, unnest(s) AS t FROM sets),
classes AS (SELECT doc_id, min(doc_id) OVER (PARTITION BY list_sort(s)) AS rep, len(s) AS n FROM sets WHERE len(s) > 0),
reps AS (SELECT t.doc_id, t.t FROM tokens t JOIN classes c ON t.doc_id = c.doc_id AND c.rep = c.doc_id),
common AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS k FROM reps a JOIN reps b ON a.t = b.t AND a.doc_id > b.doc_id GROUP BY 1, 2),
links AS (
  SELECT a, b FROM common JOIN sizes x ON x.doc_id = a JOIN sizes y ON y.doc_id = b WHERE 100 * k >= 80 * (x.n + y.n - k)),
both_ways AS (SELECT a, b FROM links UNION ALL SELECT b, a FROM links),
reach AS (
  SELECT DISTINCT rep AS node, rep AS head FROM classes
  UNION
  SELECT e.a, r.head FROM reach r JOIN both_ways e ON e.b = r.node WHERE r.head < e.a),
heads AS (SELECT node, min(head) AS head FROM reach GROUP BY node)
SELECT s.doc_id, s.n AS n_shingles, coalesce(h.head, s.doc_id) AS component_id, coalesce(h.head, s.doc_id) = s.doc_id AS kept
FROM sizes s LEFT JOIN classes c ON c.doc_id = s.doc_id LEFT JOIN heads h ON h.node = c.rep
"""

OP3 = r"""
WITH turns AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -1, 0, 'user', '</s>[INST] ok [/INST]' UNION ALL SELECT -1, 1, 'assistant', '</s>[INST] ok [/INST]'),
escaped AS (
  SELECT *, regexp_replace(text, '([<\[])(\\*)(s>|/s>|INST\]|/INST\]|<ROLE>>|</ROLE>>|<END>>)', '\1\\\2\3', 'g') AS e FROM turns)
SELECT conv_id, count(*) AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
  sum(CASE WHEN role = 'assistant' THEN length(text) ELSE 0 END)::BIGINT AS loss_chars,
  sha256(coalesce(string_agg(CASE WHEN role = 'assistant' THEN text END, '' ORDER BY turn, role, text), '')) AS loss_sha256,
  sum(length(e) + CASE role WHEN 'user' THEN 18 WHEN 'assistant' THEN 6 ELSE 24 + length(role) END)::BIGINT AS formatted_chars
FROM escaped GROUP BY conv_id
"""

ORACLE = {"op3_chat": OP3, "op9_near_duplicates": OP9}
