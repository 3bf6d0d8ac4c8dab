"""DuckDB SQL for the corpus queries that SQL can express."""

from __future__ import annotations

#: A key is the line without ASCII white space at its ends, A-Z lower-cased.
LINES = """
WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents),
l AS (SELECT doc_id, unnest(string_split(t, chr(10))) AS line,
             unnest(range(len(string_split(t, chr(10))))) AS pos FROM d),
k AS (SELECT doc_id, pos, line,
             translate(trim(line, ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)),
                       'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS key FROM l),
shared AS (SELECT key, min(doc_id) AS first_doc FROM k WHERE length(key) >= 10
           GROUP BY key HAVING count(DISTINCT doc_id) >= 2),
marked AS (SELECT k.*, coalesce(k.doc_id <> shared.first_doc, FALSE) AS dropped
           FROM k LEFT JOIN shared ON k.key = shared.key)
SELECT doc_id, count(*) AS n_lines, count(*) FILTER (WHERE dropped) AS n_dropped,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (WHERE NOT dropped), '')) AS kept_sha256
FROM marked GROUP BY doc_id
"""

CHATS = r"""
WITH c AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -1, 0, 'user', '</s>[INST] ok [/INST]'
  UNION ALL SELECT -1, 1, 'assistant', '</s>[INST] ok [/INST]'),
e AS (SELECT *, bool_or(contains(role || text, '</s>') OR contains(role, ' [/INST]')) OVER (PARTITION BY conv_id) AS guarded,
  length(replace(replace(replace(replace(replace(role, '\', '\\'), '<s>', '<\s>'), '</s>', '<\/s>'), '[INST]', '[\INST]'), '[/INST]', '[\/INST]'))
  + length(replace(replace(replace(replace(replace(text, '\', '\\'), '<s>', '<\s>'), '</s>', '<\/s>'), '[INST]', '[\INST]'), '[/INST]', '[\/INST]')) AS safe_chars
  FROM c)
SELECT conv_id, count(*) AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn NULLS FIRST, role, text)) AS turns_sha256,
  coalesce(sum(length(text)) FILTER (WHERE role = 'assistant'), 0)::BIGINT AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY turn NULLS FIRST, role, text) FILTER (WHERE role = 'assistant'), '')) AS loss_sha256,
  (9 + sum(22 + CASE WHEN guarded THEN safe_chars ELSE length(role) + length(text) END))::BIGINT AS formatted_chars
FROM e GROUP BY conv_id
"""

#: Words removed are those under a window whose words also start in a smaller document; windows are compared as text.
REPEATS = r"""
WITH d AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS (SELECT doc_id, w, unnest(range(1, len(w) - 48)) AS pos FROM d),
x AS (SELECT doc_id, pos, array_to_string(w[pos:pos + 49], ' ') AS win FROM s),
f AS (SELECT win, min(doc_id) AS first_doc FROM x GROUP BY win HAVING count(DISTINCT doc_id) >= 2),
late AS (SELECT x.doc_id, x.pos FROM x JOIN f ON f.win = x.win WHERE x.doc_id > f.first_doc),
p AS (SELECT doc_id, unnest(w) AS word, unnest(range(1, len(w) + 1)) AS pos FROM d),
m AS (SELECT p.doc_id, p.word, p.pos, late.pos IS NOT NULL AS starts FROM p LEFT JOIN late ON late.doc_id = p.doc_id AND late.pos = p.pos),
c AS (SELECT doc_id, word, pos, bool_or(starts) OVER (PARTITION BY doc_id ORDER BY pos ROWS BETWEEN 49 PRECEDING AND CURRENT ROW) AS gone FROM m),
r AS (SELECT doc_id, count(*) AS n, count(*) FILTER (WHERE gone) AS k, string_agg(word, ' ' ORDER BY pos) FILTER (WHERE NOT gone) AS kept FROM c GROUP BY doc_id)
SELECT d.doc_id, coalesce(r.n, 0) AS n_words, coalesce(r.k, 0) AS n_removed, sha256(coalesce(r.kept, '')) AS kept_sha256
FROM d LEFT JOIN r ON r.doc_id = d.doc_id
"""


def oracle_sql() -> dict[str, str]:
    return {"op1_line_dedup": LINES, "op2_chat_format": CHATS, "op9_substring_dedup": REPEATS}
