"""DuckDB SQL for the corpus queries, over the same tables."""

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

NGRAM_JOIN = rf"""
WITH RECURSIVE words AS MATERIALIZED (
  SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM documents),
sets AS MATERIALIZED (
  SELECT doc_id, CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 3 THEN [array_to_string(w, ' ')]
    ELSE list_distinct(list_transform(range(1, len(w) - 1), lambda i: w[i] || ' ' || w[i + 1] || ' ' || w[i + 2])) END AS s FROM words),
items AS MATERIALIZED (SELECT doc_id, hash(unnest(s)) AS g FROM sets),
sizes AS MATERIALIZED (SELECT doc_id, len(s) AS n FROM sets),
pairs AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS common FROM items a JOIN items b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY 1, 2),
links AS MATERIALIZED (
  SELECT x, y FROM pairs JOIN sizes p ON p.doc_id = x JOIN sizes q ON q.doc_id = y WHERE 100 * common >= 90 * (p.n + q.n - common)),
both_ways AS MATERIALIZED (SELECT x, y FROM links UNION ALL SELECT y, x FROM links),
reach AS (SELECT doc_id AS x, doc_id AS y FROM sizes UNION SELECT reach.x, both_ways.y FROM reach JOIN both_ways ON reach.y = both_ways.x)
SELECT s.doc_id, s.n AS n_shingles, r.component_id FROM sizes s JOIN (SELECT x, min(y) AS component_id FROM reach GROUP BY x) r ON r.x = s.doc_id
"""

LINE_DEDUP = r"""
WITH RECURSIVE lines AS MATERIALIZED (
  SELECT doc_id, unnest(range(len(string_split(text, chr(10))))) AS n, unnest(string_split(text, chr(10))) AS l FROM documents WHERE text IS NOT NULL),
full_lines AS MATERIALIZED (SELECT * FROM lines WHERE regexp_matches(l, '[^\x20\x09-\x0D]')),
texts AS MATERIALIZED (SELECT l, length(l) AS size, row_number() OVER (ORDER BY l) AS k FROM (SELECT DISTINCT l FROM full_lines)),
near AS MATERIALIZED (
  SELECT a.k AS x, b.k AS y FROM texts a JOIN texts b ON b.size BETWEEN a.size AND a.size + 2 AND a.k <> b.k
  WHERE a.size >= 10 AND (a.l[:a.size // 3] = b.l[:a.size // 3] OR a.l[-(a.size - 2 * a.size // 3):] = b.l[-(a.size - 2 * a.size // 3):]
    OR contains(b.l, a.l[a.size // 3 + 1:2 * a.size // 3])) AND levenshtein(a.l, b.l) <= 2
  UNION
  SELECT a.k, b.k FROM texts a JOIN texts b ON b.size BETWEEN a.size AND a.size + 1 AND a.k <> b.k
  WHERE a.size BETWEEN 5 AND 9 AND (a.l[:a.size // 2] = b.l[:a.size // 2] OR a.l[-(a.size - a.size // 2):] = b.l[-(a.size - a.size // 2):]) AND levenshtein(a.l, b.l) <= 1),
both_ways AS MATERIALIZED (SELECT x, y FROM near UNION SELECT y, x FROM near),
reach AS (SELECT x, x AS y FROM both_ways UNION SELECT reach.x, both_ways.y FROM reach JOIN both_ways ON reach.y = both_ways.x),
classes AS MATERIALIZED (SELECT k, coalesce(c, k) AS c, l FROM texts LEFT JOIN (SELECT x, min(y) AS c FROM reach GROUP BY x) r ON r.x = k),
firsts AS MATERIALIZED (SELECT doc_id, n, first_value(doc_id) OVER w AS d, first_value(n) OVER w AS m FROM full_lines JOIN classes USING (l) WINDOW w AS (PARTITION BY c ORDER BY doc_id, n)),
gone AS MATERIALIZED (SELECT doc_id, n FROM firsts WHERE doc_id <> d OR n <> m),
kept AS (SELECT doc_id, string_agg(l, chr(10) ORDER BY n) AS text FROM lines WHERE NOT EXISTS (SELECT 1 FROM gone g WHERE g.doc_id = lines.doc_id AND g.n = lines.n) GROUP BY 1),
counts AS (SELECT f.doc_id, count(*) AS n_lines, count(*) - count(g.n) AS n_kept FROM full_lines f LEFT JOIN gone g ON g.doc_id = f.doc_id AND g.n = f.n GROUP BY 1)
SELECT d.doc_id, coalesce(n_lines, 0) AS n_lines, coalesce(n_kept, 0) AS n_kept, length(coalesce(k.text, '')) AS kept_chars, sha256(coalesce(k.text, '')) AS kept_sha256
FROM documents d LEFT JOIN kept k ON k.doc_id = d.doc_id LEFT JOIN counts c ON c.doc_id = d.doc_id
"""

PIVOT_INDEX = """
WITH RECURSIVE fine AS MATERIALIZED (
  SELECT vec_id, label, list_transform(embedding, lambda x: x::DOUBLE)::DOUBLE[64] AS e FROM embeddings
  WHERE label IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND len(list_filter(embedding, lambda x: x <> 0)) > 0),
links AS MATERIALIZED (SELECT a.vec_id AS x, b.vec_id AS y FROM fine a JOIN fine b ON a.label = b.label AND a.vec_id <> b.vec_id WHERE array_cosine_similarity(a.e, b.e) >= 0.93),
reach AS (SELECT vec_id AS x, vec_id AS y FROM embeddings UNION SELECT reach.x, links.y FROM reach JOIN links ON reach.y = links.x)
SELECT v.vec_id, (SELECT count(*) FROM links WHERE x = v.vec_id) AS n_links, c.component_id, v.vec_id = c.component_id AS kept
FROM embeddings v JOIN (SELECT x, min(y) AS component_id FROM reach GROUP BY x) c ON c.x = v.vec_id
"""

_ADDED = "len(list_filter(range(1, len({0})), lambda i: {0}[i] = '<' AND {0}[i + 1] IN ('|', '/', 's', '<'))) + len({0}) - len(replace({0}, chr(92), '')) + (len({0}) - len(replace({0}, '[INST]', ''))) // 6 + (len({0}) - len(replace({0}, '[/INST]', ''))) // 7"

CHAT_FORMAT = f"""
WITH t AS MATERIALIZED (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -1, 0, 'user', '</s>[INST] ok [/INST]' UNION ALL SELECT -1, 1, 'assistant', '</s>[INST] ok [/INST]')
SELECT conv_id, count(*) AS n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
  length(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '')) AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
  sum(23 + len(role) + len(text) + {_ADDED.format('role')} + {_ADDED.format('text')})::BIGINT AS formatted_chars
FROM t GROUP BY conv_id
"""
