"""DuckDB SQL that restates what queries of this subpackage return, by plain means."""

from __future__ import annotations

#: All pairs by cosine, then reachability.
NEAR_VECTORS = """
WITH RECURSIVE
v AS (
  SELECT vec_id, CAST(embedding AS DOUBLE[]) AS e FROM embeddings
  WHERE embedding IS NOT NULL AND vec_id IS NOT NULL
    AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
    AND len(list_filter(embedding, lambda x: x <> 0)) > 0
),
links AS (
  SELECT a.vec_id AS x, b.vec_id AS y FROM v a JOIN v b ON a.vec_id <> b.vec_id AND len(a.e) = len(b.e)
  WHERE list_inner_product(a.e, b.e) / (sqrt(list_inner_product(a.e, a.e)) * sqrt(list_inner_product(b.e, b.e))) >= 0.95
),
reach AS (
  SELECT vec_id AS x, vec_id AS y FROM embeddings
  UNION
  SELECT r.x, l.y FROM reach r JOIN links l ON r.y = l.x
),
least AS (SELECT x, min(y) AS component_id FROM reach GROUP BY x),
counts AS (SELECT x, count(*) AS n FROM links GROUP BY x)
SELECT e.vec_id, CAST(coalesce(c.n, 0) AS BIGINT) AS n_links, l.component_id, e.vec_id = l.component_id AS kept
FROM embeddings e JOIN least l ON l.x = e.vec_id LEFT JOIN counts c ON c.x = e.vec_id
"""

_ASSIGN = r"""([pP][aA][sS][sS][wW][oO][rR][dD]|[pP][aA][sS][sS][wW][dD]|[sS][eE][cC][rR][eE][tT]|[tT][oO][kK][eE][nN]|[aA][pP][iI]_?[kK][eE][yY])["'']?\x20*[:=]\x20*["'']?([A-Za-z0-9+/_.=-]+)"""


def _kind(name: str, rule: int, pattern: str, group: int, least: int) -> str:
    return f"""
  SELECT doc_id, {rule} AS rule, '{name}' AS kind, s AS start, s + length(w[i]) AS stop
  FROM (
    SELECT doc_id, w, g, i, CAST(list_sum(list_transform(p[1:i], lambda x: length(x))) + coalesce(list_sum(list_transform(w[1:i - 1], lambda x: length(x))), 0) AS BIGINT) AS s
    FROM (
      SELECT doc_id, regexp_extract_all(t, '{pattern}', 0) AS w, regexp_extract_all(t, '{pattern}', {group}) AS g, string_split_regex(t, '{pattern}') AS p
      FROM texts
    ), LATERAL (SELECT unnest(generate_series(1, len(w))) AS i)
    WHERE length(g[i]) >= {least}
  )"""


#: Every rule's regex over every whole text, without an index.
SECRETS = f"""
WITH texts AS (SELECT doc_id, coalesce(text, '') AS t FROM documents),
found AS ({_kind("assign", 0, _ASSIGN, 2, 6)}
  UNION ALL {_kind("access", 1, "AKIA[A-Z0-9]+", 0, 20)}
  UNION ALL {_kind("hex", 2, "[0-9a-f]+", 0, 24)}
),
listed AS (
  SELECT doc_id,
    count(*) FILTER (rule = 0) AS n_assign, count(*) FILTER (rule = 1) AS n_access, count(*) FILTER (rule = 2) AS n_hex,
    string_agg(kind || ':' || start || ':' || stop, ',' ORDER BY start, rule) AS spans
  FROM found GROUP BY doc_id
)
SELECT d.doc_id, coalesce(n_assign, 0) AS n_assign, coalesce(n_access, 0) AS n_access, coalesce(n_hex, 0) AS n_hex,
  sha256(coalesce(spans, '')) AS base_sha256, coalesce(spans, '') AS spans
FROM documents d LEFT JOIN listed l ON l.doc_id = d.doc_id
"""

#: Conversations as lists of turns, compared prefix by prefix.
CONVERSATIONS = """
WITH turns AS (
  SELECT conv_id, coalesce(role, '') AS role, coalesce(text, '') AS text, turn FROM conversations
),
lists AS (
  SELECT conv_id, list('<|im_start|>' || role || chr(10) || text || '<|im_end|>' || chr(10) ORDER BY turn, role, text) AS said FROM turns GROUP BY conv_id
)
SELECT a.conv_id, CAST(len(a.said) AS BIGINT) AS n_turns, array_to_string(a.said, '') AS rendered
FROM lists a
WHERE NOT EXISTS (
  SELECT 1 FROM lists b
  WHERE b.conv_id <> a.conv_id AND b.said[1:len(a.said)] = a.said AND (len(b.said) > len(a.said) OR b.conv_id < a.conv_id)
)
"""

#: Words covered by a 13-word window that also starts in a smaller document; windows are compared word by word.
REPEATS = r"""
WITH words AS (
  SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents
),
windows AS (
  SELECT doc_id, i, w[i:i + 12] AS seq FROM words, LATERAL (SELECT unnest(generate_series(1, len(w) - 12)) AS i) WHERE len(w) >= 13
),
first AS (SELECT seq, min(doc_id) AS least FROM windows GROUP BY seq),
gone AS (
  SELECT DISTINCT doc_id, i + k AS place
  FROM (SELECT doc_id, i FROM windows JOIN first USING (seq) WHERE least < doc_id), LATERAL (SELECT unnest(generate_series(0, 12)) AS k)
),
left_over AS (
  SELECT w.doc_id, string_agg(word, ' ' ORDER BY place) AS kept, count(*) AS n
  FROM (SELECT doc_id, unnest(w) AS word, generate_subscripts(w, 1) AS place FROM words) w ANTI JOIN gone g ON g.doc_id = w.doc_id AND g.place = w.place
  GROUP BY w.doc_id
)
SELECT w.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(len(w) - coalesce(l.n, 0) AS BIGINT) AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256
FROM words w LEFT JOIN left_over l ON l.doc_id = w.doc_id
"""

_FOLDED = r"regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"

#: Windows of benchmark words against runs of document words, by equality of word lists.
BENCHMARK = f"""
WITH docs AS (SELECT doc_id, {_FOLDED} AS w FROM documents),
items AS (SELECT item_id, {_FOLDED} AS w FROM benchmark),
phrases AS (
  SELECT DISTINCT item_id, w[i:i + 9] AS seq
  FROM items, LATERAL (SELECT unnest(generate_series(1, greatest(len(w) - 9, least(len(w), 1)))) AS i) WHERE len(w) > 0
),
sizes AS (SELECT DISTINCT len(seq) AS n FROM phrases),
runs AS (
  SELECT doc_id, i, n, w[i:i + n - 1] AS seq
  FROM docs, sizes, LATERAL (SELECT unnest(generate_series(1, len(w) - n + 1)) AS i) WHERE len(w) >= n
),
met AS (SELECT doc_id, i, n, item_id FROM runs JOIN phrases USING (seq)),
hit AS (SELECT doc_id, count(DISTINCT i + k) AS n_hit FROM met, LATERAL (SELECT unnest(generate_series(0, n - 1)) AS k) GROUP BY doc_id),
named AS (
  SELECT doc_id, count(*) AS n_items, string_agg(name, ',' ORDER BY name) AS names
  FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS name FROM met) GROUP BY doc_id
)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items,
  sha256(coalesce(names, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM docs d LEFT JOIN hit h ON h.doc_id = d.doc_id LEFT JOIN named m ON m.doc_id = d.doc_id
"""
