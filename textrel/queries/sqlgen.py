"""Pieces of DuckDB SQL from which oracles are put together; they score by brute force."""

from __future__ import annotations

WORDS = r"regexp_extract_all(lower({0}), '[\p{{L}}\p{{N}}]+')"

_NAMES = f"SELECT min(doc_id) AS id, text FROM (SELECT doc_id, array_to_string(w[1:5], ' ') AS text FROM (SELECT doc_id, {WORDS.format('text')} AS w FROM documents) WHERE len(w) >= 5) GROUP BY text"
_TITLE = "regexp_extract(html, '(?s)<title>(.*?)</title>', 1)"
_BODY = r"trim(regexp_replace(regexp_replace(regexp_replace(html, '(?s)<(script|style)[^>]*>.*?</(script|style)>', ' ', 'g'), '(?s)<[^>]*>', ' ', 'g'), '\s+', ' ', 'g'))"
_HOST = "regexp_extract(url, '^[a-z]+://([^/]*)', 1)"
_PATH = "regexp_extract(url, '^[a-z]+://[^/]*(/.*)?$', 1)"

#: Fixtures by name; each selects (id, text[, more]).
RELATIONS = {
    "names": _NAMES,
    "variants": f"""SELECT id, CASE id % 5 WHEN 0 THEN text WHEN 1 THEN text || ' inc' WHEN 2 THEN 'the ' || text
      WHEN 3 THEN array_to_string(string_split(text, ' ')[1:4], ' ') || ' ltd' ELSE array_to_string(list_reverse(string_split(text, ' ')), ' ') END AS text
      FROM ({_NAMES}) WHERE id % 3 <> 0""",
    "titles": f"SELECT page_id AS id, {_TITLE} AS text FROM pages",
    "bodies": f"SELECT page_id AS id, {_BODY} AS text FROM pages",
    "listings": f"SELECT page_id AS id, concat_ws(' ', {_TITLE}, {_HOST}, {_PATH}) AS text FROM pages",
    "sites": f"SELECT page_id AS id, {_HOST} AS key FROM pages",
    "first_sentences": r"SELECT doc_id AS id, regexp_extract(text, '^([^.\n]*)', 1) AS text FROM documents",
    "stories": "SELECT doc_id AS id, text FROM documents",
    "passages": "SELECT item_id AS id, text FROM benchmark",
    "part_texts": "SELECT p_partkey AS id, concat_ws(' ', p_name, p_brand, p_type) AS text FROM part",
    "part_names": "SELECT p_partkey AS id, p_name AS text FROM part",
    "nation_names": "SELECT CAST(n_nationkey AS BIGINT) AS id, n_name AS text FROM nation",
    "scored": "SELECT doc_id AS id, text, CAST(CASE WHEN quality = 1 THEN 1.0 ELSE 0.5 END AS DOUBLE) AS score FROM documents JOIN labels USING (doc_id)",
}
for _odd, _name in enumerate(("even", "odd")):
    RELATIONS[_name] = f"SELECT doc_id AS id, text, right(array_to_string(w, ' '), 40) AS key FROM (SELECT doc_id, text, {WORDS.format('text')} AS w FROM documents WHERE doc_id % 2 = {_odd}) WHERE len(w) >= 12"
for _name in ("user", "assistant"):
    RELATIONS[_name] = f"SELECT conv_id * 1000 + turn AS id, text, CAST(conv_id AS VARCHAR) AS key FROM conversations WHERE role = '{_name}'"
for _name, _table, _column in (("customer_keys", "customer", "c_custkey"), ("part_keys", "part", "p_partkey"), ("supplier_keys", "supplier", "s_suppkey")):
    RELATIONS[_name] = f"SELECT CAST({_column} AS BIGINT) AS id, CAST({_column} AS VARCHAR) AS text FROM {_table}"


def rel(name: str, where: str = "") -> str:
    """Return a CTE named after a fixture."""
    return f"{name} AS (SELECT * FROM ({RELATIONS[name]}) {'WHERE ' + where if where else ''})"


def tf(name: str, terms: str | None = None) -> str:
    """Return CTEs of a relation's occurrences and term frequencies."""
    made = terms or WORDS.format("text")
    return f"{name}_tf AS (SELECT id, term, count(*) AS tf FROM (SELECT id, unnest({made}) AS term FROM {name}) GROUP BY id, term)"


def vec(name: str, terms: str | None = None, often: str = "1 + ln(tf)", gone: str = "") -> str:
    """Return CTEs that end in {name}_v (id, term, w), unit vectors; ``gone`` selects terms to leave out afterwards."""
    return f"""{tf(name, terms)},
{name}_df AS (SELECT term, count(*) AS df FROM {name}_tf GROUP BY term),
{name}_raw AS (SELECT id, term, ({often}) * ln((SELECT count(*) FROM {name}) / df) AS w FROM {name}_tf JOIN {name}_df USING (term)),
{name}_v AS (SELECT id, term, w / sqrt(sum(w * w) OVER (PARTITION BY id)) AS w FROM {name}_raw WHERE w > 0 {gone})"""


def const_vec(name: str, text: str, of: str, unseen: str = "drop") -> str:
    """Return CTEs that end in {name}_v, a constant's vector with the weights of column ``of``."""
    ratio = f"(SELECT count(*) FROM {of}) / df" if unseen == "drop" else f"((SELECT count(*) FROM {of}) + 1) / (coalesce(df, 0) + 1)"
    return f"""{name} AS (SELECT 0 AS id, '{text}' AS text),
{tf(name)},
{name}_raw AS (SELECT id, term, (1 + ln(tf)) * ln({ratio}) AS w FROM {name}_tf LEFT JOIN {of}_df USING (term)),
{name}_v AS (SELECT CAST(id AS BIGINT) AS id, term, w / sqrt(sum(w * w) OVER (PARTITION BY id)) AS w FROM {name}_raw WHERE w > 0)"""


def sims(name: str, a: str, b: str, keep: str = "") -> str:
    """Return a CTE of all pairs (l, r, score) of two vector CTEs."""
    return f"{name} AS (SELECT a.id AS l, b.id AS r, least(1.0, sum(a.w * b.w)) AS score FROM {a}_v a JOIN {b}_v b ON a.term = b.term {keep} GROUP BY a.id, b.id)"


def top(source: str, r: int, keys: str = "l, r") -> str:
    """Return the select of the r best rows of a CTE with their rank."""
    return f"SELECT {keys}, round(score, 6) AS score, rank FROM (SELECT *, row_number() OVER (ORDER BY round(score, 9) DESC, {keys}) AS rank FROM {source}) WHERE rank <= {r}"


def query(*ctes: str, last: str) -> str:
    return "WITH " + ",\n".join(ctes) + "\n" + last
