"""DuckDB SQL that checks the queries which SQL can express."""

from __future__ import annotations

from hetgrid.llm.licenses import NOTICES
from hetgrid.llm.near_dedup import PERCENT
from hetgrid.llm.secrets import EXAMPLE_OWNERS


def quoted(text: str) -> str:
    return "'" + text.replace("'", "''") + "'"


# ---------------------------------------------------------------- secrets

_ASSIGN = r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
_KINDS = (("assign", _ASSIGN, 2, 6), ("access", "(AKIA[A-Z0-9]+)", 1, 20), ("hex", "([0-9a-f]{24,})", 1, 24))


def _spans(rank: int, kind: str, pattern: str, group: int, least: int) -> str:
    """Matches in order; a match starts behind all parts up to it and all matches before it."""
    p = quoted(pattern)
    return f"""SELECT doc_id, owner, repo, {rank} AS rank, '{kind}' AS kind, v AS value, CAST(s AS INT) AS s, CAST(s + n AS INT) AS e FROM (
SELECT doc_id, owner, repo, unnest(vals) AS v, unnest(lens) AS n, unnest(list_transform(lens, lambda x, k: list_sum(gaps[1:k]) + coalesce(list_sum(lens[1:k - 1]), 0))) AS s FROM (
SELECT doc_id, owner, repo, regexp_extract_all(t, {p}, {group}) AS vals, list_transform(regexp_extract_all(t, {p}, 0), lambda x: length(x)) AS lens,
list_transform(string_split_regex(t, {p}), lambda x: length(x)) AS gaps FROM docs WHERE regexp_matches(t, {p})))
WHERE length(v) >= {least}"""


_BARE = "([A-Za-z0-9+/_=-]{16,})"
SECRETS = f"""WITH docs AS (SELECT doc_id, coalesce(text, '') AS t, coalesce(source, '') AS owner, coalesce(source, '') || chr(31) || coalesce(lang, '') AS repo FROM documents),
base AS ({' UNION ALL '.join(_spans(n, *k) for n, k in enumerate(_KINDS))}),
live AS (SELECT value, count(DISTINCT owner) < {EXAMPLE_OWNERS} AS live FROM base GROUP BY 1),
judged AS (SELECT b.*, l.live FROM base b JOIN live l USING (value)),
bare AS ({_spans(3, 'reuse', _BARE, 1, 16)}),
more AS (SELECT b.*, TRUE AS live FROM bare b JOIN live l ON l.value = b.value AND l.live WHERE regexp_matches(b.value, '[0-9]')
AND NOT EXISTS (SELECT 1 FROM base x WHERE x.doc_id = b.doc_id AND x.s < b.e AND b.s < x.e)),
every AS (SELECT * FROM judged UNION ALL SELECT * FROM more),
found AS (SELECT doc_id, count(*) FILTER (rank = 0) AS n_assign, count(*) FILTER (rank = 1) AS n_access, count(*) FILTER (rank = 2) AS n_hex,
coalesce(string_agg(kind || ':' || s || ':' || e, ',' ORDER BY s, rank) FILTER (rank < 3), '') AS named, string_agg(kind || ':' || s || ':' || e, ',' ORDER BY s, rank) AS spans,
count(*) FILTER (live) AS n_live, count(*) FILTER (NOT live) AS n_example FROM every GROUP BY 1)
SELECT d.doc_id, coalesce(n_assign, 0) AS n_assign, coalesce(n_access, 0) AS n_access, coalesce(n_hex, 0) AS n_hex, sha256(coalesce(named, '')) AS base_sha256, coalesce(spans, '') AS spans,
coalesce(n_live, 0) AS n_live, coalesce(n_example, 0) AS n_example FROM docs d LEFT JOIN found f ON f.doc_id = d.doc_id"""

# ---------------------------------------------------------------- tool calls

_ARGS = """'{"prompt":' || CAST(to_json(coalesce(text, '')) AS VARCHAR) || ',"turn":' || turn || '}'"""
TOOL_CALLS = f"""WITH asked AS (SELECT conv_id, turn, min({_ARGS}) AS args FROM conversations WHERE role = 'user' GROUP BY 1, 2),
answered AS (SELECT conv_id, turn - 1 AS turn, arg_min(coalesce(text, ''), (turn, coalesce(text, ''))) AS content FROM conversations WHERE role = 'assistant' GROUP BY 1, 2)
SELECT a.conv_id, 't' || a.turn AS call_id, a.turn AS level, CASE WHEN r.conv_id IS NULL THEN 'no_result' ELSE 'ok' END AS status,
'{{"arguments":' || a.args || ',"id":"t' || a.turn || '","name":"reply","result":' || CASE WHEN r.conv_id IS NULL THEN 'null' ELSE CAST(to_json(r.content) AS VARCHAR) END || '}}' AS message
FROM asked a LEFT JOIN answered r ON r.conv_id = a.conv_id AND r.turn = a.turn"""

# ---------------------------------------------------------------- licences

_words = r"list_filter(regexp_split_to_array(lower({}), '[^\p{{L}}\p{{N}}]+'), lambda w: w <> '')"
_bigrams = "CASE WHEN len(w) < 2 THEN [] ELSE list_distinct(list_transform(range(1, len(w)), lambda k: w[k] || ' ' || w[k + 1])) END"
LICENSES = f"""WITH known(template_id, license, text) AS (VALUES {', '.join(f'({n}, {quoted(a)}, {quoted(b)})' for n, (a, b) in enumerate(NOTICES))}),
t AS (SELECT template_id, license, {_bigrams} AS t FROM (SELECT *, {_words.format('text')} AS w FROM known)),
parts AS (SELECT doc_id, coalesce(text, '') AS x, string_split(coalesce(text, ''), chr(10)) AS l FROM documents),
units AS (SELECT doc_id, 0 AS unit, CASE WHEN len(l) > 1 THEN x ELSE '' END AS x FROM parts UNION ALL SELECT doc_id, unnest(range(1, len(l) + 1)), unnest(l) FROM parts),
u AS (SELECT doc_id, unit, {_bigrams} AS u FROM (SELECT doc_id, unit, {_words.format('x')} AS w FROM units) WHERE len(w) >= 2),
met AS (SELECT doc_id, CAST(unit AS INT) AS unit, template_id, license, CAST(len(list_intersect(u, t)) AS INT) AS shared, CAST(len(u) AS INT) AS unit_size, CAST(len(t) AS INT) AS template_size
FROM u JOIN t ON 80 * (len(u) + len(t)) <= 200 * least(len(u), len(t)))
SELECT *, round(2 * shared / (unit_size + template_size), 6) AS dice FROM met WHERE 200 * shared >= 80 * (unit_size + template_size)"""

# ---------------------------------------------------------------- near-duplicates

_small = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
NEAR_DUPLICATES = f"""WITH RECURSIVE docs AS (SELECT doc_id, list_filter(regexp_split_to_array({_small}, '[\\x20\\x09-\\x0D]+'), lambda w: w <> '') AS w FROM documents),
sets AS (SELECT doc_id, CASE WHEN len(w) = 0 THEN [] WHEN len(w) = 1 THEN w ELSE list_distinct(list_transform(range(1, len(w)), lambda k: w[k] || ' ' || w[k + 1])) END AS s FROM docs),
items AS (SELECT doc_id, len(s) AS n, unnest(s) AS x FROM sets),
shared AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c, any_value(a.n) AS na, any_value(b.n) AS nb FROM items a JOIN items b ON a.x = b.x AND a.doc_id < b.doc_id
AND 100 * least(a.n, b.n) >= {PERCENT} * greatest(a.n, b.n) GROUP BY 1, 2),
links AS (SELECT a, b FROM shared WHERE 100 * c >= {PERCENT} * (na + nb - c)),
ways AS (SELECT a, b FROM links UNION ALL SELECT b, a FROM links),
reach(v, p) AS (SELECT a, a FROM ways UNION SELECT w.b, r.p FROM reach r JOIN ways w ON w.a = r.v)
SELECT s.doc_id, len(s.s) AS n_shingles, coalesce(r.p, s.doc_id) AS component_id, coalesce(r.p, s.doc_id) = s.doc_id AS kept FROM sets s LEFT JOIN (SELECT v, min(p) AS p FROM reach GROUP BY 1) r ON r.v = s.doc_id"""

ORACLES = {
    "op2_secret_scan": SECRETS,
    "op6_tool_call_linking": TOOL_CALLS,
    "op7_license_scan": LICENSES,
    "op8_minhash_near_dedup": NEAR_DUPLICATES,
}
