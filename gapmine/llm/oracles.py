"""DuckDB SQL for the queries that SQL can express."""

from __future__ import annotations

import re

from . import chat_format
from .queries import CONTROL_TEXT, MADE_UP, URL_RULES

OP5 = r"""
WITH sized AS (
  SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS BIGINT) AS size FROM documents
), per AS (
  SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM sized GROUP BY source
), ranked AS (
  SELECT *, list_value(1, 2, 3)[CAST((row_number() OVER (ORDER BY source IS NULL, source) - 1) % 3 + 1 AS INTEGER)] AS weight FROM per
), room AS (
  SELECT *, 3.0::DOUBLE * source_size AS room, (3.0::DOUBLE * source_size) / weight AS fill FROM ranked
), levels AS (
  SELECT *, (sum(source_size) OVER ()
    - coalesce(sum(room) OVER (ORDER BY fill, source IS NULL, source ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0.0))::DOUBLE
    / sum(weight) OVER (ORDER BY fill, source IS NULL, source ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING)::DOUBLE AS level FROM room
), goals AS (
  SELECT source, source_size, least(room, weight * coalesce((SELECT arg_min(level, fill) FROM levels WHERE level <= fill), 'inf'::DOUBLE)) AS target FROM levels
), rates AS (
  SELECT *, CASE WHEN source_size > 0 THEN least(target / source_size, 3.0::DOUBLE) ELSE 0.0 END AS rate FROM goals
), drawn AS (
  SELECT d.doc_id, d.size, r.*, ('0x' || substr(md5('17:' || coalesce(CAST(d.doc_id AS VARCHAR), '')), 1, 13))::UBIGINT / 4503599627370496.0::DOUBLE AS u
  FROM sized d JOIN rates r ON d.source IS NOT DISTINCT FROM r.source
), turned AS (
  SELECT *, u + j / 32.0::DOUBLE - floor(u + j / 32.0::DOUBLE) AS v FROM drawn CROSS JOIN range(32) t(j)
), sums AS (
  SELECT source, j, abs(sum(size * (floor(rate) + CASE WHEN v < rate - floor(rate) THEN 1 ELSE 0 END)) - any_value(target)) AS off FROM turned GROUP BY source, j
), best AS (SELECT source, j FROM sums QUALIFY row_number() OVER (PARTITION BY source ORDER BY off, j) = 1)
SELECT t.doc_id, t.size, t.source_size, t.target, CAST(t.size * (floor(t.rate) + CASE WHEN t.v < t.rate - floor(t.rate) THEN 1 ELSE 0 END) AS BIGINT) AS taken
FROM turned t JOIN best b ON t.source IS NOT DISTINCT FROM b.source AND t.j = b.j
"""

_TOKENS = r"""
  SELECT page_id, url, list_sort(list_distinct(list_concat(
    CASE WHEN host_parts IS NULL THEN [] ELSE list_transform(range(1, len(host_parts) + 1), lambda i: 'h:' || array_to_string(host_parts[i:], '.')) END,
    list_transform(list_filter(string_split(path, '/'), lambda p: p <> ''), lambda p: 'p:' || regexp_replace(p, '[0-9]+', '#', 'g')),
    list_transform(list_filter(string_split(regexp_extract(url, '(?s)^[^?#]*\?([^#]*)', 1), '&'), lambda p: p <> ''), lambda p: 'q:' || regexp_replace(p, '[0-9]+', '#', 'g')),
    list_filter(['s:' || translate(regexp_extract(url, '(?s)^(.*?)://', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), 'f:' || regexp_extract(url, '(?s)#(.*)$', 1)], lambda t: len(t) > 2)))) AS tokens
  FROM (SELECT *, string_split(host, '.') AS host_parts FROM parsed) WHERE contains(coalesce(url, ''), '://')
"""


def _explicit(what: str) -> str:
    cases = []
    for action, text in sorted(URL_RULES, key=lambda r: (-len(r[1]), r[1])):
        at, slash, rest = text.partition("/")
        cases.append(f"WHEN (host = '{at}' OR host LIKE '%.{at}') AND starts_with(path, '{slash}{rest}') THEN '{text if what == 'rule' else action}'")
    return "CASE " + " ".join(cases) + " END"


OP3 = rf"""
WITH parsed AS (
  SELECT page_id, url,
    translate(coalesce(regexp_extract(url, '(?s)^.*?://([^/?#]*)([^?#]*)', 1), ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
    coalesce(regexp_extract(url, '(?s)^.*?://([^/?#]*)([^?#]*)', 2), '') AS path
  FROM pages
), tokened AS ({_TOKENS}), wanted AS (
  SELECT doc_id AS page_id, max(CASE WHEN coalesce(toxic, 0) = 1 OR coalesce(quality, 1) = 0 THEN 1 ELSE 0 END) AS blocked
  FROM labels WHERE quality IS NOT NULL OR toxic IS NOT NULL GROUP BY doc_id
), known AS (
  SELECT row_number() OVER () AS k, tokens, blocked FROM tokened JOIN wanted USING (page_id) WHERE len(tokens) > 0
), flat AS (SELECT k, blocked, unnest(tokens) AS t FROM known),
often AS (SELECT t FROM flat GROUP BY t HAVING sum(blocked) >= 10),
kept AS (SELECT k, any_value(blocked) AS blocked, list_sort(list(t)) AS ts FROM flat SEMI JOIN often USING (t) GROUP BY k),
combos AS (
  SELECT list_filter(ts, lambda x, i: (m >> (i - 1)) % 2 = 1) AS s, blocked FROM (SELECT ts, blocked, unnest(range(1, 1 << len(ts))) AS m FROM kept)
), rules AS (
  SELECT s FROM combos GROUP BY s HAVING sum(blocked) >= 10 AND sum(blocked)::DOUBLE / count(*) >= 0.5
), hit AS (SELECT DISTINCT page_id, url FROM tokened JOIN rules ON list_has_all(tokens, s))
SELECT page_id, host, path, {_explicit('rule')} AS rule,
  coalesce({_explicit('verdict')}, CASE WHEN (page_id, url) IN (SELECT (page_id, url) FROM hit) THEN 'block' ELSE 'allow' END) AS verdict
FROM parsed
"""

#: Verdicts of the labels that queries.url_rules_mined makes up: what one set of tokens says.
URL_RULES_MINED = f"""
WITH parsed AS (
  SELECT page_id, url,
    translate(coalesce(regexp_extract(url, '(?s)^.*?://([^/?#]*)([^?#]*)', 1), ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
    coalesce(regexp_extract(url, '(?s)^.*?://([^/?#]*)([^?#]*)', 2), '') AS path
  FROM pages
), tokened AS ({_TOKENS}), wide AS (SELECT * FROM tokened WHERE list_has_all(tokens, {list(MADE_UP)!r}))
SELECT page_id, CASE WHEN (SELECT count(*) FROM wide) >= 10 AND (page_id, url) IN (SELECT (page_id, url) FROM wide) THEN 'block' ELSE 'allow' END AS verdict FROM pages
"""

OP8 = r"""
WITH RECURSIVE words AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents
), sets AS (
  SELECT doc_id, CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 3 THEN [array_to_string(w, ' ')]
    ELSE list_distinct(list_transform(range(1, len(w) - 1), lambda i: w[i] || ' ' || w[i + 1] || ' ' || w[i + 2])) END AS s FROM words
), flat AS (
  SELECT doc_id, unnest(s) AS x FROM sets
), shared AS (
  SELECT a.doc_id AS u, b.doc_id AS v, count(*) AS n FROM flat a JOIN flat b ON a.x = b.x AND a.doc_id <> b.doc_id GROUP BY 1, 2
), links AS (
  SELECT u, v FROM shared JOIN sets p ON p.doc_id = u JOIN sets q ON q.doc_id = v WHERE 100 * n >= 85 * (len(p.s) + len(q.s) - n)
), reach AS (
  SELECT doc_id AS u, doc_id AS v FROM documents
  UNION
  SELECT r.u, l.v FROM reach r JOIN links l ON r.v = l.u
), least AS (SELECT u, min(v) AS component_id FROM reach GROUP BY u)
SELECT doc_id, CAST(len(s) AS BIGINT) AS n_shingles, component_id, doc_id = component_id AS kept FROM sets JOIN least ON doc_id = u
"""

_USABLE = "embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0"

OP7 = f"""
WITH v AS (
  SELECT row_number() OVER () AS place, vec_id, list_transform(embedding, lambda x: CAST(floor(256 * CAST(x AS DOUBLE)) AS BIGINT)) AS e FROM embeddings WHERE {_USABLE}
), s AS (
  SELECT q.place, q.vec_id AS query_id, c.vec_id, CAST(list_sum(list_transform(range(1, len(q.e) + 1), lambda i: q.e[i] * c.e[i])) AS BIGINT) AS score
  FROM v q JOIN v c ON q.vec_id % 50 = 0 AND q.place <> c.place AND len(q.e) = len(c.e)
)
SELECT query_id, CAST(row_number() OVER w AS INTEGER) AS rank, vec_id, score FROM s
WINDOW w AS (PARTITION BY place ORDER BY score DESC, vec_id) QUALIFY row_number() OVER w <= 5
"""

OP9 = f"""
WITH v AS (
  SELECT row_number() OVER () AS place, vec_id, CAST(embedding AS DOUBLE[]) AS e FROM embeddings WHERE {_USABLE} AND len(list_filter(embedding, lambda x: x <> 0)) > 0
), s AS (
  SELECT q.place, q.vec_id AS query_id, c.vec_id, list_distance(q.e, c.e) AS score
  FROM v q JOIN v c ON q.vec_id % 100 = 0 AND q.place <> c.place AND len(q.e) = len(c.e)
)
SELECT query_id, CAST(row_number() OVER w AS INTEGER) AS rank, vec_id, score FROM s
WINDOW w AS (PARTITION BY place ORDER BY score, vec_id) QUALIFY row_number() OVER w <= 10
"""

#: Code points that the template puts around a turn, and behind the first character of each control string inside one.
_AROUND, _INSIDE = len(chat_format.START) + len(chat_format.END) + 2, "|".join(f"{re.escape(c[0])}\u2060*{re.escape(c[1:])}".replace("/", "\\/") for c in chat_format.CONTROL)

OP2 = rf"""
WITH said AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text, role AS r, text AS t FROM conversations
  UNION ALL SELECT -7, 0, 'user', '{CONTROL_TEXT}', 'user', '{CONTROL_TEXT}'
  UNION ALL SELECT -7, 1, 'assistant', '{CONTROL_TEXT}', 'assistant', '{CONTROL_TEXT}'
)
SELECT conv_id, count(*) AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn NULLS FIRST, r NULLS FIRST, t NULLS FIRST)) AS turns_sha256,
  CAST(sum(CASE WHEN role = 'assistant' THEN length(text) ELSE 0 END) AS BIGINT) AS loss_chars,
  sha256(string_agg(CASE WHEN role = 'assistant' THEN text ELSE '' END, '' ORDER BY turn NULLS FIRST, r NULLS FIRST, t NULLS FIRST)) AS loss_sha256,
  CAST(sum(length(role) + length(text) + {_AROUND} + len(regexp_extract_all(text, '{_INSIDE}'))) AS BIGINT) AS formatted_chars
FROM said GROUP BY conv_id
"""

ORACLES = {"op2_chat_format": OP2, "op7_exact_top_k": OP7, "op9_nearest_vectors": OP9, "op8_near_duplicates": OP8, "op5_mixing": OP5, "op3_url_filter": OP3, "url_rules_mined": URL_RULES_MINED}
