"""SQL (DuckDB) with the same rows as the queries that SQL can express."""

from __future__ import annotations

from . import secrets
from .decontam import COVERAGE, WINDOW

WORDS = r"[^\x20\x09-\x0D]+"
LOWER = "translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

NEAR_DUPLICATES = f"""
WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all({LOWER}, '{WORDS}') AS ws FROM documents),
s AS (SELECT doc_id, unnest(list_distinct(CASE WHEN len(ws) >= 2 THEN list_transform(range(1, len(ws)), lambda i: ws[i] || ' ' || ws[i + 1]) ELSE ws END)) AS sh FROM w),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY 1),
p AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS c FROM s a JOIN s b ON a.sh = b.sh AND a.doc_id < b.doc_id GROUP BY 1, 2),
e AS (SELECT x, y FROM p JOIN n nx ON nx.doc_id = x JOIN n ny ON ny.doc_id = y WHERE 100 * c >= 80 * (nx.n + ny.n - c)),
both_ways AS (SELECT x, y FROM e UNION ALL SELECT y, x FROM e),
reach AS (SELECT x, y FROM both_ways UNION SELECT r.x, b.y FROM reach r JOIN both_ways b ON b.x = r.y),
least_of AS (SELECT x, min(y) AS y FROM reach GROUP BY 1)
SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles, least(d.doc_id, coalesce(l.y, d.doc_id)) AS component_id, d.doc_id = least(d.doc_id, coalesce(l.y, d.doc_id)) AS kept
FROM documents d LEFT JOIN n ON n.doc_id = d.doc_id LEFT JOIN least_of l ON l.x = d.doc_id
"""

_NORMAL = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
DECONTAMINATION = f"""
WITH d AS (SELECT doc_id, coalesce(regexp_extract_all({LOWER}, '{_NORMAL}'), []) AS ws FROM documents),
b AS (SELECT CAST(item_id AS VARCHAR) AS item, regexp_extract_all({LOWER}, '{_NORMAL}') AS ws FROM benchmark),
bw AS (SELECT DISTINCT item, least({WINDOW}, len(ws)) AS k, unnest(list_transform(range(1, len(ws) - least({WINDOW}, len(ws)) + 2), lambda i: array_to_string(ws[i : i + least({WINDOW}, len(ws)) - 1], ' '))) AS win FROM b WHERE len(ws) > 0),
dw AS (SELECT doc_id, k, unnest(range(1, len(ws) - k + 2)) AS pos, unnest(list_transform(range(1, len(ws) - k + 2), lambda i: array_to_string(ws[i : i + k - 1], ' '))) AS win FROM d, (SELECT DISTINCT k FROM bw) WHERE len(ws) >= k),
m AS (SELECT doc_id, item, k, pos FROM dw JOIN bw USING (k, win)),
h AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(pos, pos + k)) AS p FROM m) GROUP BY 1),
i AS (SELECT doc_id, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS items FROM (SELECT DISTINCT doc_id, item FROM m WHERE item IS NOT NULL) GROUP BY 1)
SELECT doc_id, len(ws) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(items, '')) AS items_sha256,
  coalesce(n_hit, 0) > 0 AND {COVERAGE} * coalesce(n_hit, 0) >= len(ws) AS contaminated
FROM d LEFT JOIN h USING (doc_id) LEFT JOIN i USING (doc_id)
"""

REPEATS = f"""
WITH d AS (SELECT doc_id, coalesce(regexp_extract_all(text, '{WORDS}'), []) AS ws FROM documents),
w AS (SELECT doc_id, unnest(range(1, len(ws) - 18)) AS pos, unnest(list_transform(range(1, len(ws) - 18), lambda i: array_to_string(ws[i : i + 19], ' '))) AS win FROM d WHERE len(ws) >= 20),
later AS (SELECT doc_id, pos FROM (SELECT doc_id, pos, row_number() OVER (PARTITION BY win ORDER BY doc_id, pos) AS p FROM w) WHERE p > 1),
gone AS (SELECT DISTINCT doc_id, unnest(range(pos, pos + 20)) AS pos FROM later),
every AS (SELECT doc_id, unnest(ws) AS word, generate_subscripts(ws, 1) AS pos FROM d),
kept AS (SELECT doc_id, string_agg(word, ' ' ORDER BY pos) AS text, count(*) AS n FROM every ANTI JOIN gone USING (doc_id, pos) GROUP BY 1)
SELECT doc_id, len(ws) AS n_words, len(ws) - coalesce(n, 0) AS n_removed, sha256(coalesce(kept.text, '')) AS kept_sha256 FROM d LEFT JOIN kept USING (doc_id)
"""


def _quoted(pattern: str) -> str:
    return pattern.replace("'", "''")


def _any_case(word: str) -> str:
    return "".join(f"[{c}{c.upper()}]" if c.isalpha() else c for c in word)


def _found(kind: str, pattern: str, value: int | None = None, longer: int = 0) -> str:
    """Matches of a pattern with their places: gaps and matches add up to positions."""
    whole = _quoted(f"(?s)(.*?)({pattern})")
    values = f"regexp_extract_all(t, '{whole}', {2 + value})" if value else "NULL::VARCHAR[]"
    return f"""SELECT doc_id, '{kind}' AS kind, ms[i] AS s, CAST(list_sum(list_transform(gs[:i], lambda g: length(g))) + coalesce(list_sum(list_transform(ms[: i - 1], lambda g: length(g))), 0) AS BIGINT) AS a
    FROM (SELECT doc_id, gs, ms, vs, unnest(range(1, len(ms) + 1)) AS i FROM (SELECT doc_id, regexp_extract_all(t, '{whole}', 1) AS gs, regexp_extract_all(t, '{whole}', 2) AS ms, {values} AS vs FROM t)) WHERE {f'length(vs[i]) >= {longer}' if value else 'true'}"""


def _secrets() -> str:
    names = "|".join(map(_any_case, ("password", "passwd", "secret", "token", "api_?key")))
    assign = rf"""(?:{names})["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
    base = " UNION ALL ".join((_found("assign", assign, 1, secrets.ASSIGN_VALUE), _found("access", secrets.ACCESS), _found("hex", secrets.HEX)))
    allowed = _quoted("|".join(f"(?:{x})" for x in secrets.ALLOW))
    dense = []
    for pattern, window, bits in secrets.CLASSES.values():
        entropy = f"""(SELECT max(log2({window}.0) - z / {window}.0) FROM (SELECT j, sum(c * log2(c)) AS z FROM (SELECT j, ch, count(*) AS c FROM (SELECT j, unnest(string_split(substr(s, j, {window}), '')) AS ch FROM (SELECT unnest(range(1, length(s) - {window} + 2)) AS j)) WHERE ch <> '' GROUP BY 1, 2) GROUP BY 1))"""
        dense.append(f"SELECT doc_id, a, a + length(s) AS b FROM ({_found('entropy', pattern)}) WHERE NOT regexp_full_match(s, '{allowed}') AND {entropy} >= {bits}")
    return f"""
WITH t AS (SELECT doc_id, coalesce(text, '') AS t FROM documents),
base AS (SELECT doc_id, kind, a, a + length(s) AS b FROM ({base})),
dense AS (SELECT DISTINCT * FROM ({' UNION ALL '.join(dense)})),
more AS (SELECT doc_id, 'entropy' AS kind, a, b FROM dense d WHERE NOT EXISTS (SELECT 1 FROM base x WHERE x.doc_id = d.doc_id AND x.a <= d.a AND x.b >= d.b)
  AND NOT EXISTS (SELECT 1 FROM dense x WHERE x.doc_id = d.doc_id AND x.a <= d.a AND x.b >= d.b AND (x.a < d.a OR x.a = d.a AND x.b < d.b))),
every AS (SELECT *, list_position(['assign', 'access', 'hex', 'entropy'], kind) AS r, kind || ':' || a || ':' || b AS x FROM (SELECT * FROM base UNION ALL SELECT * FROM more)),
per AS (SELECT doc_id, {', '.join(f"count(*) FILTER (WHERE kind = '{k}') AS n_{k}" for k in secrets.KINDS)}, string_agg(x, ',' ORDER BY a, r, b) FILTER (WHERE kind <> 'entropy') AS bs, string_agg(x, ',' ORDER BY a, r, b) AS spans FROM every GROUP BY 1)
SELECT doc_id, {', '.join(f"coalesce(n_{k}, 0) AS n_{k}" for k in secrets.KINDS)}, sha256(coalesce(bs, '')) AS base_sha256, coalesce(spans, '') AS spans FROM t LEFT JOIN per USING (doc_id)
"""


SECRETS = _secrets()
