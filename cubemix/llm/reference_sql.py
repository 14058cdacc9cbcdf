"""DuckDB SQL for the rows of those operators that SQL can express."""

from __future__ import annotations

from cubemix.llm import secrets as S


def _quoted(text: str) -> str:
    return "'" + text.replace("'", "''") + "'"


def _hits(name: str, pattern: str) -> str:
    """name(doc_id, s, hit): matches with their first code point, from the gaps and the matches before."""
    p = _quoted(pattern)
    return (
        f"{name}_x AS (SELECT doc_id, regexp_extract_all(t, {p}) AS hits, string_split_regex(t, {p}) AS gaps FROM d "
        f"WHERE regexp_matches(t, {p})), "
        f"{name} AS (SELECT doc_id, hits[i] AS hit, (list_sum(list_transform(gaps[1:i], lambda g: length(g))) + "
        "coalesce(list_sum(list_transform(hits[1:i - 1], lambda h: length(h))), 0))::BIGINT AS s "
        f"FROM (SELECT *, unnest(range(1, len(hits) + 1)) AS i FROM {name}_x))"
    )


def secrets_sql() -> str:
    runs = S.CLASSES[1].run
    allow = " OR ".join(f"regexp_matches(hit, {_quoted(p)})" for p in S.ALLOW)
    clog = "[" + ", ".join(map(str, S.CLOG)) + "]"
    w = S.WINDOW
    kept = {"entropy_hex": "solid WHERE regexp_full_match(hit, '[0-9A-F]{20,}') AND", "entropy_base64": "runs WHERE"}
    ends = {"entropy_hex": "s + length(hit)", "entropy_base64": f"s + max(i) + {w}"}
    windows, parts = [], []
    for kind, cls in enumerate(S.CLASSES, 3):
        windows.append(
            f"windows{kind} AS (SELECT doc_id, s, hit, i, list_sum(list_transform(map_values(list_aggregate(string_split(substr(hit, i + 1, {w}), ''), 'histogram')), "
            f"lambda c: {clog}[(c + 1)::BIGINT])) AS total FROM (SELECT *, unnest(range(0, length(hit) - {w - 1})) AS i FROM {kept[cls.kind]} NOT ({allow}))), "
        )
        parts.append(f"SELECT doc_id, s + min(i) AS s, {kind} AS kind, {ends[cls.kind]} AS e FROM windows{kind} WHERE total <= {cls.sum_limit} GROUP BY doc_id, windows{kind}.s, hit")
    entropy = "".join(windows)
    names = "[" + ", ".join(f"'{k}'" for k in S.KINDS) + "]"
    shown = f"string_agg({names}[kind + 1] || ':' || s || ':' || e, ',' ORDER BY s, kind, e)"
    return (
        "WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents), "
        + ", ".join([_hits("assign", S.ASSIGN), _hits("access", S.ACCESS), _hits("hex", S.HEX), _hits("runs", runs), _hits("solid", "[A-Za-z0-9]{20,}")])
        + ", base AS (SELECT doc_id, s, 0 AS kind, s + length(hit) AS e FROM assign "
        f"WHERE length(regexp_extract(hit, {_quoted(S.ASSIGN)}, 2)) >= {S.ASSIGN_VALUE} "
        "UNION ALL SELECT doc_id, s, 1, s + length(hit) FROM access UNION ALL SELECT doc_id, s, 2, s + length(hit) FROM hex), "
        + entropy
        + f"extra AS ({' UNION ALL '.join(parts)}), "
        "fresh AS (SELECT x.* FROM extra x WHERE NOT EXISTS (SELECT 1 FROM base b WHERE b.doc_id = x.doc_id AND b.s <= x.s AND x.e <= b.e)), "
        f"b AS (SELECT doc_id, count(*) FILTER (kind = 0) AS a, count(*) FILTER (kind = 1) AS k, count(*) FILTER (kind = 2) AS h, {shown} AS t FROM base GROUP BY 1), "
        f"f AS (SELECT doc_id, {shown} AS t FROM (SELECT * FROM base UNION ALL SELECT * FROM fresh) GROUP BY 1) "
        "SELECT d.doc_id, coalesce(a, 0)::BIGINT AS n_assign, coalesce(k, 0)::BIGINT AS n_access, coalesce(h, 0)::BIGINT AS n_hex, "
        "sha256(coalesce(b.t, '')) AS base_sha256, coalesce(f.t, '') AS spans FROM d LEFT JOIN b USING (doc_id) LEFT JOIN f USING (doc_id)"
    )


NEAR_DUP_SQL = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ',
    'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM documents
), s AS (
  SELECT doc_id, CASE WHEN len(w) >= 5 THEN list_distinct(list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' ')))
    WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END AS s FROM w
), n AS (SELECT doc_id, len(s)::BIGINT AS n FROM s), u AS (SELECT doc_id, unnest(s) AS x FROM s),
p AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM u a JOIN u b ON a.x = b.x AND a.doc_id < b.doc_id GROUP BY 1, 2),
l AS (SELECT a, b FROM p JOIN n na ON na.doc_id = a JOIN n nb ON nb.doc_id = b WHERE 100 * c >= 85 * (na.n + nb.n - c)),
e AS (SELECT a, b FROM l UNION SELECT b, a FROM l),
r AS (SELECT doc_id, doc_id AS other FROM n UNION SELECT r.doc_id, e.b FROM r JOIN e ON e.a = r.other)
SELECT r.doc_id, any_value(n) AS n_shingles, min(other) AS component_id, r.doc_id = min(other) AS kept
FROM r JOIN n ON n.doc_id = r.doc_id GROUP BY r.doc_id
"""
