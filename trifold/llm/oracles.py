"""DuckDB SQL of the native operators' queries."""

from __future__ import annotations

from .decontam import MASKS, SHARE, WINDOW
from .secrets import BASE_RULES, RULES, Rule


def _quoted(s: str) -> str:
    return "'" + s.replace("'", "''") + "'"


def _rule_sql(n: int, r: Rule) -> str:
    """Spans of one rule: places follow from the lengths of gaps and matches."""
    p = _quoted(r.pattern)
    own = f"SELECT doc_id, row, regexp_extract_all(t, {p}, 0) AS m, regexp_extract_all(t, {p}, {r.group}) AS own, string_split_regex(t, {p}) AS g FROM d WHERE regexp_matches(t, {p})"
    place = "list_sum(list_transform(g[1:k], lambda x: length(x))) + coalesce(list_sum(list_transform(m[1:k - 1], lambda x: length(x))), 0)"
    return f"SELECT doc_id, row, {n} AS n, '{r.kind}' AS kind, CAST({place} AS BIGINT) AS s, length(m[k]) AS l FROM (SELECT *, unnest(generate_series(1, len(m))) AS k FROM ({own})) WHERE length(own[k]) >= {r.least}"


def secret_scan_sql() -> str:
    spans = " UNION ALL ".join(_rule_sql(n, r) for n, r in enumerate(RULES))
    text = "kind || ':' || s || ':' || (s + l)"
    counts = ", ".join(f"count(*) FILTER (kind = '{r.kind}') AS n_{r.kind}" for r in BASE_RULES)
    return f"""WITH d AS (SELECT doc_id, row_number() OVER () AS row, coalesce(text, '') AS t FROM documents), f AS ({spans})
    SELECT d.doc_id, {counts},
        sha256(coalesce(string_agg({text}, ',' ORDER BY s, n) FILTER (n < {len(BASE_RULES)}), '')) AS base_sha256,
        coalesce(string_agg({text}, ',' ORDER BY s, n) FILTER (kind IS NOT NULL), '') AS spans
    FROM d LEFT JOIN f ON d.row = f.row GROUP BY d.doc_id, d.row"""


def decontamination_sql() -> str:
    """Seeds are compared by their words instead of hashes; windows are counted one by one."""
    words = r"list_filter(string_split_regex(lower(coalesce(text, '')), '[^\p{L}\p{N}]+'), lambda w: w <> '')"

    def seeds(table: str) -> str:
        parts = []
        for n, mask in enumerate(MASKS):
            key = " || chr(1) || ".join(f"w[pos + {k + 1}]" for k, c in enumerate(mask) if c == "1")
            parts.append(f"SELECT id, pos, {n} AS mask, {key} AS seed FROM (SELECT id, w, unnest(generate_series(0, len(w) - {len(mask)})) AS pos FROM {table} WHERE len(w) >= {len(mask)})")
        return " UNION ALL ".join(parts)

    return f"""WITH a AS (SELECT doc_id AS id, {words} AS w FROM documents), b AS (SELECT item_id AS id, {words} AS w FROM benchmark),
    p AS (SELECT DISTINCT x.id AS doc_id, y.id AS item_id, x.pos - y.pos AS g FROM ({seeds('a')}) x JOIN ({seeds('b')}) y USING (mask, seed)),
    e AS (SELECT p.doc_id, p.item_id, p.g, least({WINDOW}, len(b.w)) AS size, len(b.w) AS l,
        list_transform(generate_series(0, len(b.w) - 1), lambda k: CASE WHEN p.g + k >= 0 AND a.w[p.g + k + 1] = b.w[k + 1] THEN 1 ELSE 0 END) AS q
        FROM p JOIN a ON p.doc_id = a.id JOIN b ON p.item_id = b.id),
    v AS (SELECT doc_id, item_id, g, size, s, list_sum(q[s + 1:s + size]) AS equal FROM (SELECT *, unnest(generate_series(0, l - size)) AS s FROM e)),
    r AS (SELECT *, row_number() OVER (PARTITION BY doc_id, item_id ORDER BY equal DESC, size DESC, s + g, s) AS n FROM v WHERE equal >= size * {SHARE})
    SELECT doc_id, item_id, CAST(s + g AS BIGINT) AS doc_at, CAST(s AS BIGINT) AS item_at, CAST(size AS BIGINT) AS size, CAST(equal AS BIGINT) AS equal FROM r WHERE n = 1"""
