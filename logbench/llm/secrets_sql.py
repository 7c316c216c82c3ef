"""DuckDB SQL for the secret scan: entropy of every window is computed anew, not incrementally."""

from __future__ import annotations

from logbench.llm import secrets as s


def quote(text: str) -> str:
    return "'" + text.replace("'", "''") + "'"


def oracle() -> str:
    kinds = (("assign", s.ASSIGN), ("access", s.ACCESS), ("hex", s.HEX), ("entropy", s.TOKEN))
    found = " UNION ALL ".join(
        f"SELECT doc_id, {rank} AS rank, {quote(kind)} AS kind, regexp_extract_all(t, {quote(pattern)}) AS m, string_split_regex(t, {quote(pattern)}) AS p FROM texts WHERE regexp_matches(t, {quote(pattern)})"
        for rank, (kind, pattern) in enumerate(kinds)
    )
    allowed = " AND ".join(f"NOT regexp_matches(m, {quote(p)})" for p in s.ALLOWED)
    limit = f"CASE WHEN regexp_matches(m, '^[0-9a-fA-F]+$') THEN {s.LIMITS['hex']} WHEN regexp_matches(m, '^[A-Za-z0-9]+$') THEN {s.LIMITS['alnum']} ELSE {s.LIMITS['signs']} END"
    return f"""
WITH texts AS (SELECT doc_id, coalesce(text, '') AS t FROM documents),
found AS ({found}),
numbered AS (SELECT doc_id, rank, kind, m, p, unnest(range(1, len(m) + 1)) AS i FROM found),
spans AS (
  SELECT doc_id, rank, kind, m[i] AS m,
    list_sum(list_transform(p[1:i], lambda x: length(x))) + coalesce(list_sum(list_transform(m[1:i-1], lambda x: length(x))), 0) AS s
  FROM numbered),
placed AS (SELECT doc_id, rank, kind, m, s::BIGINT AS s, (s + length(m))::BIGINT AS e FROM spans),
base AS (
  SELECT * FROM placed WHERE rank = 2 AND length(m) >= {s.MIN_HEX} OR rank = 1 AND length(m) >= {s.MIN_ACCESS}
    OR rank = 0 AND length(regexp_extract(m, {quote(s.ASSIGN)}, 2)) >= {s.MIN_ASSIGN}),
tokens AS (
  SELECT *, {limit} AS least FROM placed c WHERE rank = 3 AND {allowed}
    AND NOT EXISTS (SELECT 1 FROM base b WHERE b.doc_id = c.doc_id AND b.s <= c.s AND b.e >= c.e)),
windows AS (SELECT doc_id, m, s, least, string_split(m, '') AS chars, unnest(range(0, length(m) - {s.WINDOW} + 1)) AS k FROM tokens),
hot AS (SELECT doc_id, m, s, min(k) AS k1, max(k) AS k2 FROM windows WHERE list_aggregate(chars[k+1:k+{s.WINDOW}], 'entropy') >= least GROUP BY ALL),
everything AS (
  SELECT doc_id, rank, kind, s, e FROM base
  UNION ALL SELECT doc_id, 3, 'entropy', s + k1, s + k2 + {s.WINDOW} FROM hot)
SELECT t.doc_id,
  count(*) FILTER (WHERE x.rank = 0) AS n_assign, count(*) FILTER (WHERE x.rank = 1) AS n_access, count(*) FILTER (WHERE x.rank = 2) AS n_hex,
  sha256(coalesce(string_agg(x.kind || ':' || x.s || ':' || x.e, ',' ORDER BY x.s, x.rank) FILTER (WHERE x.rank < 3), '')) AS base_sha256,
  coalesce(string_agg(x.kind || ':' || x.s || ':' || x.e, ',' ORDER BY x.s, x.rank), '') AS spans
FROM documents t LEFT JOIN everything x ON x.doc_id = t.doc_id
GROUP BY t.doc_id
"""
