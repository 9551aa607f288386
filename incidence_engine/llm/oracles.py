"""DuckDB SQL for the queries of this subpackage that SQL can express.

Of the eleven only the secret scan can be: the others need a tokenizer, xxhash64, crc32, a trained network or files.
"""

from __future__ import annotations

from incidence_engine.llm import secrets


def _quoted(pattern: str) -> str:
    return "'" + pattern.replace("'", "''") + "'"


def _spans(kind: str, pattern: str, group: int, keep: str) -> str:
    """(r, kind, rk, start, stop, s) of a pattern's matches, from the lengths of gaps and matches."""
    p, rank = _quoted(pattern), secrets.KINDS.index(kind) if kind in secrets.KINDS else 9
    return f"""
    SELECT r, '{kind}' AS kind, {rank} AS rk, start, start + length(s) AS stop, s FROM (
      SELECT r, s, g, sum(length(gap)) OVER w + coalesce(sum(length(s)) OVER (PARTITION BY r ORDER BY i ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS start
      FROM (SELECT r, unnest(ms) AS s, unnest(gs) AS g, unnest(gaps[1:len(ms)]) AS gap, unnest(range(len(ms))) AS i FROM (
        SELECT r, regexp_extract_all(t, {p}, 0) AS ms, regexp_extract_all(t, {p}, {group}) AS gs, regexp_split_to_array(t, {p}) AS gaps
        FROM d WHERE regexp_matches(t, {p})))
      WINDOW w AS (PARTITION BY r ORDER BY i)) WHERE {keep}"""


def secret_spans() -> str:
    rules, width = secrets.Rules(), secrets.WIDTH
    allowed = (
        f"NOT regexp_matches(s, '[A-Za-z0-9+]{{{rules.least_run}}}') OR regexp_matches(lower(s), {_quoted(rules.placeholders)}) "
        "OR regexp_full_match(s, '[0-9+/_=-]+')"
    )
    bars = {"entropy_hex": rules.hex_bits, "entropy_mixed": rules.mixed_bits, "entropy_single": rules.single_bits}
    ranks = " ".join(f"WHEN '{k}' THEN {secrets.KINDS.index(k)}" for k in bars)
    least = " ".join(f"WHEN '{k}' THEN {v}" for k, v in bars.items())
    return f"""
WITH d AS MATERIALIZED (SELECT row_number() OVER () AS r, doc_id, coalesce(text, '') AS t FROM documents),
base AS MATERIALIZED ({_spans('assign', secrets.ASSIGN, 2, f'length(g) >= {secrets.ASSIGN_LEAST}')}
  UNION ALL {_spans('access', secrets.ACCESS, 0, 'true')}
  UNION ALL {_spans('hex', secrets.HEX, 0, 'true')}),
cand AS MATERIALIZED (SELECT * FROM ({_spans('run', secrets.CANDIDATE, 0, "regexp_matches(s, '[0-9]')")}) c
  WHERE NOT ({allowed}) AND NOT EXISTS (SELECT 1 FROM base b WHERE b.r = c.r AND b.start < c.stop AND c.start < b.stop)),
pieces AS (SELECT r, start, stop, s, o, unnest(string_split(substr(s, o + 1, {width}), '')) AS ch
  FROM (SELECT *, unnest(range(length(s) - {width - 1})) AS o FROM cand)),
bits AS (SELECT r, start, stop, s, o, -sum(n / {width}.0 * log2(n / {width}.0)) AS h
  FROM (SELECT r, start, stop, s, o, ch, count(*) AS n FROM pieces GROUP BY ALL) GROUP BY ALL),
best AS (SELECT r, start, stop, max(h) AS h, CASE WHEN regexp_full_match(s, '[0-9a-f]+|[0-9A-F]+') THEN 'entropy_hex'
  WHEN regexp_matches(s, '[a-z]') AND regexp_matches(s, '[A-Z]') THEN 'entropy_mixed' ELSE 'entropy_single' END AS kind FROM bits GROUP BY r, start, stop, s),
every AS (SELECT r, kind, rk, start, stop FROM base
  UNION ALL SELECT r, kind, CASE kind {ranks} END, start, stop FROM best WHERE h >= CASE kind {least} END),
told AS (SELECT r, count(*) FILTER (rk = 0) AS n_assign, count(*) FILTER (rk = 1) AS n_access, count(*) FILTER (rk = 2) AS n_hex,
  string_agg(concat_ws(':', kind, start::BIGINT, stop::BIGINT), ',' ORDER BY start, rk) FILTER (rk < 3) AS b,
  string_agg(concat_ws(':', kind, start::BIGINT, stop::BIGINT), ',' ORDER BY start, rk) AS spans FROM every GROUP BY r)
SELECT doc_id, coalesce(n_assign, 0) AS n_assign, coalesce(n_access, 0) AS n_access, coalesce(n_hex, 0) AS n_hex,
  sha256(coalesce(b, '')) AS base_sha256, coalesce(spans, '') AS spans FROM d LEFT JOIN told USING (r)"""
