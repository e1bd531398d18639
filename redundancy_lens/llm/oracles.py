"""DuckDB SQL of those queries that SQL can express over whole tables."""

from __future__ import annotations

_STRIP = "trim({}, chr(32) || chr(9) || chr(10) || chr(11) || chr(12) || chr(13))"
_LOWER = "translate({}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

LINE_DEDUP = f"""
WITH lines AS (
  SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line,
         unnest(range(len(string_split(coalesce(text, ''), chr(10))))) AS pos
  FROM documents),
keyed AS (SELECT *, {_LOWER.format(_STRIP.format('line'))} AS k FROM lines),
heavy AS (
  SELECT k, max(doc_id) AS owner FROM keyed WHERE length(k) >= 40
  GROUP BY k HAVING count(DISTINCT doc_id) >= 5),
marked AS (
  SELECT keyed.*, heavy.k IS NOT NULL AND owner IS DISTINCT FROM doc_id AS gone
  FROM keyed LEFT JOIN heavy ON keyed.k = heavy.k)
SELECT doc_id, CAST(count(*) AS BIGINT) AS n_lines, CAST(count(*) FILTER (WHERE gone) AS BIGINT) AS n_dropped,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (WHERE NOT gone), '')) AS kept_sha256
FROM marked GROUP BY doc_id
"""

ORACLES = {"op6_line_dedup": LINE_DEDUP}
