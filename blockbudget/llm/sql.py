"""DuckDB twins of the queries that SQL can express over whole tables."""

from __future__ import annotations

ORACLES: dict[str, str] = {
    "op5_line_spread": r"""
WITH lines AS (
  SELECT doc_id, source, unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1) AS pos
  FROM documents
), boilerplate AS (
  SELECT line, min(doc_id) AS first FROM lines WHERE trim(line, ' ') <> ''
  GROUP BY line HAVING count(DISTINCT coalesce(source, '')) >= CASE WHEN length(trim(line, ' ')) >= 25 THEN 3 ELSE 5 END
), marked AS (
  SELECT l.doc_id, l.line, l.pos, b.line IS NOT NULL AND b.first <> l.doc_id AS gone
  FROM lines l LEFT JOIN boilerplate b ON l.line = b.line
)
SELECT doc_id, count(*)::INTEGER AS n_lines, count(*) FILTER (gone)::INTEGER AS n_removed,
  coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (NOT gone), '') AS text
FROM marked GROUP BY doc_id
""",
}
