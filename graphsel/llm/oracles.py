"""DuckDB SQL for the training-data queries that SQL can express."""

from __future__ import annotations

OP4 = r"""
WITH d AS (
  SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS BIGINT) AS size,
    CASE WHEN length(text) > 0 THEN greatest(0.05, 1 - CAST(len(regexp_extract_all(text, '[^\p{L}\s]')) AS DOUBLE) / length(text)) ELSE 0.05 END AS quality,
    (CAST(CAST('0x' || substr(md5('mix:' || doc_id), 1, 13) AS BIGINT) AS DOUBLE) + 1) / 4503599627370496.0 AS u
  FROM documents),
s AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM d GROUP BY source),
w AS (SELECT *, CASE (row_number() OVER (ORDER BY source ASC NULLS LAST) - 1) % 3 WHEN 0 THEN 3.0::DOUBLE WHEN 1 THEN 1.0::DOUBLE ELSE 2.0::DOUBLE END AS weight, source_size * 2.0::DOUBLE AS most FROM s),
f AS (SELECT *, (sum(source_size) OVER () * 1.5::DOUBLE - coalesce(sum(most) OVER (ORDER BY most / weight, source ASC NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))
    / (sum(weight) OVER () - coalesce(sum(weight) OVER (ORDER BY most / weight, source ASC NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)) AS level FROM w),
g AS (SELECT source, source_size, least(most, coalesce((SELECT min_by(level, most / weight) FROM f WHERE level * weight <= most) * weight, most)) AS target FROM f),
r AS (SELECT d.*, g.source_size, g.target, CASE WHEN g.source_size > 0 THEN CAST(floor(g.target / g.source_size) AS BIGINT) ELSE 0 END AS epochs FROM d JOIN g ON d.source IS NOT DISTINCT FROM g.source),
p AS (SELECT *, sum(size) OVER (PARTITION BY source ORDER BY -ln(u) / quality, doc_id) - size / 2.0 <= target - epochs * source_size AS picked FROM r)
SELECT doc_id, size, source_size, target, CAST((epochs + CASE WHEN picked THEN 1 ELSE 0 END) * size AS BIGINT) AS taken FROM p
"""

OP5 = r"""
WITH p AS (SELECT doc_id, string_split(regexp_replace(coalesce(text, ''), '(\n|[.!?,;:][ \t])', '\1' || chr(1), 'g'), chr(1)) AS u FROM documents),
e AS (SELECT doc_id, unnest(u) AS piece, unnest(range(len(u))) AS k FROM p),
f AS (SELECT doc_id, k, piece, CAST(sum(length(piece)) OVER (PARTITION BY doc_id ORDER BY k) AS BIGINT) AS end_char, trim(regexp_replace(lower(piece), '[^\p{L}\p{N}]+', ' ', 'g')) AS n FROM e),
g AS (SELECT *, CAST(row_number() OVER (PARTITION BY doc_id ORDER BY k) - 1 AS INTEGER) AS place, CAST(len(string_split(n, ' ')) AS BIGINT) AS words FROM f WHERE n <> ''),
h AS (SELECT *, CAST(count(*) OVER (PARTITION BY n) AS BIGINT) AS copies, first_value(doc_id) OVER (PARTITION BY n ORDER BY doc_id, place) AS kept_doc_id, first_value(place) OVER (PARTITION BY n ORDER BY doc_id, place) AS kept_place FROM g),
l AS (SELECT *, place - row_number() OVER (PARTITION BY doc_id ORDER BY place) AS run FROM h WHERE copies > 1 AND NOT (doc_id = kept_doc_id AND place = kept_place)),
r AS (SELECT *, sum(words) OVER (PARTITION BY doc_id, run) AS passage FROM l)
SELECT doc_id, place, CAST(end_char - length(piece) AS BIGINT) AS start_char, end_char, words, copies, kept_doc_id, kept_place FROM r WHERE passage >= 40
"""
