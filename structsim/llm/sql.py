"""DuckDB SQL for the queries of this subpackage that SQL can express over whole tables."""

_WORDS = r"len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))"
_LINE_WORDS = r"list_distinct(regexp_extract_all(translate(line, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+'))"

OP1 = f"""
WITH d AS (SELECT doc_id, source, CAST({_WORDS} AS BIGINT) AS size FROM documents),
s AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size, CAST(sum(size * (size * 1024 // (size + 256))) AS BIGINT) AS leaning FROM d GROUP BY source),
w AS (SELECT *, CAST((row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1 AS DOUBLE) AS weight FROM s),
f AS (SELECT *, source_size * CAST(3 AS DOUBLE) AS most, source_size * CAST(3 AS DOUBLE) / weight AS full_at FROM w),
l AS (SELECT *, (sum(source_size) OVER () - coalesce(sum(most) OVER (ORDER BY full_at, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))
      / sum(weight) OVER (ORDER BY full_at, source NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS level_here FROM f),
m AS (SELECT arg_min(level_here, full_at) FILTER (WHERE level_here <= full_at) AS level FROM l),
t AS (SELECT source, source_size, leaning, CASE WHEN full_at <= level THEN most ELSE least(most, weight * level) END AS target FROM l, m),
r AS (SELECT *, CASE WHEN source_size > 0 THEN floor(target / source_size) ELSE 0 END AS certain, CASE WHEN source_size > 0 THEN target / source_size ELSE 0 END AS ratio FROM t),
u AS (SELECT d.doc_id, d.size, r.*, ratio - certain AS mean, target - certain * source_size AS rest, CASE WHEN source_size > 0 THEN leaning / source_size ELSE 0 END AS average,
      (CAST('0x' || substr(md5('17:' || CAST(doc_id AS VARCHAR) || ':' || CAST(size AS VARCHAR)), 1, 13) AS BIGINT) + 0.5) / 4503599627370496.0 AS x
      FROM d JOIN r ON d.source IS NOT DISTINCT FROM r.source),
o AS (SELECT *, mean * (1.0::DOUBLE + (1.0::DOUBLE - mean) * ((size * 1024 // (size + 256)) - average) / 1024.0::DOUBLE) AS odds FROM u),
k AS (SELECT *, CASE WHEN mean > 0 THEN x / (1.0::DOUBLE - x) / (odds / (1.0::DOUBLE - odds)) END AS place FROM o),
c AS (SELECT *, coalesce(sum(size) OVER (PARTITION BY source ORDER BY floor(place / (place + 1.0::DOUBLE) * 4096), place, CAST(doc_id AS VARCHAR), size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS used FROM k)
SELECT doc_id, size, source_size, target, CAST(size * (certain + CASE WHEN mean > 0 AND used + size / 2.0 <= rest THEN 1 ELSE 0 END) AS BIGINT) AS taken FROM c
"""

ORACLES = {"op1_mix_sources": OP1}
