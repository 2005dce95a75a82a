"""DuckDB SQL for the queries of this subpackage that SQL can express."""

from __future__ import annotations

from . import decontaminate, quality, repeats

_WORD = r"'[^\x20\x09-\x0D]+'"
_ITEM_WORD = r"'[^\x00-\x2F\x3A-\x60\x7B-\x7F]+'"
_FOLD = "translate({0}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

OP6 = f"""
WITH d AS (SELECT row_number() OVER () AS rid, doc_id, coalesce(text, '') AS t, coalesce('=' || source, '') AS host FROM documents),
w AS (SELECT rid, regexp_extract_all(t, {_WORD}) AS ws, list_filter(string_split(t, chr(10)), lambda l: regexp_matches(l, {_WORD})) AS ls, length(t) - length(translate(t, '{quality.SYMBOLS}', '')) AS n_symbols FROM d),
win AS (SELECT rid, i, list_slice(ws, i, i + {quality.WINDOW - 1}) AS g FROM (SELECT rid, ws, unnest(range(1, len(ws) - {quality.WINDOW - 2})) AS i FROM w)),
rep AS (SELECT rid, i FROM (SELECT rid, i, count(*) OVER (PARTITION BY rid, g) AS n FROM win) WHERE n > 1),
cov AS (SELECT rid, sum(least({quality.WINDOW}, coalesce(nxt - i, {quality.WINDOW}))) AS n FROM (SELECT rid, i, lead(i) OVER (PARTITION BY rid ORDER BY i) AS nxt FROM rep) GROUP BY rid),
base AS (SELECT w.rid, len(ws) AS n_words, coalesce(list_sum(list_transform(ws, lambda x: length(x))), 0) AS word_chars, n_symbols, len(ls) - len(list_distinct(ls)) AS n_dup_lines, coalesce(cov.n, 0) AS n_repeat_words FROM w LEFT JOIN cov USING (rid)),
texts AS (SELECT DISTINCT host, t FROM d WHERE regexp_matches(t, {_WORD})),
lines AS (SELECT host, t, lower(array_to_string(ws, ' ')) AS h, len(ws) AS n FROM (SELECT host, t, regexp_extract_all(l, {_WORD}) AS ws FROM (SELECT host, t, unnest(string_split(t, chr(10))) AS l FROM texts)) WHERE len(ws) > 0),
often AS (SELECT host, h FROM (SELECT host, h, count(DISTINCT t) AS n FROM lines GROUP BY ALL) JOIN (SELECT host, count(*) AS docs FROM texts GROUP BY host) USING (host) WHERE n > {quality.LINE_DOCS} AND n > docs * CAST({quality.LINE_SHARE} AS DOUBLE)),
gone AS (SELECT host, t, sum(n) AS g FROM lines JOIN often USING (host, h) GROUP BY ALL),
j AS (SELECT d.doc_id, b.*, b.n_words < {quality.LEAST_WORDS} OR 100 * b.n_repeat_words > {quality.MOST_REPEATED} * b.n_words AS base_failed, g, b.n_words - coalesce(g, 0) AS n_words_left FROM d JOIN base b USING (rid) LEFT JOIN gone USING (host, t))
SELECT doc_id, CAST(n_words AS BIGINT) AS n_words, CAST(word_chars AS BIGINT) AS word_chars, CAST(n_symbols AS BIGINT) AS n_symbols, CAST(n_dup_lines AS BIGINT) AS n_dup_lines, CAST(n_repeat_words AS BIGINT) AS n_repeat_words, base_failed,
NOT base_failed AND NOT (g IS NOT NULL AND (n_words_left < {quality.LEFT_WORDS} OR n_words_left < n_words * CAST({quality.LEFT_SHARE} AS DOUBLE))) AS kept, CAST(n_words_left AS BIGINT) AS n_words_left FROM j
"""

_W = decontaminate.WINDOW
OP10 = f"""
WITH it AS (SELECT coalesce(CAST(item_id AS VARCHAR), '') AS item, regexp_extract_all({_FOLD.format("text")}, {_ITEM_WORD}) AS ws FROM benchmark WHERE text IS NOT NULL),
win AS (SELECT DISTINCT item, least(len(ws), {_W}) AS size, array_to_string(list_slice(ws, i, i + {_W - 1}), ' ') AS g FROM (SELECT item, ws, unnest(range(1, greatest(len(ws) - {_W}, 0) + 2)) AS i FROM it WHERE len(ws) > 0)),
sizes AS (SELECT DISTINCT size FROM win),
dw AS (SELECT row_number() OVER () AS rid, doc_id, coalesce(regexp_extract_all({_FOLD.format("text")}, {_ITEM_WORD}), []) AS ws FROM documents),
grams AS (SELECT rid, size, i, array_to_string(list_slice(ws, i, i + size - 1), ' ') AS g FROM (SELECT rid, ws, size, unnest(range(1, len(ws) - size + 2)) AS i FROM dw, sizes)),
hit AS MATERIALIZED (SELECT rid, i, size, item FROM grams JOIN win USING (size, g)),
cover AS (SELECT rid, count(DISTINCT p) AS n_hit FROM (SELECT rid, unnest(range(i, i + size)) AS p FROM (SELECT DISTINCT rid, i, size FROM hit)) GROUP BY rid),
named AS (SELECT rid, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS items FROM (SELECT DISTINCT rid, item FROM hit) GROUP BY rid)
SELECT doc_id, CAST(len(ws) AS BIGINT) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(items, '')) AS items_sha256,
coalesce(n_hit, 0) > 0 AND {decontaminate.ONE_IN} * coalesce(n_hit, 0) >= len(ws) AS contaminated FROM dw LEFT JOIN cover USING (rid) LEFT JOIN named USING (rid)
"""

_L = repeats.LENGTH
OP2 = f"""
WITH d AS (SELECT row_number() OVER () AS rid, doc_id, coalesce(doc_id, {repeats.LAST}) AS did, hex(encode(coalesce(text, ''))) AS h FROM documents),
win AS (SELECT rid, did, i, substr(h, 2 * i + 1, {2 * _L}) AS g FROM (SELECT rid, did, h, unnest(range(0, length(h) // 2 - {_L - 1})) AS i FROM d)),
low AS (SELECT g, min(did) AS m FROM win GROUP BY g),
lost AS (SELECT rid, i FROM win JOIN low USING (g) WHERE m < did),
marked AS (SELECT rid, i, CASE WHEN i <= lag(i) OVER (PARTITION BY rid ORDER BY i) + {_L} THEN 0 ELSE 1 END AS f FROM lost),
runs AS (SELECT rid, min(i) AS s, max(i) + {_L} AS e FROM (SELECT rid, i, sum(f) OVER (PARTITION BY rid ORDER BY i) AS r FROM marked) GROUP BY rid, r),
per AS (SELECT rid, sum(e - s) AS gone, count(*) AS n, list_prepend(0, list(e ORDER BY s)) AS froms, list(s ORDER BY s) AS tos FROM runs GROUP BY rid),
pieces AS (SELECT rid, h, unnest(froms) AS a, unnest(list_append(tos, length(h) // 2)) AS z, generate_subscripts(froms, 1) AS k FROM d JOIN per USING (rid)),
kept AS (SELECT rid, string_agg(substr(h, 2 * a + 1, 2 * (z - a)), '' ORDER BY k) AS h FROM pieces GROUP BY rid)
SELECT doc_id, length(d.h) // 2 AS n_bytes, CAST(coalesce(gone, 0) AS BIGINT) AS n_removed, coalesce(n, 0) AS n_spans, sha256(unhex(coalesce(kept.h, d.h))) AS kept_sha256
FROM d LEFT JOIN per USING (rid) LEFT JOIN kept USING (rid)
"""

SQL = {"op2_repeats": OP2, "op6_quality": OP6, "op10_decontamination": OP10}
