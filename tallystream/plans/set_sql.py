"""SQL of the itemset miners at every length, by recursion over the occurrences in baskets.

A view ``baskets(seq, items)`` is read. Each step joins occurrences of kept sets of one basket that
differ in their last item, as any level-wise search does; nothing bounds the length. Sets are written
as their items side by side, kept apart by a sign that no item holds.
"""

from __future__ import annotations

from ..functions import bounds as b
from ..operators.lossy_items import width

SIGN = "chr(30)"
N = "(SELECT count(*) FROM baskets)"


def _least(s: float) -> str:
    return b.min_count_sql(N, s)


def segments(size: int, s: float, delta: float) -> tuple[str, str]:
    """Number of an arrival's segment, a short last one added to the one before, and its floor."""
    full = f"greatest({N} // {size}, 1)"
    length = f"(CASE WHEN seg = {full} - 1 THEN {N} - {size} * ({full} - 1) ELSE {size} END)"
    return f"least((seq - 1) // {size}, {full} - 1)", b.floor_sql(length, s, delta)


def grown(name: str, seg: str, floor: str, source: str = "baskets", only: str | None = None) -> str:
    """CTEs: ``name`` (seg, itemset, k, cnt) of the sets that reach the floor in their segment, and,
    with ``only``, are in that table as well. To be used under WITH RECURSIVE."""
    within = f" AND key IN (SELECT itemset FROM {only})" if only else ""
    return f"""{name}_occ AS (
      SELECT 1 AS k, seg, seq, '' AS prefix, item AS last, item AS key FROM (
        SELECT *, count(*) OVER (PARTITION BY seg, item) AS cnt, {floor} AS least FROM (SELECT {seg} AS seg, seq, unnest(items) AS item FROM {source})) AS f
        WHERE cnt >= least{within.replace("key IN", "item IN")}
      UNION ALL
      SELECT k, seg, seq, prefix, last, key FROM (
        SELECT *, count(*) OVER (PARTITION BY seg, key) AS cnt, {floor} AS least FROM (
          SELECT x.k + 1 AS k, x.seg, x.seq, x.key AS prefix, y.last, x.key || {SIGN} || y.last AS key
          FROM {name}_occ x JOIN {name}_occ y ON x.seg = y.seg AND x.seq = y.seq AND x.prefix = y.prefix AND x.last < y.last)) AS f
        WHERE cnt >= least{within}),
    {name} AS MATERIALIZED (SELECT seg, key AS itemset, k, count(*) AS cnt FROM {name}_occ GROUP BY ALL)"""


def shown(found: str) -> str:
    return f"SELECT replace(itemset, {SIGN}, '|') AS itemset, CAST(k AS INTEGER) AS k, CAST(cnt AS BIGINT) AS cnt FROM {found}"


def exact(s: float, name: str = "truth") -> str:
    return f"{grown(f'{name}_all', '0', _least(s))}, {name} AS (SELECT itemset, k, cnt FROM {name}_all)"


def merged(s: float, size: int, delta: float, name: str = "found") -> str:
    """Segments mined by themselves and added up."""
    seg, floor = segments(size, s, delta)
    return f"""{grown("pools", seg, floor)},
    {name} AS (SELECT itemset, k, sum(cnt) AS cnt FROM pools GROUP BY ALL HAVING sum(cnt) >= {_least(s)})"""


def _end(seg: str, size: int) -> str:
    return f"CASE WHEN {seg} >= greatest({N} // {size}, 1) - 1 THEN {N} ELSE ({seg} + 1) * {size} END"


def eager(s: float, size: int, delta: float) -> str:
    """Every set pruned after every segment."""
    seg, floor = segments(size, s, delta)
    at = b.floor_sql(_end("seg", size), s, delta)
    return f"""{grown("pools", seg, floor)},
    dense AS (SELECT itemset, k, seg, coalesce(cnt, 0) AS cnt FROM (SELECT DISTINCT itemset, k FROM pools) CROSS JOIN (SELECT unnest(range(greatest({N} // {size}, 1))) AS seg) LEFT JOIN pools USING (itemset, k, seg)),
    folded AS (SELECT itemset, k, list_reduce(list_prepend({{'c': CAST(0 AS BIGINT), 'least': CAST(0 AS BIGINT)}}, list({{'c': CAST(cnt AS BIGINT), 'least': {at}}} ORDER BY seg)),
      lambda a, x: {{'c': CASE WHEN a.c + x.c < x.least THEN 0 ELSE a.c + x.c END, 'least': x.least}}).c AS cnt FROM dense GROUP BY itemset, k),
    found AS (SELECT itemset, k, cnt FROM folded WHERE cnt >= {_least(s)})"""


def in_turn(s: float, size: int, delta: float, most: float | None = None, reserve: int | None = None) -> str:
    """One segment after another; a full pool is pruned, or the most frequent are kept in reserve."""
    seg, floor = segments(size, s, delta)
    at = b.floor_sql(_end("g", size), s, delta)
    prune = f"size > {most!r} AND cnt < {at}" if most is not None else "FALSE"
    kept = f"QUALIFY row_number() OVER (ORDER BY itemset = '' DESC, cnt DESC, k, itemset) <= {reserve + 1}" if reserve is not None else ""
    return f"""{grown("pools", seg, floor)},
    fold AS (
      SELECT CAST(-1 AS BIGINT) AS g, '' AS itemset, 0 AS k, CAST(0 AS HUGEINT) AS cnt
      UNION ALL
      SELECT g, itemset, k, cnt FROM (
        SELECT g, itemset, k, cnt, count(*) OVER () - 1 AS size FROM (
          SELECT max(g) OVER () AS g, itemset, k, cnt FROM (
            SELECT max(g) AS g, itemset, k, CAST(sum(cnt) AS HUGEINT) AS cnt FROM (
              SELECT g + 1 AS g, itemset, k, cnt FROM fold
              UNION ALL SELECT -1, p.itemset, p.k, p.cnt FROM pools p JOIN (SELECT max(g) AS g FROM fold) l ON p.seg = l.g + 1)
            GROUP BY itemset, k)))
      WHERE g < greatest({N} // {size}, 1) AND (itemset = '' OR NOT ({prune})) {kept}),
    found AS (SELECT itemset, k, cnt FROM fold WHERE itemset <> '' AND g = (SELECT max(g) FROM fold) AND cnt >= {_least(s)})"""


def batches(s: float, eps: float, buffer: int, least: str | None = None) -> str:
    """Lossy counting over sets, a buffer at a time: what is kept, buffer after buffer."""
    w = width(eps)
    beta = max(2, buffer // w)
    size = beta * w
    seg = f"(seq - 1) // {size}"
    least = least or f"CAST(ceil(CAST({N} AS DOUBLE) * CAST({s - eps!r} AS DOUBLE) - CAST({b.HAIR!r} AS DOUBLE)) AS BIGINT)"
    return f"""{grown("entering", seg, str(beta))}, named AS MATERIALIZED (SELECT DISTINCT itemset FROM entering),
    {grown("seen", seg, "1", only="named")},
    places AS (SELECT itemset, k, b FROM (SELECT DISTINCT itemset, k FROM seen) CROSS JOIN (SELECT unnest(range(({N} - 1) // {size} + 1)) AS b)),
    dense AS (SELECT p.itemset, p.k, p.b, coalesce(seen.cnt, 0) AS cnt FROM places p LEFT JOIN seen ON p.itemset = seen.itemset AND p.k = seen.k AND p.b = seen.seg),
    entries AS (SELECT itemset, k, list_reduce(list_prepend({{'b': CAST(-1 AS BIGINT), 'f': CAST(0 AS BIGINT), 'd': CAST(0 AS BIGINT), 'ends': FALSE}}, list({{'b': b, 'f': CAST(cnt AS BIGINT), 'd': CAST(0 AS BIGINT), 'ends': (b + 1) * {size} <= {N}}} ORDER BY b)),
      lambda a, x: CASE WHEN a.f = 0 AND x.f >= {beta} THEN {{'b': x.b, 'f': x.f, 'd': x.b * {beta}, 'ends': x.ends}}
        WHEN a.f > 0 AND (NOT x.ends OR a.f + x.f + a.d > (x.b + 1) * {beta}) THEN {{'b': x.b, 'f': a.f + x.f, 'd': a.d, 'ends': x.ends}}
        ELSE {{'b': x.b, 'f': CAST(0 AS BIGINT), 'd': CAST(0 AS BIGINT), 'ends': x.ends}} END) AS l FROM dense GROUP BY itemset, k),
    found AS (SELECT itemset, k, l.f AS cnt FROM entries WHERE l.f > 0 AND l.f >= {least})"""


def two_scans(s: float, eps: float, sample: int, seed: str = "two-scan") -> str:
    """Sets of a sample at a lower support, and those just outside, counted in all baskets."""
    part = f"least({sample}, {N})"
    low = f"greatest(1, {b.min_count_sql(part, max(s - eps, b.HAIR))})"
    return f"""part AS MATERIALIZED (SELECT seq, items FROM baskets ORDER BY md5('{seed}:' || CAST(seq AS VARCHAR)), seq LIMIT {sample}),
    cand_occ AS (
      SELECT 1 AS k, seq, '' AS prefix, item AS last, item AS key, count(*) OVER (PARTITION BY item) >= {low} AS inside FROM (SELECT seq, unnest(items) AS item FROM part)
      UNION ALL
      SELECT k, seq, prefix, last, key, count(*) OVER (PARTITION BY key) >= {low} AS inside FROM (
        SELECT x.k + 1 AS k, x.seq, x.key AS prefix, y.last, x.key || {SIGN} || y.last AS key
        FROM cand_occ x JOIN cand_occ y ON x.inside AND y.inside AND x.seq = y.seq AND x.prefix = y.prefix AND x.last < y.last)),
    cand AS MATERIALIZED (SELECT DISTINCT key AS itemset, NOT inside AS border FROM cand_occ),
    {grown("counted", "0", _least(s), only="cand")},
    found AS (SELECT itemset, k, cnt, border FROM counted JOIN cand USING (itemset))"""


def by_level(truth: str = "truth", mined: str = "found") -> str:
    return f"""SELECT CAST(k AS INTEGER) AS k, CAST(sum(t) AS BIGINT) AS true_size, CAST(sum(m) AS BIGINT) AS mined_size, CAST(sum(t * m) AS BIGINT) AS hits,
    CASE WHEN sum(t) > 0 THEN round(sum(t * m) / CAST(sum(t) AS DOUBLE), 6) END AS recall, CASE WHEN sum(m) > 0 THEN round(sum(t * m) / CAST(sum(m) AS DOUBLE), 6) END AS precision
    FROM (SELECT coalesce(a.k, z.k) AS k, CASE WHEN a.k IS NULL THEN 0 ELSE 1 END AS t, CASE WHEN z.k IS NULL THEN 0 ELSE 1 END AS m FROM {truth} a FULL JOIN {mined} z ON a.itemset = z.itemset) GROUP BY ROLLUP (k)"""
