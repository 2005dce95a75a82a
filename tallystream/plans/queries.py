"""Every query by name, and the SQL that gives the same rows where SQL can."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions import bounds as b
from ..functions.hashing import unit_sql, uint32_sql
from ..operators import chernoff_items, exact, itemsets, lossy_items, measures, relational, rules, sketches
from ..sources import arrivals, baskets, streams
from ..sources.arrivals import checkpoint_folder, cut
from ..sources.tables import stream_table, table
from ..streaming import live
from . import set_sql
from . import sql as sql_surface
from . import workloads

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLE_SQL: dict[str, str] = {}
DELTA = 0.1


def add(name: str, run: Query, sql: str | None = None) -> None:
    QUERIES[name] = run
    if sql is not None:
        ORACLE_SQL[name] = sql


# ---- SQL of the streams --------------------------------------------------------------------------

_W = r"'\p{L}+'"
SQL_WORDS = f"""words AS (SELECT row_number() OVER (ORDER BY doc_id, pos) AS seq, item FROM (
  SELECT doc_id, unnest(w) AS item, generate_subscripts(w, 1) AS pos FROM (SELECT doc_id, regexp_extract_all(lower(text), {_W}) AS w FROM documents)))"""
SQL_PARTS = f"parts AS (SELECT row_number() OVER (ORDER BY {', '.join(arrivals.LINEITEM_ORDER)}) AS seq, CAST(l_partkey AS VARCHAR) AS item FROM lineitem)"
SQL_TYPES = "etypes AS (SELECT row_number() OVER (ORDER BY ts, event_id) AS seq, event_type AS item FROM events)"
SQL_SENTENCE_ROWS = f"""srows AS (SELECT doc_id, pos, list_sort(list_distinct(regexp_extract_all(lower(s), {_W}))) AS items FROM (
  SELECT doc_id, unnest(p) AS s, generate_subscripts(p, 1) AS pos FROM (SELECT doc_id, string_split_regex(text, '[.\\n]') AS p FROM documents))
  WHERE len(regexp_extract_all(lower(s), {_W})) > 0)"""
SQL_SENTENCES = SQL_SENTENCE_ROWS + ", baskets AS (SELECT row_number() OVER (ORDER BY doc_id, pos) AS seq, items FROM srows)"
SQL_PAIRS = SQL_SENTENCE_ROWS + """, prows AS (SELECT doc_id, (row_number() OVER (PARTITION BY doc_id ORDER BY pos) - 1) // 2 AS pair, items FROM srows),
  baskets AS (SELECT row_number() OVER (ORDER BY doc_id, pair) AS seq, items FROM (SELECT doc_id, pair, list_sort(list_distinct(flatten(list(items)))) AS items FROM prows GROUP BY doc_id, pair))"""
SQL_BRANDS = """baskets AS (SELECT row_number() OVER (ORDER BY l_orderkey) AS seq, items FROM (
  SELECT l_orderkey, list_sort(list_distinct(list(p_brand))) AS items FROM lineitem JOIN part ON l_partkey = p_partkey WHERE p_brand IS NOT NULL GROUP BY l_orderkey))"""
SQL_DAYS = """baskets AS (SELECT row_number() OVER (ORDER BY user_id, day) AS seq, items FROM (
  SELECT user_id, CAST(ts AS DATE) AS day, list_sort(list_distinct(list(event_type))) AS items FROM events GROUP BY ALL))"""


def sql_zipf(z: float) -> str:
    return f"zipf AS ({streams.zipf_sql(z)})"


# ---- SQL of the miners ---------------------------------------------------------------------------


def sql_exact(view: str, s: float) -> str:
    return f"SELECT item, count(*) AS cnt FROM {view} GROUP BY item HAVING count(*) >= {b.min_count_sql(f'(SELECT count(*) FROM {view})', s)}"


def sql_segmented(view: str, s: float, k: float = 5) -> str:
    size = max(1, round(k * b.pool_size(s, DELTA)))
    n = f"(SELECT count(*) FROM {view})"
    return f"""SELECT item, CAST(sum(cnt) AS BIGINT) AS cnt FROM (
      SELECT item, seg, count(*) AS cnt FROM (SELECT item, (seq - 1) // {size} AS seg FROM {view}) GROUP BY item, seg
      HAVING count(*) >= {b.floor_sql(f'CASE WHEN seg = {n} // {size} THEN {n} % {size} ELSE {size} END', s, DELTA)})
      GROUP BY item HAVING sum(cnt) >= {b.min_count_sql(n, s)}"""


def sql_scheduled(view: str, s: float) -> str:
    step = b.pool_size(s, DELTA)
    n = f"(SELECT count(*) FROM {view})"
    before = b.floor_sql(f"x.e * {step}", s, DELTA)
    last = b.floor_sql(f"({n} // {step}) * {step}", s, DELTA)
    return f"""SELECT item, l.c AS cnt FROM (
      SELECT item, list_reduce(list_prepend({{'e': CAST(-1 AS BIGINT), 'c': CAST(0 AS BIGINT)}}, bys), lambda a, x: {{'e': x.e, 'c': CASE WHEN x.e > 0 AND a.c < {before} THEN 0 ELSE a.c END + x.c}}) AS l FROM (
        SELECT item, list({{'e': e, 'c': c}} ORDER BY e) AS bys FROM (SELECT item, (seq - 1) // {step} AS e, count(*) AS c FROM {view} GROUP BY ALL) GROUP BY item))
      WHERE NOT (l.e < {n} // {step} AND l.c < {last}) AND l.c >= {b.min_count_sql(n, s)}"""


def sql_lossy(view: str, s: float, eps: float) -> str:
    w = lossy_items.width(eps)
    n = f"(SELECT count(*) FROM {view})"
    least = f"CAST(ceil(CAST({n} AS DOUBLE) * CAST({s - eps!r} AS DOUBLE) - CAST({b.HAIR!r} AS DOUBLE)) AS BIGINT)"
    return f"""SELECT item, cum - base AS cnt FROM (
      SELECT item, b, cum, lead(b) OVER o AS nxt, last_value(CASE WHEN dip <= low THEN b END IGNORE NULLS) OVER r AS start, last_value(CASE WHEN dip <= low THEN cum - c END IGNORE NULLS) OVER r AS base FROM (
        SELECT *, least(0, min(dip) OVER (PARTITION BY item ORDER BY b)) AS low FROM (
          SELECT *, cum - c - (b - 1) AS dip FROM (
            SELECT item, b, c, CAST(sum(c) OVER (PARTITION BY item ORDER BY b) AS BIGINT) AS cum FROM (
              SELECT item, (seq - 1) // {w} + 1 AS b, count(*) AS c FROM {view} GROUP BY ALL))))
      WINDOW o AS (PARTITION BY item ORDER BY b), r AS (PARTITION BY item ORDER BY b ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW))
      WHERE nxt IS NULL AND (b > {n} // {w} OR cum - base + start - 1 > {n} // {w}) AND cum - base >= {least}"""


def sql_sticky(view: str, s: float, eps: float, epochs: int = 24, seed: str = "sticky") -> str:
    """All epochs that a stream of up to 2**epochs spans may reach; the later ones change nothing."""
    import math

    t = lossy_items.sticky_span(s, eps, DELTA)
    n = f"(SELECT count(*) FROM {view})"
    edges = [2 * t * 2 ** (e - 1) for e in range(1, epochs)]
    number = " + ".join(["0", *[f"CAST(seq > {x} AS INTEGER)" for x in edges]])
    sums = ", ".join(f"CAST(sum(CASE WHEN e = {k} THEN 1 ELSE 0 END) AS BIGINT) AS c{k}" for k in range(epochs))
    q = f"SELECT *, c0 AS f FROM (SELECT item, {sums} FROM (SELECT item, {number} AS e FROM {view}) GROUP BY item)"
    for k in range(1, epochs):
        key = f"item || '/{k}'"
        coin = f"CAST(floor(-log2({unit_sql(key, f'{seed}-coin')})) AS BIGINT)"
        skip = f"CAST(floor(ln({unit_sql(key, f'{seed}-skip')}) / CAST({math.log1p(-(2.0**-k))!r} AS DOUBLE)) AS BIGINT)"
        reached = f"{n} > {edges[k - 1]}"
        q = f"SELECT * REPLACE (CASE WHEN NOT {reached} THEN f WHEN f > 0 THEN greatest(0, f - {coin}) ELSE 0 END AS f) FROM ({q})"
        q = f"SELECT * REPLACE (CASE WHEN NOT {reached} THEN f WHEN f > 0 THEN f + c{k} ELSE greatest(0, c{k} - {skip}) END AS f) FROM ({q})"
    least = f"CAST(ceil(CAST({n} AS DOUBLE) * CAST({s - eps!r} AS DOUBLE) - CAST({b.HAIR!r} AS DOUBLE)) AS BIGINT)"
    return f"SELECT item, CAST(f AS BIGINT) AS cnt FROM ({q}) WHERE f >= greatest(1, {least})"


def sql_sets(s: float, by_segment: int | None = None, max_len: int = 3) -> str:
    """(itemset, k, cnt) of ``baskets`` by self-joins; with a segment length, of the merged segments."""
    n = "(SELECT count(*) FROM baskets)"
    if by_segment:
        full = f"greatest({n} // {by_segment}, 1)"
        seg = f"least((seq - 1) // {by_segment}, {full} - 1)"
        size = f"(CASE WHEN seg = {full} - 1 THEN {n} - {by_segment} * ({full} - 1) ELSE {by_segment} END)"
        floor = b.floor_sql(size, s, DELTA)
    else:
        seg, floor = "0", b.min_count_sql(n, s)
    least = b.min_count_sql(n, s)
    return f"""lng AS (SELECT {seg} AS seg, seq, unnest(items) AS item FROM baskets),
      l1 AS (SELECT seg, item AS a, count(*) AS cnt FROM lng GROUP BY ALL HAVING count(*) >= {floor}),
      kept AS MATERIALIZED (SELECT lng.seg, seq, item FROM lng JOIN l1 ON lng.seg = l1.seg AND lng.item = l1.a),
      o2 AS MATERIALIZED (SELECT x.seg, x.seq, x.item AS a, y.item AS b FROM kept x JOIN kept y ON x.seg = y.seg AND x.seq = y.seq AND x.item < y.item),
      l2 AS MATERIALIZED (SELECT seg, a, b, count(*) AS cnt FROM o2 GROUP BY ALL HAVING count(*) >= {floor}),
      k2 AS MATERIALIZED (SELECT o2.* FROM o2 JOIN l2 USING (seg, a, b)),
      l3 AS (SELECT seg, a, b, c, count(*) AS cnt FROM (SELECT x.seg, x.a, x.b, y.b AS c FROM k2 x JOIN k2 y ON x.seg = y.seg AND x.seq = y.seq AND x.a = y.a AND x.b < y.b) GROUP BY ALL HAVING count(*) >= {floor}),
      sets AS (SELECT a AS itemset, 1 AS k, cnt FROM l1 UNION ALL SELECT a || '|' || b, 2, cnt FROM l2 {"UNION ALL SELECT a || '|' || b || '|' || c, 3, cnt FROM l3" if max_len > 2 else ""}),
      found AS (SELECT itemset, CAST(k AS INTEGER) AS k, CAST(sum(cnt) AS BIGINT) AS cnt FROM sets GROUP BY itemset, k HAVING sum(cnt) >= {least})"""


def keyed(sets: DataFrame) -> DataFrame:
    return sets.select(exact.itemset_key(F.col("items")).alias("itemset"), F.col("k").cast("int").alias("k"), "cnt")


def _segment(s: float, k: float = 5) -> int:
    return max(1, round(k * b.pool_size(s, DELTA)))


# ---- formulas ------------------------------------------------------------------------------------

_N = "(SELECT count(l_partkey) FROM lineitem)"


def _bounds_examples(spark: SparkSession, d: str) -> DataFrame:
    """Bounds of the stream of parts, as long as ``lineitem`` has them."""
    n = table(spark, d, "lineitem").agg(F.count("l_partkey")).first()[0]
    rows = [
        ("observations_for s=.1 eps=.01", b.observations_for(0.1, 0.01, 0.1)),
        ("pool_bound s=.001", b.pool_bound(0.001, 0.1)),
        ("running_error*1e6 n=7992", 1e6 * b.running_error(7992, 0.001, 0.1)),
        ("running_error*1e6 n=parts", 1e6 * b.running_error(n, 0.001, 0.1)),
        ("eager_start s=.001", b.eager_start(0.001, 0.1)),
        ("segment_floor k=5", b.segment_floor(5, 0.1)),
        ("prune_floor n=parts", b.prune_floor(n, 0.001, 0.1)),
    ]
    return spark.createDataFrame([(name, float(round(v, 3))) for name, v in rows], "name string, value double")


_EXAMPLES = {
    "observations_for s=.1 eps=.01": "2 * 0.1::DOUBLE * ln(2 / 0.1::DOUBLE) / (0.01::DOUBLE * 0.01::DOUBLE)",
    "pool_bound s=.001": "(2 + 2 * ln(2 / 0.1::DOUBLE)) / 0.001::DOUBLE",
    "running_error*1e6 n=7992": "1e6 * sqrt(2 * 0.001::DOUBLE * ln(2 / 0.1::DOUBLE) / 7992)",
    "running_error*1e6 n=parts": f"1e6 * sqrt(2 * 0.001::DOUBLE * ln(2 / 0.1::DOUBLE) / {_N})",
    "eager_start s=.001": "2 * ln(2 / 0.1::DOUBLE) / 0.001::DOUBLE",
    "segment_floor k=5": "5 * (2 + 2 * ln(2 / 0.1::DOUBLE)) - sqrt(2 * ln(2 / 0.1::DOUBLE) * 5 * (2 + 2 * ln(2 / 0.1::DOUBLE)))",
    "prune_floor n=parts": f"CAST({b.floor_sql(_N, 0.001, 0.1)} AS DOUBLE)",
}
add("bounds_examples", _bounds_examples, " UNION ALL ".join(f"SELECT '{n}' AS name, round({e}, 3) AS value" for n, e in _EXAMPLES.items()))


def _memory_bounds(spark: SparkSession, d: str) -> DataFrame:
    """Bounds for the stream of parts: its arrivals and its domain."""
    n, m = table(spark, d, "lineitem").agg(F.count("l_partkey"), F.count_distinct("l_partkey")).first()
    return b.memory_bounds(spark, 0.001, 0.0001, 0.1, n, 100, m)


add(
    "memory_bounds",
    _memory_bounds,
    "WITH p AS (SELECT CAST(count(l_partkey) AS DOUBLE) AS n, CAST(count(DISTINCT l_partkey) AS DOUBLE) AS m FROM lineitem) "
    "SELECT unnest(['count_sketch', 'sticky', 'lossy', 'group_test', 'two_scan_linear', 'two_scan_square', 'chernoff']) AS method, "
    "unnest(['false-positive', 'false-positive', 'false-positive', 'false-positive', 'false-negative', 'false-negative', 'false-negative']) AS kind, "
    "unnest([round(100 / 0.0001::DOUBLE * ln(n / 0.1::DOUBLE)), round(ln(1 / (0.001::DOUBLE * 0.1)) / 0.0001::DOUBLE), round(ln(0.0001::DOUBLE * n) / 0.0001::DOUBLE), round(100 * (ln(100) + ln(1 / 0.1::DOUBLE)) * ln(m)), "
    "round(ln(1 / 0.1::DOUBLE) / 0.0001::DOUBLE), round(ln(1 / 0.1::DOUBLE) / (0.0001::DOUBLE * 0.0001::DOUBLE)), round((2 + 2 * ln(2 / 0.1::DOUBLE)) / 0.001::DOUBLE)]) AS entries FROM p",
)
add("segment_floors", workloads.segment_floors, "SELECT CAST(k AS INTEGER) AS k, CAST(7991 * k AS BIGINT) AS n, " + b.floor_sql("7991 * k", 0.001, 0.1) + f" AS floor, CAST({_N} // (7991 * k) AS BIGINT) AS segments FROM (VALUES (1), (2), (5), (10), (20)) AS t(k)")

# ---- items ---------------------------------------------------------------------------------------

S_WORDS, S_PARTS, S_ZIPF = 0.001, 0.0005, 0.001
add("exact_items_words", lambda spark, d: exact.exact_items(streams.words(spark, d), S_WORDS), f"WITH {SQL_WORDS} {sql_exact('words', S_WORDS)}")
add("exact_items_parts", lambda spark, d: exact.exact_items(streams.parts(spark, d), S_PARTS), f"WITH {SQL_PARTS} {sql_exact('parts', S_PARTS)}")
add("exact_items_zipf15", lambda spark, d: exact.exact_items(streams.zipf(spark, d, 1.5), S_ZIPF), f"WITH {sql_zipf(1.5)} {sql_exact('zipf', S_ZIPF)}")
add("chernoff_items_events", lambda spark, d: chernoff_items.chernoff_items(streams.event_types(spark, d), 0.01, DELTA, "sequential"), f"WITH {SQL_TYPES} {sql_exact('etypes', 0.01)}")
add("chernoff_items_words_seq", lambda spark, d: chernoff_items.chernoff_items(streams.words(spark, d), S_WORDS, DELTA, "sequential"))
add("chernoff_items_words_eager", lambda spark, d: chernoff_items.chernoff_items(streams.words(spark, d), S_WORDS, DELTA, "sequential", eager_every=2000))
add("chernoff_items_words_snapshots", lambda spark, d: chernoff_items.sequential(streams.words(spark, d), 0.01, DELTA, snapshots=(10_000, 100_000)))
add("chernoff_items_words_sched", lambda spark, d: chernoff_items.chernoff_items(streams.words(spark, d), S_WORDS, DELTA, "scheduled"), f"WITH {SQL_WORDS} {sql_scheduled('words', S_WORDS)}")
add("chernoff_items_zipf10_sched", lambda spark, d: chernoff_items.chernoff_items(streams.zipf(spark, d, 1.0), S_ZIPF, DELTA, "scheduled"), f"WITH {sql_zipf(1.0)} {sql_scheduled('zipf', S_ZIPF)}")
add("chernoff_items_words_sharded", lambda spark, d: chernoff_items.chernoff_items(streams.words(spark, d), S_WORDS, DELTA, "sharded"))
for _z in (0.5, 1.0, 1.5):
    add(f"chernoff_items_zipf{round(_z * 10):02d}_seg", lambda spark, d, z=_z: chernoff_items.chernoff_items(streams.zipf(spark, d, z), S_ZIPF, DELTA), f"WITH {sql_zipf(_z)} {sql_segmented('zipf', S_ZIPF)}")
add("chernoff_items_words_seg", lambda spark, d: chernoff_items.chernoff_items(streams.words(spark, d), 0.01, DELTA), f"WITH {SQL_WORDS} {sql_segmented('words', 0.01)}")
_RESERVOIR = "res AS (SELECT row_number() OVER (ORDER BY key, seq) AS seq, item FROM (SELECT seq, item, md5('reservoir:' || CAST(seq AS VARCHAR)) AS key FROM words ORDER BY key, seq LIMIT 50000))"
add("chernoff_items_reservoir", lambda spark, d: chernoff_items.chernoff_items(streams.words(spark, d), S_WORDS, DELTA, "scheduled", presample=50_000), f"WITH {SQL_WORDS}, {_RESERVOIR} {sql_scheduled('res', S_WORDS)}")
SQL_INPLACE = """seen AS MATERIALIZED (SELECT (seq - 1) // 100000 AS r, item, count(*) AS cnt, min(seq) AS first FROM words GROUP BY ALL),
  held AS (
    SELECT r, item, CAST(cnt AS HUGEINT) AS cnt FROM (SELECT * FROM seen WHERE r = 0 ORDER BY first LIMIT 2000) QUALIFY row_number() OVER (ORDER BY cnt DESC, item) <= 1000
    UNION ALL
    SELECT r, item, cnt FROM (
      SELECT max(r) AS r, item, CAST(sum(cnt) AS HUGEINT) AS cnt FROM (
        SELECT r + 1 AS r, item, cnt FROM held
        UNION ALL SELECT r, item, cnt FROM (
          SELECT s.r, s.item, CAST(s.cnt AS HUGEINT) AS cnt, h.item IS NOT NULL AS known, row_number() OVER (PARTITION BY h.item IS NULL ORDER BY s.first) AS place
          FROM seen s JOIN (SELECT max(r) AS r FROM held) l ON s.r = l.r + 1 LEFT JOIN held h ON h.item = s.item) WHERE known OR place <= 1000)
      GROUP BY item) WHERE r <= (SELECT max(r) FROM seen) QUALIFY row_number() OVER (ORDER BY cnt DESC, item) <= 1000)"""
add("inplace_topk_items", lambda spark, d: chernoff_items.inplace_topk_items(cut(streams.words(spark, d)), 2000, 100_000), f"WITH RECURSIVE {SQL_WORDS}, {SQL_INPLACE} SELECT item, CAST(cnt AS BIGINT) AS cnt FROM held WHERE r = (SELECT max(r) FROM seen)")
add("lossy_items_words", lambda spark, d: lossy_items.lossy_items(streams.words(spark, d), S_WORDS, 0.0001), f"WITH {SQL_WORDS} {sql_lossy('words', S_WORDS, 0.0001)}")
add("lossy_items_zipf15", lambda spark, d: lossy_items.lossy_items(streams.zipf(spark, d, 1.5), S_ZIPF, 0.0001), f"WITH {sql_zipf(1.5)} {sql_lossy('zipf', S_ZIPF, 0.0001)}")
add("lossy_items_customers", lambda spark, d: lossy_items.lossy_items(streams.customers(spark, d), 0.001, 0.0004), "WITH cust AS (SELECT row_number() OVER (ORDER BY o_orderdate, o_orderkey) AS seq, CAST(o_custkey AS VARCHAR) AS item FROM orders) " + sql_lossy("cust", 0.001, 0.0004))
add("sticky_items_words", lambda spark, d: lossy_items.sticky_items(streams.words(spark, d), 0.01, 0.001), f"WITH {SQL_WORDS} {sql_sticky('words', 0.01, 0.001)}")
add("sticky_items_zipf15", lambda spark, d: lossy_items.sticky_items(streams.zipf(spark, d, 1.5), 0.01, 0.001), f"WITH {sql_zipf(1.5)} {sql_sticky('zipf', 0.01, 0.001)}")


def sql_count_sketch(view: str, top: int, width: int, depth: int) -> str:
    rows = " UNION ALL ".join(f"SELECT {r} AS r, item, cnt, {uint32_sql('item', f'cell{r}')} % {width} AS c, 1 - 2 * ({uint32_sql('item', f'sign{r}')} % 2) AS g FROM cnts" for r in range(depth))
    return f"""cnts AS (SELECT item, count(*) AS cnt FROM {view} GROUP BY item), p AS ({rows}),
      sk AS (SELECT r, c, sum(g * cnt) AS v FROM p GROUP BY r, c)
      SELECT item, CAST(list_sort(list(g * v))[{depth // 2 + 1}] AS BIGINT) AS est FROM p JOIN sk USING (r, c) GROUP BY item ORDER BY est DESC, item LIMIT {top}"""


add("count_sketch_words", lambda spark, d: sketches.count_sketch_items(cut(streams.words(spark, d)), 20), f"WITH {SQL_WORDS}, {sql_count_sketch('words', 20, 1024, 5)}")


def sql_group_test(view: str, s: float, bits: int, width: int, depth: int) -> str:
    rows = " UNION ALL ".join(f"SELECT {r} AS r, x, cnt, {uint32_sql('item', f'cell{r}')} % {width} AS c FROM cnts" for r in range(depth))
    ones = ", ".join(f"sum(CASE WHEN (x >> {k}) & 1 = 1 THEN cnt ELSE 0 END) AS b{k}" for k in range(bits))
    spelt = " + ".join(f"CASE WHEN 2 * b{k} > al THEN {1 << k} ELSE 0 END" for k in range(bits))
    asked = " UNION ALL ".join(f"SELECT item, {r} AS r, {uint32_sql('item', f'cell{r}')} % {width} AS c FROM cand" for r in range(depth))
    return f"""cnts AS (SELECT item, CAST(item AS BIGINT) AS x, count(*) AS cnt FROM {view} GROUP BY item), p AS ({rows}),
      cells AS (SELECT r, c, sum(cnt) AS al, {ones} FROM p GROUP BY r, c), heavy AS (SELECT * FROM cells WHERE al >= {b.min_count_sql(f'(SELECT count(*) FROM {view})', s)}),
      cand AS (SELECT DISTINCT CAST({spelt} AS VARCHAR) AS item FROM heavy)
      SELECT item, CAST(min(al) AS BIGINT) AS est FROM ({asked}) JOIN heavy USING (r, c) GROUP BY item HAVING count(*) = {depth}"""


add("group_test_zipf", lambda spark, d: sketches.group_test_items(cut(streams.zipf(spark, d, 1.5)), 0.01, 15), f"WITH {sql_zipf(1.5)}, {sql_group_test('zipf', 0.01, 15, 2048, 3)}")
# There are five types: fewer than either sketch has counters.
add("builtin_freq_items", lambda spark, d: sketches.builtin_freq_items(streams.event_types(spark, d), 0.05), "SELECT DISTINCT event_type AS item FROM events")
add("builtin_top_items", lambda spark, d: sketches.approx_top(streams.event_types(spark, d), 5), "SELECT event_type AS item, count(*) AS est FROM events GROUP BY event_type")
add("domain_size", lambda spark, d: sketches.domain_size(streams.parts(spark, d)).select("exact"), "SELECT count(DISTINCT l_partkey) AS exact FROM lineitem")

# ---- itemsets ------------------------------------------------------------------------------------

_SETS = "SELECT itemset, k, cnt FROM found"
_BASKETS: dict[str, tuple[Query, str, float]] = {
    "sentences": (baskets.sentences, SQL_SENTENCES, 0.02),
    "pairs": (baskets.sentence_pairs, SQL_PAIRS, 0.05),
    "brands": (baskets.order_brands, SQL_BRANDS, 0.02),
    "days": (baskets.user_days, SQL_DAYS, 0.1),
}
for _n, (_make, _sql, _s) in _BASKETS.items():
    add(f"exact_itemsets_{_n}", lambda spark, d, make=_make, s=_s: keyed(exact.exact_itemsets(cut(make(spark, d)), s)), f"WITH {_sql}, {sql_sets(_s)} {_SETS}")
    add(f"chernoff_itemsets_{_n}", lambda spark, d, make=_make, s=_s: keyed(itemsets.chernoff_itemsets(cut(make(spark, d)), s, DELTA)), f"WITH {_sql}, {sql_sets(_s, _segment(_s))} {_SETS}")
# The SQL above ends at three items; under these names the pairs have that of every length.
for _n, _run in (("exact_itemsets_pairs", set_sql.exact(0.05, "found")), ("chernoff_itemsets_pairs", set_sql.merged(0.05, _segment(0.05), DELTA))):
    add(f"{_n}_all_lengths", QUERIES[_n], f"WITH RECURSIVE {SQL_PAIRS}, {_run} {set_sql.shown('found')}")
SQL_TAGS = """baskets AS (SELECT row_number() OVER (ORDER BY page_id) AS seq, items FROM (SELECT page_id, list_sort(list_distinct(regexp_extract_all(lower(html), '<([a-z][a-z0-9]*)', 1))) AS items FROM pages) WHERE len(items) > 0)"""
SQL_TURNS = f"""baskets AS (SELECT row_number() OVER (ORDER BY conv_id, turn) AS seq, items FROM (SELECT conv_id, turn, list_sort(list_distinct(regexp_extract_all(lower(text), {_W}))) AS items FROM conversations) WHERE len(items) > 0)"""
SQL_DIMS = """baskets AS (SELECT row_number() OVER (ORDER BY vec_id) AS seq, items FROM (
  SELECT vec_id, list_sort(list('d' || CAST(i AS VARCHAR)) FILTER (x > CAST(0.1 AS FLOAT))) AS items FROM (SELECT vec_id, unnest(embedding) AS x, generate_subscripts(embedding, 1) - 1 AS i FROM embeddings) GROUP BY vec_id) WHERE len(items) > 0)"""
SQL_ORDER_TYPES = """baskets AS (SELECT row_number() OVER (ORDER BY l_orderkey) AS seq, items FROM (
  SELECT l_orderkey, list_sort(list_distinct(list(concat_ws(chr(31), p_brand, p_type)))) AS items FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY l_orderkey))"""
SQL_CUSTOMERS = """baskets AS (SELECT row_number() OVER (ORDER BY o_custkey) AS seq, items FROM (
  SELECT o_custkey, list_sort(list_distinct(list(CAST(l_partkey AS VARCHAR)))) AS items FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_custkey))"""
SQL_SESSIONS = """baskets AS (SELECT row_number() OVER (ORDER BY user_id, session) AS seq, items FROM (
  SELECT user_id, session, list_sort(list_distinct(list(event_type))) AS items FROM (
    SELECT user_id, event_type, sum(far) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS session FROM (
      SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) <= INTERVAL 30 MINUTES THEN 0 ELSE 1 END AS far FROM events))
  WHERE event_type IS NOT NULL GROUP BY user_id, session))"""
SQL_LABELLED = SQL_SENTENCE_ROWS + ", baskets AS (SELECT row_number() OVER (ORDER BY doc_id, pos) AS seq, items FROM srows WHERE doc_id IN (SELECT doc_id FROM labels WHERE quality = 1 AND toxic = 0))"
# Every page has the same 18 tags: all 2**18 - 1 sets of them are frequent.
add("exact_itemsets_tags", lambda spark, d: keyed(exact.exact_itemsets(cut(baskets.page_tags(spark, d)), 0.5, 2)), f"WITH {SQL_TAGS}, {sql_sets(0.5, None, 2)} {_SETS}")
for _n, (_make, _sql, _s) in {
    "turns": (baskets.turns, SQL_TURNS, 0.1),
    "dims": (baskets.active_dims, SQL_DIMS, 0.2),
    "types": (baskets.order_types, SQL_ORDER_TYPES, 0.002),
    "customers": (baskets.customer_parts, SQL_CUSTOMERS, 0.02),
    "sessions": (baskets.user_sessions, SQL_SESSIONS, 0.05),
    "labelled": (baskets.labelled_sentences, SQL_LABELLED, 0.02),
}.items():
    add(f"exact_itemsets_{_n}", lambda spark, d, make=_make, s=_s: keyed(exact.exact_itemsets(cut(make(spark, d)), s)), f"WITH RECURSIVE {_sql}, {set_sql.exact(_s, 'found')} {set_sql.shown('found')}")
add("fp_growth_brands", lambda spark, d: keyed(exact.fp_growth_itemsets(baskets.order_brands(spark, d), 0.02)), f"WITH {SQL_BRANDS}, {sql_sets(0.02)} {_SETS}")
add("partitioned_itemsets_sentences", lambda spark, d: keyed(itemsets.partitioned_itemsets(cut(baskets.sentences(spark, d)), 0.01, part=10_000)), f"WITH RECURSIVE {SQL_SENTENCES}, {set_sql.exact(0.01, 'found')} {set_sql.shown('found')}")
add("chernoff_itemsets_arrow", lambda spark, d: keyed(itemsets.chernoff_itemsets(cut(baskets.sentences(spark, d)), 0.02, DELTA, local="arrow")), f"WITH {SQL_SENTENCES}, {sql_sets(0.02, _segment(0.02))} {_SETS}")
add("chernoff_itemsets_eager", lambda spark, d: keyed(itemsets.chernoff_itemsets(cut(baskets.sentences(spark, d)), 0.02, DELTA, fold="eager")), f"WITH RECURSIVE {SQL_SENTENCES}, {set_sql.eager(0.02, _segment(0.02), DELTA)} {set_sql.shown('found')}")
add("chernoff_itemsets_fold", lambda spark, d: keyed(itemsets.chernoff_itemsets(cut(baskets.order_brands(spark, d)), 0.1, DELTA, k=50, fold="sequential", c_max=0.01)), f"WITH RECURSIVE {SQL_BRANDS}, {set_sql.in_turn(0.1, _segment(0.1, 50), DELTA, most=b.itemset_pool_bound(0.1, DELTA, 0.01)[1])} {set_sql.shown('found')}")
add("chernoff_itemsets_reserve", lambda spark, d: keyed(itemsets.chernoff_itemsets(cut(baskets.order_brands(spark, d)), 0.1, DELTA, k=50, reserve=200)), f"WITH RECURSIVE {SQL_BRANDS}, {set_sql.in_turn(0.1, _segment(0.1, 50), DELTA, reserve=200)} {set_sql.shown('found')}")
add("batch_lossy_sentences", lambda spark, d: keyed(itemsets.batch_lossy_itemsets(cut(baskets.sentences(spark, d)), 0.02, 0.002, 8000)), f"WITH RECURSIVE {SQL_SENTENCES}, {set_sql.batches(0.02, 0.002, 8000)} {set_sql.shown('found')}")
add("batch_lossy_raised", lambda spark, d: keyed(itemsets.batch_lossy_itemsets(cut(baskets.sentences(spark, d)), 0.02, 0.002, 8000, raise_threshold="strict")), f"WITH RECURSIVE {SQL_SENTENCES}, {set_sql.batches(0.02, 0.002, 8000, b.min_count_sql('(SELECT count(*) FROM baskets)', 0.02 + 0.002))} {set_sql.shown('found')}")
add(
    "two_scan_sentences",
    lambda spark, d: itemsets.two_scan_sample(cut(baskets.sentences(spark, d)), 0.02, 0.005, max_len=None, sample=8000).select(exact.itemset_key(F.col("items")).alias("itemset"), "k", "cnt", "border"),
    f"WITH RECURSIVE {SQL_SENTENCES}, {set_sql.two_scans(0.02, 0.005, 8000)} SELECT replace(itemset, chr(30), '|') AS itemset, CAST(k AS INTEGER) AS k, CAST(cnt AS BIGINT) AS cnt, border FROM found",
)
_FOUND = lambda spark, d: exact.exact_itemsets(cut(baskets.order_brands(spark, d)), 0.02)


def _rules(spark: SparkSession, d: str) -> DataFrame:
    n = baskets.order_brands(spark, d).count()
    r = rules.association_rules(cut(_FOUND(spark, d)), n, 0.15)
    return r.select(exact.itemset_key(F.col("lhs")).alias("lhs"), "rhs", "cnt", F.round("confidence", 6).alias("confidence"), F.round("lift", 6).alias("lift"))


add(
    "association_rules_brands",
    _rules,
    f"""WITH {SQL_BRANDS}, {sql_sets(0.02, None, 2)}, two AS (SELECT string_split(itemset, '|') AS p, cnt FROM found WHERE k = 2),
    arrows AS (SELECT p[1] AS lhs, p[2] AS rhs, cnt FROM two UNION ALL SELECT p[2], p[1], cnt FROM two)
    SELECT a.lhs, a.rhs, a.cnt, round(CAST(a.cnt AS DOUBLE) / l.cnt, 6) AS confidence, round(CAST(a.cnt AS DOUBLE) / l.cnt * (SELECT count(*) FROM baskets) / r.cnt, 6) AS lift
    FROM arrows a JOIN found l ON l.itemset = a.lhs JOIN found r ON r.itemset = a.rhs WHERE CAST(a.cnt AS DOUBLE) / l.cnt >= 0.15""",
)
_UP = "up AS (SELECT unnest(string_split(itemset, '|')) AS itemset, cnt FROM found WHERE k = 2)"
add("closed_itemsets_brands", lambda spark, d: keyed(rules.closed_itemsets(cut(_FOUND(spark, d)))), f"WITH {SQL_BRANDS}, {sql_sets(0.02, None, 2)}, {_UP} SELECT itemset, k, cnt FROM found f WHERE NOT EXISTS (SELECT 1 FROM up WHERE up.itemset = f.itemset AND up.cnt = f.cnt)")
add("maximal_itemsets_brands", lambda spark, d: keyed(rules.maximal_itemsets(cut(_FOUND(spark, d)))), f"WITH {SQL_BRANDS}, {sql_sets(0.02, None, 2)}, {_UP} SELECT itemset, k, cnt FROM found f WHERE NOT EXISTS (SELECT 1 FROM up WHERE up.itemset = f.itemset)")


def _lookup(spark: SparkSession, d: str) -> DataFrame:
    asked = table(spark, d, "benchmark").select(F.col("item_id").alias("qid"), baskets.canonical(streams.tokens(F.col("text"))).alias("items"))
    return rules.itemset_lookup(baskets.sentences(spark, d), asked).select("qid", F.col("cnt").cast("long").alias("cnt"))


add(
    "benchmark_support",
    _lookup,
    f"""WITH {SQL_SENTENCES}, q AS (SELECT item_id AS qid, list_sort(list_distinct(regexp_extract_all(lower(text), {_W}))) AS items FROM benchmark)
    SELECT qid, CAST((SELECT count(*) FROM baskets WHERE list_has_all(baskets.items, q.items)) AS BIGINT) AS cnt FROM q""",
)

# ---- measures ------------------------------------------------------------------------------------


def _region(make: Query, s: float, eps: float) -> Query:
    def run(spark: SparkSession, d: str) -> DataFrame:
        stream = cut(make(spark, d))
        return measures.critical_region(exact.item_counts(stream), stream.count(), s, eps)

    return run


def sql_region(view: str, s: float, eps: float) -> str:
    n = f"(SELECT count(*) FROM {view})"
    low, high = b.min_count_sql(n, s - eps), b.min_count_sql(n, s)
    return f"SELECT CAST(count(*) FILTER (cnt >= {low} AND cnt < {high}) AS BIGINT) AS in_region, CAST(count(*) FILTER (cnt >= {high}) AS BIGINT) AS above FROM (SELECT item, count(*) AS cnt FROM {view} GROUP BY item)"


add("critical_region_words", _region(streams.words, 0.001, 0.0001), f"WITH {SQL_WORDS} {sql_region('words', 0.001, 0.0001)}")
add("critical_region_customers", _region(streams.customers, 0.001, 0.0002), "WITH cust AS (SELECT CAST(o_custkey AS VARCHAR) AS item FROM orders) " + sql_region("cust", 0.001, 0.0002))


def _accuracy(spark: SparkSession, d: str) -> DataFrame:
    words = cut(streams.words(spark, d))
    return measures.accuracy(exact.exact_items(words, S_WORDS), lossy_items.lossy_items(words, S_WORDS, 0.0001))


add(
    "accuracy_lossy_words",
    _accuracy,
    f"""WITH {SQL_WORDS}, t AS ({sql_exact('words', S_WORDS)}), m AS ({sql_lossy('words', S_WORDS, 0.0001)}),
    s AS (SELECT (SELECT count(*) FROM t) AS true_size, (SELECT count(*) FROM m) AS mined_size, (SELECT count(*) FROM t JOIN m USING (item)) AS hits)
    SELECT true_size, mined_size, hits, round(hits / true_size, 6) AS recall, round(hits / mined_size, 6) AS precision FROM s""",
)


def _levels(spark: SparkSession, d: str) -> DataFrame:
    source = cut(baskets.sentences(spark, d))
    return measures.by_level(exact.exact_itemsets(source, 0.02), itemsets.chernoff_itemsets(source, 0.02, DELTA))


add("accuracy_by_level", _levels, f"WITH RECURSIVE {SQL_SENTENCES}, {set_sql.exact(0.02)}, {set_sql.merged(0.02, _segment(0.02), DELTA)} {set_sql.by_level()}")
_SQL_ALL = "c AS (SELECT item, count(*) AS true_cnt FROM words GROUP BY item)"
add(
    "undercount_lossy",
    lambda spark, d: measures.max_undercount(exact.item_counts(streams.words(spark, d)), lossy_items.lossy_items(streams.words(spark, d), S_WORDS, 0.0001), streams.words(spark, d).count()),
    f"WITH {SQL_WORDS}, {_SQL_ALL}, m AS ({sql_lossy('words', S_WORDS, 0.0001)}) SELECT round(max((true_cnt - cnt) / CAST((SELECT count(*) FROM words) AS DOUBLE)), 9) AS max_undercount FROM m JOIN c USING (item)",
)
add(
    "exact_counts_chernoff",
    lambda spark, d: measures.exact_count_rate(exact.item_counts(streams.words(spark, d)), chernoff_items.chernoff_items(streams.words(spark, d), S_WORDS)),
    f"WITH {SQL_WORDS}, {_SQL_ALL}, m AS ({sql_segmented('words', S_WORDS)}) SELECT round(avg(CASE WHEN true_cnt = cnt THEN 1.0::DOUBLE ELSE 0 END), 6) AS exact_count_rate FROM m JOIN c USING (item)",
)


def _region_errors(spark: SparkSession, d: str) -> DataFrame:
    words = cut(streams.words(spark, d))
    return measures.region_errors(exact.item_counts(words), lossy_items.lossy_items(words, S_WORDS, 0.0001), words.count(), S_WORDS, 0.0001)


_AT = [b.min_count_sql("(SELECT count(*) FROM words)", x) for x in (S_WORDS - 0.0001, S_WORDS, S_WORDS + 0.0001)]
add(
    "region_errors_lossy",
    _region_errors,
    f"""WITH {SQL_WORDS}, {_SQL_ALL}, m AS ({sql_lossy('words', S_WORDS, 0.0001)}) SELECT CAST(count(*) FILTER (true_cnt >= {_AT[0]} AND true_cnt < {_AT[1]} AND cnt IS NOT NULL) AS BIGINT) AS false_pos_near,
    CAST(count(*) FILTER (true_cnt >= {_AT[1]} AND true_cnt <= {_AT[2]} AND cnt IS NULL) AS BIGINT) AS false_neg_near FROM c LEFT JOIN m USING (item)""",
)


def _predicted(spark: SparkSession, d: str) -> DataFrame:
    """Precision foretold from the region beside that of the miner."""
    words = cut(streams.words(spark, d))
    region = measures.critical_region(exact.item_counts(words), words.count(), S_WORDS, 0.0001)
    seen = measures.accuracy(exact.exact_items(words, S_WORDS), lossy_items.lossy_items(words, S_WORDS, 0.0001))
    foretold = F.round(F.col("above") / (F.col("above") + F.col("in_region")), 6).alias("predicted")
    return region.select(foretold).crossJoin(seen.select(F.col("precision").alias("measured")))  # one row each


add(
    "predicted_precision_lossy",
    _predicted,
    f"""WITH {SQL_WORDS}, t AS ({sql_exact('words', S_WORDS)}), m AS ({sql_lossy('words', S_WORDS, 0.0001)}), r AS ({sql_region('words', S_WORDS, 0.0001)})
    SELECT round(above / CAST(above + in_region AS DOUBLE), 6) AS predicted, round((SELECT count(*) FROM t JOIN m USING (item)) / CAST((SELECT count(*) FROM m) AS DOUBLE), 6) AS measured FROM r""",
)
add("naive_itemsets_days", lambda spark, d: exact.naive_itemsets(baskets.user_days(spark, d)).select(exact.itemset_key(F.col("items")).alias("itemset"), F.size("items").alias("k"), "cnt"), f"WITH RECURSIVE {SQL_DAYS}, {set_sql.grown('every', '0', '1')} {set_sql.shown('every')}")

# ---- arrival orders ------------------------------------------------------------------------------



def _order(kind: str) -> Query:
    return lambda spark, d: arrivals.reorder(cut(streams.parts(spark, d)), kind, S_PARTS)


_OFTEN = f"often AS (SELECT item FROM ({sql_exact('parts', S_PARTS)}))"
_HALF = f"CASE WHEN {uint32_sql('seq', 'order')} % 2 = 0 THEN 0 ELSE 2 END"
for _kind, _key in {
    "OO": "seq",
    "rO": "-seq",
    "RO": "md5('order:' || CAST(seq AS VARCHAR)), seq",
    "SO": "md5('order:' || CAST((seq - 1) // 1000 AS VARCHAR)), seq",
    "FF": "CASE WHEN item IN (SELECT item FROM often) THEN 0 ELSE 1 END, seq",
    "FM": f"CASE WHEN item IN (SELECT item FROM often) THEN 1 ELSE {_HALF} END, seq",
    "FL": "CASE WHEN item IN (SELECT item FROM often) THEN 1 ELSE 0 END, seq",
}.items():
    add(f"reorder_{_kind}", _order(_kind), f"WITH {SQL_PARTS}, {_OFTEN} SELECT row_number() OVER (ORDER BY {_key}) AS seq, item FROM parts")
_LOW, _HIGH = (b.min_count_sql("(SELECT count(*) FROM zipf)", x) for x in (0.001 - 0.0001, 0.001))
SQL_SHIFTED = f"""shifted AS (WITH c AS (SELECT item, count(*) AS n FROM zipf GROUP BY item HAVING count(*) >= {_HIGH}),
  want AS (SELECT item, {_LOW} + {uint32_sql('item', 'shift')} % greatest(1, {_HIGH} - {_LOW}) AS want FROM (SELECT * FROM c ORDER BY n, item LIMIT 10))
  SELECT seq, CASE WHEN want IS NULL OR row_number() OVER (PARTITION BY item ORDER BY md5('shift:' || CAST(seq AS VARCHAR))) <= want THEN item ELSE 'fresh-' || CAST(seq AS VARCHAR) END AS item FROM zipf LEFT JOIN want USING (item))"""
add("shift_region_zipf", lambda spark, d: exact.exact_items(arrivals.shift_into_region(cut(streams.zipf(spark, d, 1.5)), 0.001, 0.0001, 10), 0.001), f"WITH {sql_zipf(1.5)}, {SQL_SHIFTED} {sql_exact('shifted', 0.001)}")

# ---- operators around ----------------------------------------------------------------------------


def _doc_words(spark: SparkSession, d: str) -> DataFrame:
    docs = table(spark, d, "documents")
    return docs.select("lang", "source", F.explode(streams.tokens(F.col("text"))).alias("item"))


_SQL_DW = f"dw AS (SELECT lang, source, unnest(regexp_extract_all(lower(text), {_W})) AS item FROM documents)"
add("support_cube", lambda spark, d: relational.support_cube(_doc_words(spark, d), ["lang", "source"]), f"WITH {_SQL_DW} SELECT lang, source, count(*) AS cnt, CAST(grouping(lang, source) AS INTEGER) AS gid FROM dw GROUP BY CUBE (lang, source)")
add("support_rollup", lambda spark, d: relational.support_rollup(_doc_words(spark, d), ["lang", "source"]), f"WITH {_SQL_DW} SELECT lang, source, count(*) AS cnt, CAST(grouping(lang, source) AS INTEGER) AS gid FROM dw GROUP BY ROLLUP (lang, source)")
add("grouping_sets_support", lambda spark, d: relational.grouping_sets_support(_doc_words(spark, d), [["lang"], ["source"], []], ["lang", "source"]), f"WITH {_SQL_DW} SELECT lang, source, count(*) AS cnt, CAST(grouping(lang, source) AS INTEGER) AS gid FROM dw GROUP BY GROUPING SETS ((lang), (source), ())")
_COUNTS = lambda spark, d: _doc_words(spark, d).groupBy("lang", "item").agg(F.count(F.lit(1)).alias("cnt"))
_SQL_C = f"{_SQL_DW}, c AS (SELECT lang, item, count(*) AS cnt FROM dw GROUP BY ALL)"
add(
    "rank_items",
    lambda spark, d: relational.rank_items(_COUNTS(spark, d), ["lang"]),
    f"WITH {_SQL_C} SELECT lang, item, cnt, CAST(row_number() OVER w AS INTEGER) AS rn, CAST(rank() OVER t AS INTEGER) AS rnk, CAST(dense_rank() OVER t AS INTEGER) AS drnk, CAST(ntile(4) OVER w AS INTEGER) AS tile, round(percent_rank() OVER t, 6) AS prank FROM c WINDOW w AS (PARTITION BY lang ORDER BY cnt DESC, item), t AS (PARTITION BY lang ORDER BY cnt DESC)",
)
add("topk_per_lang", lambda spark, d: relational.top_per_group(_COUNTS(spark, d), ["lang"], 10), f"WITH {_SQL_C} SELECT * FROM (SELECT *, CAST(row_number() OVER (PARTITION BY lang ORDER BY cnt DESC, item) AS INTEGER) AS rn FROM c) WHERE rn <= 10")
add("lateral_topk", lambda spark, d: relational.top_lateral(table(spark, d, "documents").select("lang").distinct(), _COUNTS(spark, d), "lang", 5), f"WITH {_SQL_C} SELECT lang AS g_lang, item, cnt FROM (SELECT *, row_number() OVER (PARTITION BY lang ORDER BY cnt DESC, item) AS rn FROM c) WHERE rn <= 5")


def _running(spark: SparkSession, d: str) -> DataFrame:
    daily = table(spark, d, "events").groupBy("event_type", F.to_date("ts").alias("day")).agg(F.count(F.lit(1)).alias("cnt"))
    return relational.running_support(daily, "event_type", "day").withColumn("day", F.col("day").cast("string"))


add(
    "running_support",
    _running,
    """WITH daily AS (SELECT event_type, CAST(ts AS DATE) AS day, count(*) AS cnt FROM events GROUP BY ALL)
    SELECT event_type, CAST(day AS VARCHAR) AS day, cnt, CAST(sum(cnt) OVER (PARTITION BY event_type ORDER BY day ROWS UNBOUNDED PRECEDING) AS BIGINT) AS running,
    CAST(sum(cnt) OVER (PARTITION BY event_type ORDER BY day RANGE BETWEEN INTERVAL 2 DAYS PRECEDING AND CURRENT ROW) AS BIGINT) AS moving,
    CAST(date_diff('day', lag(day) OVER w, day) AS INTEGER) AS gap, lead(cnt) OVER w - cnt AS step FROM daily WINDOW w AS (PARTITION BY event_type ORDER BY day)""",
)


def _errors(spark: SparkSession, d: str) -> DataFrame:
    words = cut(streams.words(spark, d))
    return relational.diff_sets(exact.exact_items(words, S_WORDS), lossy_items.lossy_items(words, S_WORDS, 0.0001), "item")


add("set_ops_errors", _errors, f"WITH {SQL_WORDS}, t AS ({sql_exact('words', S_WORDS)}), m AS ({sql_lossy('words', S_WORDS, 0.0001)}) SELECT item, CASE WHEN t.cnt IS NULL THEN 'false-positive' WHEN m.cnt IS NULL THEN 'missed' ELSE 'hit' END AS kind FROM t FULL JOIN m USING (item)")
add(
    "asof_events",
    lambda spark, d: relational.asof_join(table(spark, d, "events").where("event_type = 'click'").select("user_id", "event_id", "ts"), table(spark, d, "events").where("event_type <> 'click'").select("user_id", "ts", "value"), "user_id", "ts", "ts", "value").groupBy("user_id").agg(F.count(F.lit(1)).alias("n"), F.count("value").alias("matched")),
    "WITH l AS (SELECT user_id, event_id, ts FROM events WHERE event_type = 'click'), r AS (SELECT user_id, ts, value FROM events WHERE event_type <> 'click') SELECT l.user_id, count(*) AS n, count(r.value) AS matched FROM l ASOF LEFT JOIN r ON l.user_id = r.user_id AND l.ts >= r.ts GROUP BY l.user_id",
)


def _bands(spark: SparkSession, d: str) -> DataFrame:
    bands = spark.createDataFrame([("small", 1, 11), ("middle", 11, 31), ("large", 31, 60)], "band string, lo long, hi long")
    got = relational.range_join(table(spark, d, "part").select(F.col("p_size").cast("long").alias("size")), bands, "size", "lo", "hi", 10)
    return got.groupBy("band").agg(F.count(F.lit(1)).alias("n"))


add("range_join_sizes", _bands, "SELECT band, count(*) AS n FROM part JOIN (VALUES ('small', 1, 11), ('middle', 11, 31), ('large', 31, 60)) AS t(band, lo, hi) ON p_size >= lo AND p_size < hi GROUP BY band")
add("json_props", lambda spark, d: table(spark, d, "events").groupBy(F.get_json_object("props", "$.k").cast("int").alias("k")).agg(F.count(F.lit(1)).alias("cnt")), "SELECT CAST(json_extract_string(props, '$.k') AS INTEGER) AS k, count(*) AS cnt FROM events GROUP BY ALL")


def _dictionary(spark: SparkSession, d: str) -> DataFrame:
    _, book = relational.encode_items(cut(streams.event_types(spark, d)))
    return book


add("dictionary_events", _dictionary, "SELECT item, row_number() OVER (ORDER BY cnt DESC, item) AS iid FROM (SELECT event_type AS item, count(*) AS cnt FROM events GROUP BY event_type)")


def _semi(spark: SparkSession, d: str) -> DataFrame:
    words = cut(streams.words(spark, d))
    often = exact.exact_items(words, 0.01)
    return words.join(often, "item", "left_semi").agg(F.count(F.lit(1)).alias("kept")).crossJoin(words.join(often, "item", "left_anti").agg(F.count(F.lit(1)).alias("rest")))


add("semi_anti_items", _semi, f"WITH {SQL_WORDS}, o AS ({sql_exact('words', 0.01)}) SELECT count(*) FILTER (item IN (SELECT item FROM o)) AS kept, count(*) FILTER (item NOT IN (SELECT item FROM o)) AS rest FROM words")
add("nation_support", lambda spark, d: relational.support_rollup(table(spark, d, "customer").join(table(spark, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(table(spark, d, "region"), F.col("n_regionkey") == F.col("r_regionkey")), ["r_name", "n_name"]), "SELECT r_name, n_name, count(*) AS cnt, CAST(grouping(r_name, n_name) AS INTEGER) AS gid FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
add("label_support", lambda spark, d: table(spark, d, "documents").join(table(spark, d, "labels"), "doc_id").groupBy("quality", "toxic").agg(F.count(F.lit(1)).alias("docs"), F.sum(F.size(streams.tokens(F.col("text")))).alias("words")), f"SELECT quality, toxic, count(*) AS docs, CAST(sum(len(regexp_extract_all(lower(text), {_W}))) AS BIGINT) AS words FROM documents JOIN labels USING (doc_id) GROUP BY ALL")


def _udtf(spark: SparkSession, d: str) -> DataFrame:
    view = f"events_{uuid.uuid4().hex[:8]}"
    table(spark, d, "events").createOrReplaceTempView(view)
    return sql_surface.mine_by_group(spark, view, "event_type", "user_id", "event_id", 0.001)


# A group has fewer users than the pool has room for, so nothing is ever pruned.
add("udtf_frequent_items", _udtf, f"SELECT CAST(user_id AS VARCHAR) AS item, count(*) AS cnt FROM events JOIN (SELECT event_type, count(*) AS n FROM events GROUP BY event_type) USING (event_type) GROUP BY event_type, user_id, n HAVING count(*) >= {b.min_count_sql('n', 0.001)}")

# ---- streams -------------------------------------------------------------------------------------


def _event_files(spark: SparkSession, d: str) -> str:
    """The events as a folder of files in order of time."""
    path = f"{checkpoint_folder(spark)}/events-{uuid.uuid4().hex}"
    table(spark, d, "events").repartitionByRange(6, "ts").sortWithinPartitions("ts").write.parquet(path)
    return path


def _windowed(kind: Callable[[DataFrame], DataFrame], mode: str = "complete") -> Query:
    def run(spark: SparkSession, d: str) -> DataFrame:
        path = _event_files(spark, d)
        events = live.timed_events(stream_table(spark, path, "events", 2), "40 days")
        return live.replay(kind(events), f"w_{uuid.uuid4().hex[:8]}", f"{path}-state", mode)

    return run


def _stamped(df: DataFrame) -> DataFrame:
    return df.withColumns({c: F.date_format(c, "yyyy-MM-dd HH:mm") for c in ("start", "end") if c in df.columns})


add("tumbling_events", lambda spark, d: _stamped(_windowed(live.tumbling)(spark, d)), "SELECT strftime(time_bucket(INTERVAL 1 DAY, ts), '%Y-%m-%d %H:%M') AS start, event_type, count(*) AS cnt FROM events GROUP BY ALL")
add(
    "sliding_events",
    lambda spark, d: _stamped(_windowed(live.sliding)(spark, d)),
    "SELECT strftime(time_bucket(INTERVAL 12 HOURS, ts) - to_hours(12 * k), '%Y-%m-%d %H:%M') AS start, event_type, count(*) AS cnt FROM events, (VALUES (0), (1)) AS t(k) GROUP BY ALL",
)
add(
    "session_events",
    lambda spark, d: live.sessions(table(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))).groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"), F.max("cnt").alias("longest")),
    """SELECT user_id, count(*) AS sessions, max(c) AS longest FROM (SELECT user_id, s, count(*) AS c FROM (SELECT user_id, sum(f) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM (
    SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 30 MINUTES THEN 0 ELSE 1 END AS f FROM events)) GROUP BY ALL) GROUP BY user_id""",
)


def _deduped(spark: SparkSession, d: str) -> DataFrame:
    path = f"{checkpoint_folder(spark)}/events-{uuid.uuid4().hex}"
    events = table(spark, d, "events")
    events.unionByName(events.where(F.col("event_id") % 50 == 0)).write.parquet(path)
    rows = live.deduplicated(live.timed_events(stream_table(spark, path, "events", 100), "40 days"))
    return live.replay(rows, f"u_{uuid.uuid4().hex[:8]}", f"{path}-state").groupBy("event_type").agg(F.count(F.lit(1)).alias("cnt"))


add("dedupe_events", _deduped, "SELECT event_type, count(*) AS cnt FROM events GROUP BY event_type")


def _live_items(spark: SparkSession, d: str) -> DataFrame:
    """Users of the event stream, numbered as they come; the pool after the last micro-batch."""
    path = f"{checkpoint_folder(spark)}/users-{uuid.uuid4().hex}"
    streams.users(spark, d).repartitionByRange(4, "seq").write.parquet(path)
    rows = spark.readStream.schema("seq long, item string").option("maxFilesPerTrigger", 1).parquet(path)
    q = live.replay(live.stream_items(rows, 0.002, DELTA, 4), f"i_{uuid.uuid4().hex[:8]}", f"{path}-state", "update")
    last = F.max("n").over(Window.partitionBy("shard"))
    return q.withColumn("last", last).where(F.col("n") == F.col("last")).select("item", "cnt").distinct().where(F.col("cnt") >= b.min_count(0.002, table(spark, d, "events").count()))


add("stream_items_users", _live_items)


def _live_itemsets(spark: SparkSession, d: str) -> DataFrame:
    """User-days in files, a segment for each; the fold's state after the last one."""
    path = f"{checkpoint_folder(spark)}/days-{uuid.uuid4().hex}"
    baskets.user_days(spark, d).repartitionByRange(3, "seq").select("items").write.parquet(path)
    fold = live.SegmentFold(spark, f"{path}-fold", 0.1, DELTA)
    rows = spark.readStream.schema("items array<string>").option("maxFilesPerTrigger", 1).parquet(path)
    q = rows.writeStream.foreachBatch(fold).option("checkpointLocation", f"{path}-state").trigger(availableNow=True).start()
    q.awaitTermination()
    return keyed(fold.result(q.lastProgress["batchId"]))


add("stream_itemsets_days", _live_itemsets)

# ---- experiments ---------------------------------------------------------------------------------

for _name, _run in workloads.WORKLOADS.items():
    add(_name, lambda spark, d, run=_run: run(spark, d))


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Itemsets of sentence baskets, mined by segments."""
    return keyed(itemsets.chernoff_itemsets(cut(baskets.sentences(spark, sf_dir)), 0.02, DELTA))


# ---- statistics ----------------------------------------------------------------------------------


def _price_statistics(spark: SparkSession, d: str) -> DataFrame:
    """Regression, correlation and exact percentiles of prices, by flag."""
    x, y = F.col("l_quantity"), F.col("l_extendedprice")
    return table(spark, d, "lineitem").groupBy("l_returnflag").agg(
        F.regr_count(y, x).alias("n"),
        F.round(F.regr_slope(y, x), 3).alias("slope"),
        F.round(F.regr_intercept(y, x), 2).alias("intercept"),
        F.round(F.corr(x, y), 6).alias("corr"),
        F.round(F.percentile(y, 0.5), 4).alias("median"),
        F.round(F.percentile(y, 0.9), 4).alias("p90"),
    )


add(
    "price_statistics",
    _price_statistics,
    "SELECT l_returnflag, CAST(regr_count(l_extendedprice, l_quantity) AS BIGINT) AS n, round(regr_slope(l_extendedprice, l_quantity), 3) AS slope, round(regr_intercept(l_extendedprice, l_quantity), 2) AS intercept, "
    "round(corr(l_quantity, l_extendedprice), 6) AS corr, round(quantile_cont(l_extendedprice, 0.5), 4) AS median, round(quantile_cont(l_extendedprice, 0.9), 4) AS p90 FROM lineitem GROUP BY l_returnflag",
)
