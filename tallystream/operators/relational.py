"""Operators around the miners: joins, cubes, rankings, look-ups and set operations on their results."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def support_cube(rows: DataFrame, dims: list[str]) -> DataFrame:
    """Counts over every combination of the dimensions, with the grouping number."""
    return rows.cube(*dims).agg(F.count(F.lit(1)).alias("cnt"), F.grouping_id().cast("int").alias("gid"))


def support_rollup(rows: DataFrame, dims: list[str]) -> DataFrame:
    return rows.rollup(*dims).agg(F.count(F.lit(1)).alias("cnt"), F.grouping_id().cast("int").alias("gid"))


def grouping_sets_support(rows: DataFrame, sets: list[list[str]], dims: list[str]) -> DataFrame:
    return rows.groupingSets([[F.col(c) for c in s] for s in sets], *[F.col(c) for c in dims]).agg(F.count(F.lit(1)).alias("cnt"), F.grouping_id().cast("int").alias("gid"))


def rank_items(counts: DataFrame, by: list[str], tiles: int = 4) -> DataFrame:
    """All rankings of the items of each group by count."""
    w = Window.partitionBy(*by).orderBy(F.desc("cnt"), "item")
    ties = Window.partitionBy(*by).orderBy(F.desc("cnt"))
    return counts.select(
        *by,
        "item",
        "cnt",
        F.row_number().over(w).alias("rn"),
        F.rank().over(ties).alias("rnk"),
        F.dense_rank().over(ties).alias("drnk"),
        F.ntile(tiles).over(w).alias("tile"),
        F.round(F.percent_rank().over(ties), 6).alias("prank"),
    )


def top_per_group(counts: DataFrame, by: list[str], k: int) -> DataFrame:
    w = Window.partitionBy(*by).orderBy(F.desc("cnt"), "item")
    return counts.withColumn("rn", F.row_number().over(w)).where(F.col("rn") <= k)


def top_lateral(groups: DataFrame, counts: DataFrame, key: str, k: int) -> DataFrame:
    """The same by a lateral join from the groups."""
    inner = counts.where(F.col(key) == F.col(f"g_{key}").outer()).orderBy(F.desc("cnt"), "item").limit(k).select("item", "cnt")
    return groups.select(F.col(key).alias(f"g_{key}")).lateralJoin(inner)


def running_support(daily: DataFrame, key: str, order: str, days: int = 3) -> DataFrame:
    """Running totals, gaps and sums over a moving range of days of a count by day."""
    w = Window.partitionBy(key).orderBy(order)
    number = F.datediff(F.col(order), F.lit("2000-01-01"))
    moving = Window.partitionBy(key).orderBy(number).rangeBetween(-(days - 1), 0)
    return daily.select(
        key,
        order,
        "cnt",
        F.sum("cnt").over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("running"),
        F.sum("cnt").over(moving).alias("moving"),
        F.datediff(F.col(order), F.lag(order).over(w)).alias("gap"),
        (F.lead("cnt").over(w) - F.col("cnt")).alias("step"),
    )


def range_join(points: DataFrame, ranges: DataFrame, value: str, low: str, high: str, width: int) -> DataFrame:
    """Rows of ``points`` with low <= value < high: ranges are cut at multiples of ``width``, so the
    join has an equality to hash on and no nested loop."""
    p = points.withColumn("_cell", F.floor(F.col(value) / width))
    r = ranges.withColumn("_cell", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor((F.col(high) - 1) / width))))
    return p.join(r, "_cell").where((F.col(value) >= F.col(low)) & (F.col(value) < F.col(high))).drop("_cell")


def asof_join(left: DataFrame, right: DataFrame, by: str, at: str, right_at: str, value: str) -> DataFrame:
    """Last ``value`` of ``right`` at or before each row of ``left``: one sort over both, no join."""
    cols = left.columns
    a = left.withColumns({"_t": F.col(at), "_side": F.lit(1), "_v": F.lit(None).cast(right.schema[value].dataType)})
    b = right.select(F.col(by), F.col(right_at).alias("_t"), F.lit(0).alias("_side"), F.col(value).alias("_v"))
    both = a.unionByName(b, allowMissingColumns=True)
    w = Window.partitionBy(by).orderBy("_t", "_side").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn(value, F.last("_v", ignorenulls=True).over(w)).where(F.col("_side") == 1).select(*cols, value)


def diff_sets(truth: DataFrame, mined: DataFrame, key: str) -> DataFrame:
    """(key, kind): hits, false positives and misses by set operations."""
    t, m = truth.select(key), mined.select(key)
    hits = t.intersect(m).withColumn("kind", F.lit("hit"))
    extra = m.exceptAll(t).withColumn("kind", F.lit("false-positive"))
    return hits.unionByName(extra).unionByName(t.subtract(m).withColumn("kind", F.lit("missed")))


def encode_items(stream: DataFrame) -> tuple[DataFrame, DataFrame]:
    """The stream with whole-number items, most frequent first, and the dictionary (item, iid).

    Ranks are given within ranges of counts, so no single task orders all items.
    """
    from ..sources.arrivals import with_seq

    counts = stream.groupBy("item").agg(F.count(F.lit(1)).alias("cnt"))
    ranked = with_seq(counts.withColumn("_c", -F.col("cnt")), ["_c", "item"])
    book = ranked.select("item", F.col("seq").alias("iid"))
    return stream.join(book, "item").drop("item"), book


def sampled(df: DataFrame, share: float | dict, by: str | None = None, seed: int = 7) -> DataFrame:
    """Bernoulli sample: one share for all rows, or a share for each value of ``by``.

    One share holds in every stratum, however many there are, null among them; of a dict, strata that
    it does not name are left out.
    """
    if not isinstance(share, dict):
        return df.sample(False, share, seed)
    if by is None:
        raise ValueError("shares by stratum need the column that tells the strata")
    wanted = F.create_map(*[F.lit(x) for k, v in share.items() if k is not None for x in (k, float(v))]) if set(share) - {None} else None
    own = F.lit(0.0) if wanted is None else F.coalesce(F.element_at(wanted, F.col(by)), F.lit(0.0))
    return df.where(F.rand(seed) < F.when(F.col(by).isNull(), float(share.get(None, 0.0))).otherwise(own))

