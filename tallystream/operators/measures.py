"""Accuracy and cost of a mined result against the exact one."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.bounds import min_count
from ..functions.bounds import fit_c_max as fit_c_max  # noqa: F401  the pool constant is a measure too


def ratio(a: Column, b: Column) -> Column:
    """a / b to six digits; null where b is zero."""
    return F.when(b > 0, F.round(a / b, 6))


def compared(truth: DataFrame, mined: DataFrame, key: str) -> DataFrame:
    """(key, true_cnt, mined_cnt): both results side by side."""
    t = truth.select(key, F.col("cnt").alias("true_cnt"))
    m = mined.select(key, F.col("cnt").alias("mined_cnt"))
    return t.join(m, key, "full_outer")


def accuracy(truth: DataFrame, mined: DataFrame, key: str = "item") -> DataFrame:
    """One row: true_size, mined_size, hits, recall and precision over both result sets."""
    both = compared(truth, mined, key)
    size = lambda c: F.sum(c.cast("long"))
    t, m = F.col("true_cnt").isNotNull(), F.col("mined_cnt").isNotNull()
    r = both.agg(*[F.coalesce(size(c), F.lit(0)).alias(n) for c, n in ((t, "true_size"), (m, "mined_size"), (t & m, "hits"))])
    return r.withColumn("recall", ratio(F.col("hits"), F.col("true_size"))).withColumn("precision", ratio(F.col("hits"), F.col("mined_size")))


def recall(truth: DataFrame, mined: DataFrame, key: str = "item") -> float | None:
    return accuracy(truth, mined, key).first().recall


def precision(truth: DataFrame, mined: DataFrame, key: str = "item") -> float | None:
    return accuracy(truth, mined, key).first().precision


def sizes(truth: DataFrame, mined: DataFrame, key: str = "item") -> DataFrame:
    return accuracy(truth, mined, key).select("true_size", "mined_size")


def by_level(truth: DataFrame, mined: DataFrame) -> DataFrame:
    """The same for each itemset length, and for all lengths together (k null)."""
    t = truth.select("items", F.lit(1).alias("t"))
    both = t.join(mined.select("items", F.lit(1).alias("m")), "items", "full_outer").withColumn("k", F.size("items"))
    hit = F.coalesce(F.col("t") * F.col("m"), F.lit(0))
    r = both.rollup("k").agg(F.coalesce(F.sum("t"), F.lit(0)).alias("true_size"), F.coalesce(F.sum("m"), F.lit(0)).alias("mined_size"), F.sum(hit).alias("hits"))
    return r.withColumn("recall", ratio(F.col("hits"), F.col("true_size"))).withColumn("precision", ratio(F.col("hits"), F.col("mined_size")))


def exact_count_rate(counts: DataFrame, mined: DataFrame, key: str = "item") -> DataFrame:
    """Share of the mined patterns whose count is the true one; ``counts`` holds all true counts."""
    both = compared(counts, mined, key).where(F.col("mined_cnt").isNotNull())
    return both.agg(F.round(F.avg((F.col("true_cnt") == F.col("mined_cnt")).cast("double")), 6).alias("exact_count_rate"))


def max_undercount(counts: DataFrame, mined: DataFrame, n: int, key: str = "item") -> DataFrame:
    """Largest part of all arrivals by which a mined count is short."""
    both = compared(counts, mined, key).where(F.col("mined_cnt").isNotNull())
    return both.agg(F.round(F.max((F.col("true_cnt") - F.col("mined_cnt")) / F.lit(float(n))), 9).alias("max_undercount"))


def critical_region(counts: DataFrame, n: int, s: float, eps: float) -> DataFrame:
    """Patterns from s - eps to below s, and frequent ones."""
    low, high = min_count(s - eps, n), min_count(s, n)
    c = F.col("cnt")
    return counts.agg(
        F.coalesce(F.sum(((c >= low) & (c < high)).cast("long")), F.lit(0)).alias("in_region"),
        F.coalesce(F.sum((c >= high).cast("long")), F.lit(0)).alias("above"),
    )


def predicted_precision(above: int, in_region: int) -> float | None:
    """Precision of an exact miner that reports the whole critical region."""
    return above / (above + in_region) if above + in_region else None


def region_errors(counts: DataFrame, mined: DataFrame, n: int, s: float, eps: float, key: str = "item") -> DataFrame:
    """False positives from s - eps to s and false negatives from s to s + eps."""
    low, mid, high = (min_count(x, n) for x in (s - eps, s, s + eps))
    both = compared(counts, mined, key)
    t, got = F.col("true_cnt"), F.col("mined_cnt").isNotNull()
    return both.agg(
        F.coalesce(F.sum(((t >= low) & (t < mid) & got).cast("long")), F.lit(0)).alias("false_pos_near"),
        F.coalesce(F.sum(((t >= mid) & (t <= high) & ~got).cast("long")), F.lit(0)).alias("false_neg_near"),
    )


def max_counters(spans: DataFrame, block: int = 4096) -> DataFrame:
    """Most entries held at once, from (start, end) of each entry's life in epochs, both included.

    Each life adds one at its start and takes one behind its end; sums run over the epochs with a
    change, in blocks first and then over the blocks.
    """
    change = F.explode(F.array(F.struct(F.col("start").alias("epoch"), F.lit(1).alias("d")), F.struct((F.col("end") + 1).alias("epoch"), F.lit(-1).alias("d"))))
    return most_held(spans.select(change.alias("x")).select("x.*"), block)


def most_held(changes: DataFrame, block: int = 4096) -> DataFrame:
    """The same from (epoch, d): by how many the entries change in an epoch."""
    from pyspark.sql.window import Window

    by = changes.groupBy("epoch").agg(F.sum("d").alias("d")).withColumn("block", F.floor(F.col("epoch") / block))
    run = by.withColumn("run", F.sum("d").over(Window.partitionBy("block").orderBy("epoch")))
    blocks = run.groupBy("block").agg(F.sum("d").alias("d"), F.max("run").alias("most"))
    before = F.sum("d").over(Window.orderBy("block")) - F.col("d")
    return blocks.select((before + F.col("most")).alias("held")).agg(F.max("held").alias("max_counters"))


def order_spread(reports: DataFrame) -> DataFrame:
    """How much recall, precision and counters differ over arrival orders, by method."""
    gap = lambda c: F.round(F.max(c) - F.min(c), 6).alias(f"{c}_spread")
    return reports.groupBy("method").agg(gap("recall"), gap("precision"), (F.max("max_counters") - F.min("max_counters")).alias("counters_spread"))


def pool_constants(s: float, delta: float, largest: int) -> dict[str, float]:
    """c_max and b_max of one run, and the pool bound that c_max gives."""
    from ..functions.bounds import itemset_pool_bound, pool_bound

    c = largest * s**3
    return {"c_max": c, "b_max": largest / pool_bound(s, delta), "u_f": itemset_pool_bound(s, delta, c)[1]}


def timed(make: Callable[[], DataFrame]) -> tuple[float, DataFrame]:
    """Seconds of one run from source to sink."""
    start = time.perf_counter()
    df = make()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - start, df
