"""Sketch-based item miners: signed-hash sketch, bitwise group testing, and what Spark brings along."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.bounds import min_count
from ..functions.hashing import uint32
from .exact import item_counts


def _cell(item: Column, row: int, width: int) -> Column:
    return F.pmod(uint32(item, f"cell{row}"), F.lit(width))


def _sign(item: Column, row: int) -> Column:
    return F.lit(1) - 2 * F.pmod(uint32(item, f"sign{row}"), F.lit(2))


def count_sketch(stream: DataFrame, width: int, depth: int) -> DataFrame:
    """(r, c, v): signed sums by row and cell. Sketches of parts of a stream add up."""
    counts = item_counts(stream)  # equal items share their cells, so they are summed first
    rows = F.explode(F.array(*[F.struct(F.lit(r).alias("r"), _cell(F.col("item"), r, width).alias("c"), (_sign(F.col("item"), r) * F.col("cnt")).alias("v")) for r in range(depth)]))
    return counts.select(rows.alias("x")).groupBy("x.r", "x.c").agg(F.sum("x.v").alias("v"))


def count_sketch_items(stream: DataFrame, top: int, width: int = 1024, depth: int = 5) -> DataFrame:
    """(item, est): the so many items with the largest median estimates; depth must be odd."""
    if depth % 2 == 0:
        raise ValueError("the median needs an odd depth")
    sketch = count_sketch(stream, width, depth)
    items = stream.select("item").distinct()
    asked = items.select("item", F.explode(F.array(*[F.struct(F.lit(r).alias("r"), _cell(F.col("item"), r, width).alias("c"), _sign(F.col("item"), r).alias("g")) for r in range(depth)])).alias("x"))
    asked = asked.select("item", "x.*").join(F.broadcast(sketch), ["r", "c"])  # width * depth cells
    est = asked.groupBy("item").agg(F.array_sort(F.collect_list((F.col("g") * F.col("v")).cast("long"))).alias("e"))
    return est.select("item", F.get("e", F.lit(depth // 2)).alias("est")).orderBy(F.desc("est"), "item").limit(top)


def group_test_items(stream: DataFrame, s: float, bits: int, width: int = 2048, depth: int = 3, total: int | None = None) -> DataFrame:
    """(item, est) of whole-number items below 2**bits: each cell counts its arrivals in all and by
    bit; a cell with a single heavy item spells it, and the item must fall into the cell and be heavy
    in every row."""
    n = stream.count() if total is None else total
    least = min_count(s, n)
    counts = item_counts(stream.select(F.col("item").cast("long").cast("string").alias("item"))).withColumn("x", F.col("item").cast("long"))
    rows = counts.select("x", "cnt", "item", F.explode(F.array(*[F.struct(F.lit(r).alias("r"), _cell(F.col("item"), r, width).alias("c")) for r in range(depth)])).alias("p"))
    ones = [F.sum(F.when(F.shiftright("x", b).bitwiseAND(1) == 1, F.col("cnt")).otherwise(0)).alias(f"b{b}") for b in range(bits)]
    cells = rows.groupBy("p.r", "p.c").agg(F.sum("cnt").alias("all"), *ones)
    heavy = cells.where(F.col("all") >= least)
    spelt = sum((F.when(2 * F.col(f"b{b}") > F.col("all"), 1 << b).otherwise(0) for b in range(bits)), F.lit(0)).cast("long")
    found = heavy.select(spelt.cast("string").alias("item"), "r", "c").distinct().select("item").distinct()
    asked = found.select("item", F.explode(F.array(*[F.struct(F.lit(r).alias("r"), _cell(F.col("item"), r, width).alias("c")) for r in range(depth)])).alias("p"))
    checked = asked.select("item", "p.*").join(heavy.select("r", "c", "all"), ["r", "c"]).groupBy("item").agg(F.count(F.lit(1)).alias("k"), F.min("all").alias("est"))
    return checked.where(F.col("k") == depth).select("item", "est")


def builtin_freq_items(stream: DataFrame, s: float) -> DataFrame:
    """(item): Spark's own one-pass miner, which may report too much."""
    return stream.freqItems(["item"], s).select(F.explode("item_freqItems").alias("item"))


def approx_top(stream: DataFrame, k: int) -> DataFrame:
    """(item, est): Spark's top-k sketch."""
    return stream.agg(F.expr(f"approx_top_k(item, {k})").alias("t")).select(F.explode("t").alias("x")).select("x.item", F.col("x.count").alias("est"))


def min_sketch_estimate(stream: DataFrame, item: str, eps: float = 0.001, confidence: float = 0.99, seed: int = 1) -> DataFrame:
    """(bytes): the serialised Count-Min sketch of the stream, ready to be merged."""
    return stream.agg(F.count_min_sketch("item", F.lit(eps), F.lit(confidence), F.lit(seed)).alias(item))


def domain_size(stream: DataFrame) -> DataFrame:
    """Distinct items: exactly, by HyperLogLog, and by a sketch that merges."""
    return stream.agg(
        F.countDistinct("item").alias("exact"),
        F.approx_count_distinct("item", 0.02).alias("approx"),
        F.hll_sketch_estimate(F.hll_sketch_agg("item")).alias("sketch"),
    )
