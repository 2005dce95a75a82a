"""Exact frequent items and itemsets, and the level-wise search that the other itemset miners share."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from itertools import count

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.bounds import min_count
from ..sources.arrivals import cut


def item_counts(stream: DataFrame) -> DataFrame:
    return stream.where(F.col("item").isNotNull()).groupBy("item").agg(F.count(F.lit(1)).alias("cnt"))


def exact_items(stream: DataFrame, s: float, total: int | None = None) -> DataFrame:
    """(item, cnt) of the items with at least s of all arrivals."""
    n = stream.count() if total is None else total
    return item_counts(stream).where(F.col("cnt") >= min_count(s, n))


def levels(baskets: DataFrame, keep: Callable[[int, DataFrame], DataFrame], max_len: int | None = None, by: tuple[str, ...] = (), budget: int | None = None) -> list[DataFrame]:
    """Level-wise search: the kept (``by``..., items, cnt) of each length.

    ``keep(k, counts)`` gets the counts of the candidates of length k, with the columns ``by`` and
    items, and returns those that stay. An occurrence of a set of length k + 1 is a pair of
    occurrences of kept sets of length k in one basket that differ in their last item, so only sets
    whose two halves were kept are ever counted. It ends at the first length that keeps none, or at
    ``max_len`` if there is one. ``budget`` bounds the kept sets of a level in all; beyond it the
    search fails instead of dropping any.
    """
    key = [*by, "seq"]
    rows = baskets.select(*key, F.explode("items").alias("last"))
    occ = rows.select(*key, F.array("last").alias("items"), F.array().cast("array<string>").alias("prefix"), "last")
    out: list[DataFrame] = []
    for k in count(1) if max_len is None else range(1, max_len + 1):
        if k > 1:
            left = occ.select(*key, "prefix", F.col("items").alias("left"), F.col("last").alias("_a"))
            right = occ.select(*key, "prefix", F.col("last").alias("_b"))
            pairs = left.join(right, [*key, "prefix"]).where(F.col("_a") < F.col("_b"))
            occ = pairs.select(*key, F.concat("left", F.array("_b")).alias("items"), F.col("left").alias("prefix"), F.col("_b").alias("last"))
        counts = occ.groupBy(*by, "items").agg(F.count(F.lit(1)).alias("cnt"))
        kept = cut(keep(k, counts))
        size = kept.count()
        if budget is not None and size > budget:
            raise RuntimeError(f"{size} itemsets of length {k} are over the budget of {budget}; raise the support or set max_len")
        if not size:
            break
        out.append(kept)
        if k != max_len:
            occ = cut(occ.join(kept.select(*by, "items"), [*by, "items"], "left_semi").select(*key, "items", "prefix", "last"))
    return out


def stacked(parts: list[DataFrame], like: DataFrame) -> DataFrame:
    """The levels one under another; an empty table of the same columns if there are none."""
    if not parts:
        return like.limit(0)
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def exact_itemsets(baskets: DataFrame, s: float, max_len: int | None = None, total: int | None = None, budget: int | None = 2_000_000) -> DataFrame:
    """(items, k, cnt) of the itemsets, of every length or of up to max_len items, in at least s of all baskets.

    Mined in parts of the baskets, a task each, and counted in the others; ``budget`` bounds the sets
    of a length, as in ``levels``.
    """
    from .itemsets import partitioned_itemsets

    n = baskets.count() if total is None else total
    found = cut(partitioned_itemsets(baskets, s, max_len, n))
    for k, size in found.groupBy("k").count().collect() if budget is not None else []:
        if size > budget:
            raise RuntimeError(f"{size} itemsets of length {k} are over the budget of {budget}; raise the support or set max_len")
    return found


def with_items(baskets: DataFrame, least: int) -> DataFrame:
    """(seq, items) of what baskets hold of the items that are in ``least`` of them or more; no set
    with another item is in so many. Baskets without any are left out."""
    counts = baskets.select(F.explode("items").alias("item")).groupBy("item").agg(F.count(F.lit(1)).alias("cnt"))
    names = pa.array(sorted(r[0] for r in counts.where(F.col("cnt") >= least).select("item").collect()), pa.string())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            items = b.column(1)
            flat = items.flatten()
            stay = pc.is_in(flat, value_set=names)
            sizes = np.bincount(pc.list_parent_indices(items).filter(stay), minlength=b.num_rows)
            lists = pa.ListArray.from_arrays(pa.array(np.r_[0, np.cumsum(sizes)], pa.int32()), flat.filter(stay))
            some = pa.array(sizes > 0)
            yield pa.RecordBatch.from_arrays([b.column(0).filter(some), lists.filter(some)], ["seq", "items"])

    return baskets.select("seq", "items").mapInArrow(run, "seq long, items array<string>")


def _none(baskets: DataFrame) -> DataFrame:
    return baskets.select("items", F.lit(0).cast("long").alias("cnt"))


def fp_growth_itemsets(baskets: DataFrame, s: float) -> DataFrame:
    """The same, of every length, by the FP-growth of the machine-learning library."""
    from pyspark.ml.fpm import FPGrowth

    found = FPGrowth(itemsCol="items", minSupport=max(1e-12, s - 1e-12)).fit(baskets.select("items")).freqItemsets
    return found.select(F.array_sort("items").alias("items"), F.size("items").alias("k"), F.col("freq").alias("cnt"))


def naive_itemsets(baskets: DataFrame, max_items: int = 15) -> DataFrame:
    """(items, cnt) of all itemsets that occur: one counter for each subset of each basket."""
    if baskets.where(F.size("items") > max_items).limit(1).count():
        raise ValueError(f"a basket has more than {max_items} items")
    grown = F.aggregate("items", F.array(F.array().cast("array<string>")), lambda acc, x: F.concat(acc, F.transform(acc, lambda p: F.concat(p, F.array(x)))))
    rows = baskets.select(F.explode(F.filter(grown, lambda p: F.size(p) > 0)).alias("items"))
    return rows.groupBy("items").agg(F.count(F.lit(1)).alias("cnt"))


def itemset_key(items: Column, sep: str = "|") -> Column:
    return F.array_join(items, sep)
