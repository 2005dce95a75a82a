"""Error-bounded item miners that may report too much: lossy counting and sticky sampling."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.bounds import HAIR, MiningParams
from ..functions.hashing import unit

#: Arrivals whose counts by bucket are packed at a time.
PACK = 1 << 20


def width(eps: float) -> int:
    """Arrivals of a bucket."""
    return math.ceil(1 / eps - HAIR)


def reported(s: float, eps: float, n: int) -> int:
    """Least count that an error-bounded miner reports."""
    return math.ceil((s - eps) * n - HAIR)


def lossy_entries(stream: DataFrame, eps: float, total: int | None = None) -> DataFrame:
    """(item, cnt, delta): the entries of lossy counting after the last arrival.

    Let S be an item's count so far less the buckets so far. Its entry lives after a bucket exactly
    if S is above its own least value until then (or 0), and its count began anew where that least
    value was last reached. So two window sums by item replace the pass over the buckets; between two
    buckets with the item S only falls, so the lowest point of a gap is just before the next one.
    """
    w = width(eps)
    n = stream.count() if total is None else total
    full = n // w
    b = F.floor((F.col("seq") - 1) / w) + 1
    counts = stream.groupBy("item", b.cast("long").alias("b")).agg(F.count(F.lit(1)).alias("c"))
    by = Window.partitionBy("item").orderBy("b")
    rows = counts.withColumn("cum", F.sum("c").over(by)).withColumn("next", F.lead("b").over(by))
    # Lowest points before this bucket: just before it, and at the end of each one earlier.
    before = F.col("cum") - F.col("c") - (F.col("b") - 1)
    rows = rows.withColumn("dip", before).withColumn("low", F.least(F.lit(0), F.min("dip").over(by)))
    # The count starts from the last bucket before which the entry was gone.
    new = F.col("dip") <= F.col("low")
    rows = rows.select("item", "b", "cum", "next", F.last(F.when(new, F.struct("b", (F.col("cum") - F.col("c")).alias("base"))), ignorenulls=True).over(by).alias("start"))
    found = rows.where(F.col("next").isNull())
    f = F.col("cum") - F.col("start.base")
    delta = F.col("start.b") - 1
    alive = F.when(F.col("b") > full, F.lit(True)).otherwise(f + delta > full)
    return found.where(alive).select("item", f.alias("cnt"), delta.alias("delta"))


def _bucket_counts(w: int):
    """(item, b, c): an item's buckets and its counts in them, a row for each item of so many arrivals."""

    def packed(held: list[pa.RecordBatch]) -> pa.RecordBatch:
        t = pa.Table.from_batches(held).combine_chunks()
        items = t.column(1).combine_chunks().dictionary_encode(null_encoding="encode")
        b = (t.column(0).to_numpy() - 1) // w + 1
        low, span = int(b.min()), int(b.max() - b.min()) + 1
        keys, counts = np.unique(items.indices.to_numpy().astype(np.int64) * span + (b - low), return_counts=True)
        code, at = np.divmod(keys, span)
        ends = pa.array(np.searchsorted(code, np.arange(len(items.dictionary) + 1)).astype(np.int32))
        lists = [pa.ListArray.from_arrays(ends, pa.array(x)) for x in (at + low, counts.astype(np.int32))]
        return pa.RecordBatch.from_arrays([items.dictionary, *lists], ["item", "b", "c"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, rows = [], 0
        for b in batches:
            held.append(b)
            rows += b.num_rows
            if rows >= PACK:
                yield packed(held)
                held, rows = [], 0
        if rows:
            yield packed(held)

    return run


def _lossy_lives(full: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        items, found, change = [], [], np.zeros(full + 2, np.int64)

        def fold(item: str | None, b: np.ndarray, c: np.ndarray) -> None:
            if (np.diff(b) <= 0).any():  # packed in more than one place
                b, where = np.unique(b, return_inverse=True)
                c = np.bincount(where, c, len(b)).astype(np.int64)
            cum = np.cumsum(c, dtype=np.int64)
            dip = cum - c - (b - 1)
            low = np.minimum(np.minimum.accumulate(dip), 0)
            k = int(np.flatnonzero(dip <= low)[-1])
            cnt, delta = int(cum[-1] - cum[k] + c[k]), int(b[k]) - 1
            if b[-1] > full or cnt + delta > full:
                items.append(item)
                found.append((cnt, delta))
            left = cum - b - low
            end = np.minimum(np.minimum(b + left - 1, np.r_[b[1:] - 1, full]), full)
            alive = (left > 0) & (b <= end)
            np.add.at(change, b[alive], 1)
            np.subtract.at(change, end[alive] + 1, 1)

        last, bs, cs = None, [], []
        for batch in batches:
            names = batch.column(0).to_pylist()
            (b, to), (c, _) = [(x.values.to_numpy(), x.offsets.to_numpy()) for x in (batch.column(1), batch.column(2))]
            for i, name in enumerate(names):
                if bs and name != last:
                    fold(last, np.concatenate(bs), np.concatenate(cs))
                    bs, cs = [], []
                last = name
                bs.append(b[to[i] : to[i + 1]])
                cs.append(c[to[i] : to[i + 1]])
        if bs:
            fold(last, np.concatenate(bs), np.concatenate(cs))
        at, gap = np.flatnonzero(change), [None] * len(items)
        none = [None] * len(at)
        cols = [[x[k] for x in found] for k in (0, 1)]
        arrays = [pa.array(items + none, pa.string()), *[pa.array(c + none, pa.int64()) for c in cols], *[pa.array(gap + c.tolist(), pa.int64()) for c in (at, change[at])]]
        yield pa.RecordBatch.from_arrays(arrays, ["item", "cnt", "delta", "epoch", "d"])

    return run


def lossy_history(stream: DataFrame, eps: float, total: int | None = None) -> DataFrame:
    """(item, cnt, delta, epoch, d): the rows of ``lossy_entries``, and beside them, with a count of
    null, by how many the entries held at the end of bucket ``epoch`` are more than a bucket before.

    The same sums, but counts travel packed, an item's buckets of many arrivals in a row: where most
    items are rare, there are nearly as many counts as arrivals. An item's rows have one entry a bucket
    at most for each place it was packed in.
    """
    n = stream.count() if total is None else total
    w = width(eps)
    packed = stream.select("seq", "item").mapInArrow(_bucket_counts(w), "item string, b array<bigint>, c array<int>")
    dealt = packed.repartition("item").sortWithinPartitions("item")
    return dealt.mapInArrow(_lossy_lives(n // w), "item string, cnt long, delta long, epoch long, d long")


def lossy_items(stream: DataFrame, s: float, eps: float, total: int | None = None, mode: str = "window") -> DataFrame:
    """(item, cnt) that lossy counting reports: no frequent item is missing, counts are short by eps*n
    at most, and nothing below (s - eps)*n is in it."""
    MiningParams(s, 0.5, eps)
    n = stream.count() if total is None else total
    rows = lossy_entries(stream, eps, n) if mode == "window" else lossy_sequential(stream, eps)
    return rows.where(F.col("cnt") >= reported(s, eps, n)).select("item", "cnt")


def _lossy_pass(eps: float):
    w = width(eps)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        entries: dict[str, list[int]] = {}
        n = largest = 0
        for batch in batches:
            for item in batch.column(1).to_pylist():
                n += 1
                b = -(-n // w)
                if item in entries:
                    entries[item][0] += 1
                else:
                    entries[item] = [1, b - 1]
                    largest = max(largest, len(entries))
                if n % w == 0:
                    entries = {k: v for k, v in entries.items() if v[0] + v[1] > b}
        keys = list(entries)
        cols = [[entries[k][i] for k in keys] for i in (0, 1)]
        yield pa.RecordBatch.from_arrays([pa.array(keys, pa.string()), *[pa.array(c, pa.int64()) for c in (*cols, [largest] * len(keys))]], ["item", "cnt", "delta", "max_counters"])

    return run


def lossy_sequential(stream: DataFrame, eps: float) -> DataFrame:
    """The same entries by one ordered pass, for comparison."""
    ordered = stream.select("seq", "item").repartition(1).sortWithinPartitions("seq")
    return ordered.mapInArrow(_lossy_pass(eps), "item string, cnt long, delta long, max_counters long")


def sticky_span(s: float, eps: float, delta: float) -> int:
    """Arrivals t of which the first two make the first epoch."""
    return max(1, math.ceil(math.log(1 / (s * delta)) / eps))


def sticky_epochs(n: int, t: int) -> int:
    """Epochs that n arrivals reach: the first is 2t long, and each later one doubles the stream."""
    return 1 if n <= 2 * t else 1 + math.ceil(math.log2(n / (2 * t)) - 1e-12)


def epoch_column(seq: Column, t: int, epochs: int) -> Column:
    """Number of the epoch, by whole-number edges."""
    out = F.lit(0)
    for e in range(1, epochs):
        out = out + (seq > 2 * t * 2 ** (e - 1)).cast("int")
    return out


def _coin(item: Column, e: int, seed: str) -> Column:
    """Tails before the first head."""
    return F.floor(-F.log2(unit(F.concat_ws("/", item, F.lit(str(e))), f"{seed}-coin"))).cast("long")


def _skip(item: Column, e: int, seed: str) -> Column:
    """Arrivals that a missing item lets pass before it enters, at a rate of one in 2**e."""
    u = unit(F.concat_ws("/", item, F.lit(str(e))), f"{seed}-skip")
    return F.floor(F.log(u) / F.lit(math.log1p(-(2.0**-e)))).cast("long")


def sticky_history(stream: DataFrame, s: float, eps: float, delta: float, seed: str = "sticky", total: int | None = None) -> DataFrame:
    """(item, held): the count of every item's entry at the end of each epoch, 0 where it has none.

    Items are sampled independently, so each is a chain over the epochs with coins drawn from a hash
    of the item and the epoch: there are as many epochs as doublings of the stream.
    """
    t = sticky_span(s, eps, delta)
    n = stream.count() if total is None else total
    epochs = sticky_epochs(n, t)
    e = epoch_column(F.col("seq"), t, epochs)
    sums = [F.sum(F.when(e == k, 1).otherwise(0)).cast("long").alias(f"c{k}") for k in range(epochs)]
    counts = stream.groupBy("item").agg(*sums)
    item, zero = F.col("item"), F.lit(0).cast("long")
    steps = [F.struct(F.col(f"c{k}").alias("c"), (_coin(item, k, seed) if k else zero).alias("coin"), (_skip(item, k, seed) if k else zero).alias("skip")) for k in range(epochs)]

    def step(held, x):
        before = F.coalesce(F.try_element_at(held, F.lit(-1)), zero)
        kept = F.when(before > 0, F.greatest(zero, before - x.coin)).otherwise(zero)
        now = F.when(kept > 0, kept + x.c).otherwise(F.greatest(zero, x.c - x.skip))
        return F.concat(held, F.array(now))

    return counts.select("item", F.aggregate(F.array(*steps), F.array().cast("array<bigint>"), step).alias("held"))


def sticky_entries(stream: DataFrame, s: float, eps: float, delta: float, seed: str = "sticky", total: int | None = None) -> DataFrame:
    """(item, cnt): the entries of sticky sampling after the last arrival."""
    rows = sticky_history(stream, s, eps, delta, seed, total)
    return rows.select("item", F.element_at("held", -1).alias("cnt")).where(F.col("cnt") > 0)


def sticky_items(stream: DataFrame, s: float, eps: float, delta: float = 0.1, seed: str = "sticky", total: int | None = None) -> DataFrame:
    MiningParams(s, delta, eps)
    n = stream.count() if total is None else total
    return sticky_entries(stream, s, eps, delta, seed, n).where(F.col("cnt") >= reported(s, eps, n))
