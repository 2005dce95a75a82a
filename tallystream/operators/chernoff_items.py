"""Frequent items that may be missed but are never wrong, with memory bound by the reliability.

An entry of the pool whose count is below the floor of the arrivals so far is potentially infrequent
and may go; a count can only be too small, so whatever ends at s*n or more is frequent. The forms
differ in when they prune and so in how far they run in parallel:

* ``sequential``: one ordered pass that prunes when the pool is full; the reference.
* ``scheduled``: prunes after every ``prune_every`` arrivals; items do not meet, so each is a fold
  over its counts by epoch.
* ``sharded``: items are dealt to shards, and each shard prunes when its part of the pool is full.
* ``segmented``: segments of k pools are mined by themselves and their counts merged.
"""

from __future__ import annotations

import math
import pickle
import zlib
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.bounds import MiningParams, eager_start, floor_column, min_count, pool_bound, pool_size, prune_floor
from ..functions.hashing import uint32
from ..sources.arrivals import reservoir, with_segments

MODES = ("sequential", "scheduled", "sharded", "segmented")
#: Arrivals in a row of the one ordered pass, at the most.
RUN = 4096


class Pool:
    """The counters of one ordered pass, tuple at a time."""

    def __init__(self, s: float, delta: float, size: float | None = None, strict: bool = True, eager_every: int | None = None, every: int | None = None):
        self.s, self.delta, self.strict, self.every = s, delta, strict, every
        self.size = pool_bound(s, delta) if size is None else size
        self.eager_every, self.eager_from = eager_every, eager_start(s, delta)
        self.count: Counter[str] = Counter()
        self.n = self.largest = self.prunes = 0

    def prune(self, n: int) -> None:
        floor = prune_floor(n, self.s, self.delta)
        self.count = Counter({k: c for k, c in self.count.items() if c >= floor})
        self.prunes += 1

    def add(self, item: str, n: int | None = None) -> None:
        """One arrival; ``n`` is the number of arrivals before it where others are counted elsewhere."""
        n = self.n if n is None else n
        if item in self.count:
            self.count[item] += 1
        else:
            if n and (len(self.count) > self.size if self.strict else len(self.count) >= self.size):
                self.prune(n)
            self.count[item] = 1
            self.largest = max(self.largest, len(self.count))
        self.n = n + 1
        if self.eager_every and self.n % self.eager_every == 0 and self.n > self.eager_from:
            self.prune(self.n)

    def extend(self, items: list[str]) -> None:
        """Many arrivals, as if added one by one: those that cannot fill the pool are counted at once."""
        at = 0
        while at < len(items):
            # New items that the pool takes before the next one makes it prune.
            room = int(self.size) + 1 if self.strict else math.ceil(self.size)
            take = min(room - len(self.count), len(items) - at)
            if self.eager_every:
                take = min(take, self.eager_every - 1 - self.n % self.eager_every)
            if take < 1:
                self.add(items[at])
                at += 1
                continue
            self.count.update(items[at : at + take])
            self.largest = max(self.largest, len(self.count))
            self.n += take
            at += take


def _runs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(seq, run): the items of arrivals that follow one another, packed into a row."""

    def packed(runs: list[tuple[int, list[str]]]) -> pa.RecordBatch:
        cols = [pa.array([q for q, _ in runs], pa.int64()), pa.array([zlib.compress(pickle.dumps(x), 1) for _, x in runs], pa.binary())]
        return pa.RecordBatch.from_arrays(cols, ["seq", "run"])

    first, held = 0, []
    for b in batches:
        seq, items, done, lo = b.column(0).to_numpy(), b.column(1).to_pylist(), [], 0
        breaks = np.flatnonzero(np.diff(seq) != 1) + 1
        for hi in [*breaks.tolist(), len(items)] if len(items) else []:
            if held and seq[lo] != first + len(held):
                done.append((first, held))
                held = []
            first = int(seq[lo]) if not held else first
            held = held + items[lo:hi]
            while len(held) >= RUN:
                done.append((first, held[:RUN]))
                first, held = first + RUN, held[RUN:]
            lo = hi
        if done:
            yield packed(done)
    if held:
        yield packed([(first, held)])


def _one_pass(s: float, delta: float, strict: bool, eager_every: int | None, snapshots: tuple[int, ...]):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pool, rows = Pool(s, delta, None, strict, eager_every), []
        due = sorted(set(snapshots))
        for b in batches:
            for run in b.column(1).to_pylist():
                items = pickle.loads(zlib.decompress(run))
                while due and pool.n + len(items) >= due[0]:
                    here = due.pop(0) - pool.n
                    pool.extend(items[:here])
                    items = items[here:]
                    rows += [(k, c, pool.n) for k, c in pool.count.items()]
                pool.extend(items)
        rows += [(k, c, pool.n) for k, c in pool.count.items()] if not snapshots or pool.n not in snapshots else []
        cols = list(zip(*rows, strict=True)) if rows else [(), (), ()]
        size, prunes = [pool.largest] * len(rows), [pool.prunes] * len(rows)
        yield pa.RecordBatch.from_arrays([pa.array(cols[0], pa.string()), *[pa.array(c, pa.int64()) for c in (cols[1], cols[2], size, prunes)]], ["item", "cnt", "at_n", "max_counters", "prunes"])

    return run


def packed(stream: DataFrame) -> DataFrame:
    """(seq, run): the stream as the one ordered pass reads it, for more than one such pass."""
    return stream.select("seq", "item").mapInArrow(_runs, "seq long, run binary")


def sequential(stream: DataFrame, s: float, delta: float, strict: bool = True, eager_every: int | None = None, snapshots: tuple[int, ...] = ()) -> DataFrame:
    """(item, cnt, at_n, max_counters, prunes): the pool at the end, or at the asked arrivals as well.

    Arrivals are packed where they lie, so the one task that passes over all of them in order sorts a
    row for each run of them and reads them compressed. ``stream`` may be ``packed`` already.
    """
    runs = stream if "run" in stream.columns else packed(stream)
    ordered = runs.repartition(1).sortWithinPartitions("seq")
    return ordered.mapInArrow(_one_pass(s, delta, strict, eager_every, snapshots), "item string, cnt long, at_n long, max_counters long, prunes long")


def scheduled(stream: DataFrame, s: float, delta: float, prune_every: int | None = None, total: int | None = None) -> DataFrame:
    """(item, cnt): what is in the pool at the end if it is pruned after every so many arrivals.

    The floor never falls, so a gap is checked once, at its last prune: before each count that an
    item gets, and after the last.
    """
    step = pool_size(s, delta) if prune_every is None else prune_every
    n = stream.count() if total is None else total
    full = n // step
    by = stream.select("item", F.floor((F.col("seq") - 1) / step).cast("long").alias("e"))
    # Dealt by item alone, so that the fold needs no further exchange.
    counts = by.groupBy("item", "e").agg(F.count(F.lit(1)).alias("c"))
    lists = counts.groupBy("item").agg(F.array_sort(F.collect_list(F.struct("e", "c"))).alias("by"))
    start = F.struct(F.lit(-1).cast("long").alias("e"), F.lit(0).cast("long").alias("c"))

    def alive(acc, at):
        return F.when(acc.c >= floor_column(at, s, delta), acc.c).otherwise(F.lit(0).cast("long"))

    def step_(acc, x):
        return F.struct(x.e.alias("e"), (F.when(x.e > 0, alive(acc, x.e * step)).otherwise(acc.c) + x.c).alias("c"))

    last = F.aggregate("by", start, step_)
    done = lists.select("item", last.alias("l"))
    floor = prune_floor(full * step, s, delta) if full else 0
    gone = (F.col("l.e") < full) & (F.col("l.c") < floor)
    return done.where(~gone).select("item", F.col("l.c").alias("cnt"))


def _shard_pass(s: float, delta: float, size: float, every: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shard, pool, last, rows = None, None, 0, []
        for b in batches:
            for k, seq, item in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True):
                if k != shard:
                    rows += [(x, c, pool.largest) for x, c in pool.count.items()] if pool else []
                    shard, pool, last = k, Pool(s, delta, size), 0
                if (seq - 1) // every > last:
                    last = (seq - 1) // every
                    pool.prune(last * every)
                pool.add(item, seq - 1)
        rows += [(x, c, pool.largest) for x, c in pool.count.items()] if pool else []
        cols = list(zip(*rows, strict=True)) if rows else [(), (), ()]
        yield pa.RecordBatch.from_arrays([pa.array(cols[0], pa.string()), pa.array(cols[1], pa.int64()), pa.array(cols[2], pa.int64())], ["item", "cnt", "max_counters"])

    return run


def sharded(stream: DataFrame, s: float, delta: float, shards: int = 8, every: int | None = None) -> DataFrame:
    """(item, cnt, max_counters of the shard): each shard keeps its part of the pool, and prunes by
    the number of all arrivals when that is full and after every pool size of arrivals."""
    n0 = pool_size(s, delta)
    size = pool_bound(s, delta) / shards
    step = n0 if every is None else every
    if shards == 1 and every is None:
        step = 1 << 62  # one shard is the sequential pass
    rows = stream.select(F.pmod(uint32(F.col("item"), "shard"), F.lit(shards)).cast("int").alias("shard"), "seq", "item")
    dealt = rows.repartition(shards, "shard").sortWithinPartitions("shard", "seq")
    return dealt.mapInArrow(_shard_pass(s, delta, size, step), "item string, cnt long, max_counters long")


def segment_counts(stream: DataFrame, s: float, delta: float, k: float = 5, tail: str = "own", total: int | None = None) -> DataFrame:
    """(seg, n_seg, item, cnt): all that is counted in each segment of k pools."""
    size = max(1, round(k * pool_size(s, delta)))
    return with_segments(stream, size, tail, total).groupBy("seg", "n_seg", "item").agg(F.count(F.lit(1)).alias("cnt"))


def segment_pools(stream: DataFrame, s: float, delta: float, k: float = 5, tail: str = "own", total: int | None = None) -> DataFrame:
    """(seg, n_seg, item, cnt): what each segment of k pools keeps; ``stream`` may be its counts already."""
    counts = stream if "n_seg" in stream.columns else segment_counts(stream, s, delta, k, tail, total)
    return counts.where(F.col("cnt") >= floor_column(F.col("n_seg"), s, delta))


def segmented(stream: DataFrame, s: float, delta: float, k: float = 5, tail: str = "own", reserve: int | None = None, total: int | None = None) -> DataFrame:
    """(item, cnt) of the merged segments; ``reserve`` keeps the so many most frequent of them."""
    merged = segment_pools(stream, s, delta, k, tail, total).groupBy("item").agg(F.sum("cnt").alias("cnt"))
    return merged if reserve is None else merged.orderBy(F.desc("cnt"), "item").limit(reserve)


def _watched_runs(m: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        best, new, at = {}, {}, 0
        largest = lambda c: dict(sorted(c.items(), key=lambda x: (-x[1], x[0]))[: m // 2])
        for b in batches:
            for r, item, cnt in zip(*(b.column(k).to_pylist() for k in range(3)), strict=True):
                if r != at:
                    best, new, at = largest(best | new), {}, r
                if item in best:
                    best[item] += cnt
                elif len(new) < (m - m // 2 if r else m):
                    new[item] = cnt
        best = largest(best | new)
        yield pa.RecordBatch.from_arrays([pa.array(list(best), pa.string()), pa.array(list(best.values()), pa.int64())], ["item", "cnt"])

    return run


def inplace_topk_items(stream: DataFrame, m: int, run_len: int) -> DataFrame:
    """(item, cnt): half of m counters hold the best so far, the other half watch the current run.

    After each run the m/2 largest of both stay. Runs are counted in parallel, and one pass goes over
    their counts; a run's watching half takes the items that came first in it, as counters do that are
    given to the first to ask.
    """
    r = F.floor((F.col("seq") - 1) / run_len).cast("long").alias("r")
    seen = stream.groupBy(r, "item").agg(F.count(F.lit(1)).alias("cnt"), F.min("seq").alias("first"))
    ordered = seen.repartition(1).sortWithinPartitions("first").select("r", "item", "cnt")
    return ordered.mapInArrow(_watched_runs(m), "item string, cnt long")


def finish(pool: DataFrame, s: float, n: int) -> DataFrame:
    """The entries that are frequent for certain."""
    return pool.where(F.col("cnt") >= min_count(s, n))


def chernoff_items(
    stream: DataFrame,
    s: float,
    delta: float = 0.1,
    mode: str = "segmented",
    output: str = "frequent",
    presample: int | None = None,
    total: int | None = None,
    **options,
) -> DataFrame:
    """(item, cnt) of ``stream(seq, item)``; ``output`` is ``frequent`` or the whole ``pool``.

    ``presample`` mines a reservoir of so many arrivals in random order instead, for streams whose
    arrivals depend on one another; counts and support are then the sample's.
    """
    MiningParams(s, delta)
    if mode not in MODES:
        raise ValueError(f"no such mode: {mode}")
    if output not in ("frequent", "pool"):
        raise ValueError(f"no such output: {output}")
    if presample is not None:
        stream, total = reservoir(stream, presample), None
    n = stream.count() if total is None else total
    if mode == "sequential":
        pool = sequential(stream, s, delta, **options).where(F.col("at_n") == n)
    elif mode == "scheduled":
        pool = scheduled(stream, s, delta, total=n, **options)
    elif mode == "sharded":
        pool = sharded(stream, s, delta, **options)
    else:
        pool = segmented(stream, s, delta, total=n, **options)
    pool = pool.select("item", "cnt")
    return finish(pool, s, n) if output == "frequent" else pool
