"""Frequent itemsets of a stream: segment miners that may miss, batch miners that may report too much."""

from __future__ import annotations

import math
from collections.abc import Iterator
from itertools import islice

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.bounds import HAIR, MiningParams, floor_column, itemset_pool_bound, min_count, observations_for, pool_size, prune_floor
from ..sources.arrivals import cut, reservoir, with_segments
from .exact import _none, levels, stacked, with_items
from .lossy_items import reported, width

BUDGET = 5_000_000
#: Baskets of a part that one task mines.
PART = 20_000
LIVES = "array<struct<start:bigint,end:bigint>>"
LOCAL = ("levelwise", "arrow")
FOLDS = ("merge", "eager", "sequential")


# ---- mining one segment -------------------------------------------------------------------------


def bit_rows(baskets: list[list[str]] | pa.Array | pa.ChunkedArray, floor: int) -> tuple[list[str], list[int], np.ndarray]:
    """The items in at least ``floor`` of the baskets, sorted, in how many they are, and a bit row of each.

    A column of baskets is taken as it is: no list or name is made of what falls below the floor.
    """
    if not isinstance(baskets, pa.Array | pa.ChunkedArray):
        baskets = pa.array(baskets, pa.list_(pa.string()))
    if isinstance(baskets, pa.ChunkedArray):
        baskets = baskets.combine_chunks()
    coded = pc.dictionary_encode(baskets.flatten())
    code, place = coded.indices.to_numpy(), pc.list_parent_indices(baskets).to_numpy()
    counts = np.bincount(code, minlength=len(coded.dictionary))
    often = np.flatnonzero(counts >= floor)
    names = coded.dictionary.take(pa.array(often)).to_pylist()
    order = sorted(range(len(names)), key=names.__getitem__)
    number = np.full(len(counts), -1)
    number[often[order]] = np.arange(len(order))
    code = number[code]
    place, code = place[code >= 0].astype(np.int64), code[code >= 0]
    bits = np.zeros((len(names), -(-len(baskets) // 64)), np.uint64)
    np.bitwise_or.at(bits.reshape(-1), code * bits.shape[1] + (place >> 6), np.uint64(1) << (place & 63).astype(np.uint64))
    return [names[k] for k in order], counts[often[order]].tolist(), bits


def mine_segment(baskets: list[list[str]] | pa.Array | pa.ChunkedArray, floor: int, max_len: int | None = None, steps: list[tuple[int, int]] = ()) -> Iterator[tuple[list[str], int]]:
    """Itemsets in at least ``floor`` of the baskets, depth first over bit rows of the items.

    ``steps`` holds (baskets so far, floor) of prunes inside the segment: a set below one begins anew
    after it, and must still end at the floor.
    """
    masks = []
    for (lo, _), (hi, least) in zip([(0, 0), *steps], steps, strict=False):
        mask = np.zeros(-(-len(baskets) // 64) * 64, bool)
        mask[lo:hi] = True
        masks.append((np.packbits(mask, bitorder="little").view(np.uint64), least))

    def counted(row: np.ndarray) -> int:
        if not masks:
            return int(np.bitwise_count(row).sum())
        c = 0
        for mask, least in masks:
            c += int(np.bitwise_count(row & mask).sum())
            c = c if c >= least else 0
        return c

    names, _, bits = bit_rows(baskets, floor)

    def deeper(prefix: list[str], rows: np.ndarray, items: np.ndarray) -> Iterator[tuple[list[str], int]]:
        for j in range(len(items)):
            count = counted(rows[j])
            new = [*prefix, names[items[j]]]
            if count < floor:  # so are all that hold it
                continue
            yield new, count
            if len(new) != max_len and j + 1 < len(items):
                both = rows[j + 1 :] & rows[j]
                stay = np.bitwise_count(both).sum(1) >= floor
                if stay.any():
                    yield from deeper(new, both[stay], items[j + 1 :][stay])

    yield from deeper([], bits, np.arange(len(names)))


def _within(found: Iterator[tuple[list[str], int]], budget: int | None) -> list[tuple[list[str], int]]:
    out = list(found if budget is None else islice(found, budget + 1))
    if budget is not None and len(out) > budget:
        raise RuntimeError(f"the itemsets of a segment are over the budget of {budget}; raise the support or set max_len")
    return out


def _mine_in_task(s: float, delta: float, max_len: int | None, inner_prune: str, budget: int | None):
    def run(t: pa.Table) -> pa.Table:
        seg, n = t["seg"][0].as_py(), t["n_seg"][0].as_py()
        steps = []
        if inner_prune == "running":
            t = t.sort_by("seq")
            ends = [*range(pool_size(s, delta), n, pool_size(s, delta)), n]
            steps = [(e, prune_floor(e, s, delta)) for e in ends]
        found = _within(mine_segment(t["items"], prune_floor(n, s, delta), max_len, steps), budget)
        k = len(found)
        return pa.table({"seg": pa.array([seg] * k, pa.int64()), "n_seg": pa.array([n] * k, pa.int64()), "items": pa.array([x for x, _ in found], pa.list_(pa.string())), "cnt": pa.array([c for _, c in found], pa.int64())})

    return run


def segment_itemsets(baskets: DataFrame, s: float, delta: float, k: float = 5, max_len: int | None = None, local: str = "levelwise", tail: str = "merge", segment_size: int | None = None, total: int | None = None, budget: int | None = BUDGET, inner_prune: str = "end") -> DataFrame:
    """(seg, n_seg, items, cnt): what each segment keeps.

    ``inner_prune`` is ``end``, one prune at the segment's end, or ``running``, one after every pool
    size of baskets inside it as well (``arrow`` only).

    A segment's floor must be 2 or more: at 1 every set that occurs would be kept. ``levelwise`` stays
    in the engine and splits a segment's work; ``arrow`` mines one segment in one task, so memory is
    bounded by the segment size and the budget, which is there one for each segment.
    """
    size = max(1, round(k * pool_size(s, delta))) if segment_size is None else segment_size
    n = baskets.count() if total is None else total
    if prune_floor(min(size, max(n, 1)), s, delta) < 2:
        raise ValueError("segments are too short: their floor is below 2; take a larger k")
    cut_ = with_segments(baskets.select("seq", "items"), size, tail, n)
    if inner_prune not in ("end", "running") or (inner_prune == "running" and local != "arrow"):
        raise ValueError(f"no such prune inside segments: {inner_prune} with {local}")
    if local == "arrow":
        return cut_.groupBy("seg").applyInArrow(_mine_in_task(s, delta, max_len, inner_prune, budget), "seg long, n_seg long, items array<string>, cnt long")
    if local != "levelwise":
        raise ValueError(f"no such local miner: {local}")
    floor = floor_column(F.col("n_seg"), s, delta)
    found = levels(cut_, lambda _, c: c.where(F.col("cnt") >= floor), max_len, ("seg", "n_seg"), budget)
    none = cut_.select("seg", "n_seg", "items", F.lit(0).cast("long").alias("cnt"))
    return stacked(found, none).select("seg", "n_seg", "items", "cnt")


# ---- folding segments ---------------------------------------------------------------------------


def _eager_fold(pools: DataFrame, ends: list[int], s: float, delta: float) -> DataFrame:
    """Prunes after every segment: sets do not meet, so each is a fold over its own segments."""
    lists = pools.groupBy("items").agg(F.array_sort(F.collect_list(F.struct("seg", "cnt"))).alias("by"))
    floors = F.array(*[F.lit(prune_floor(n, s, delta)).cast("long") for n in ends])

    def step(acc, x):
        before = F.when(x.seg > 0, F.get(floors, (x.seg - 1).cast("int"))).otherwise(F.lit(0))
        return F.struct(x.seg.alias("seg"), (F.when(acc.cnt >= before, acc.cnt).otherwise(F.lit(0)) + x.cnt).cast("long").alias("cnt"))

    start = F.struct(F.lit(-1).cast("long").alias("seg"), F.lit(0).cast("long").alias("cnt"))
    done = lists.select("items", F.aggregate("by", start, step).alias("l"))
    return done.where(F.col("l.cnt") >= (prune_floor(ends[-1], s, delta) if ends else 0)).select("items", F.col("l.cnt").alias("cnt"))


def _sequential_fold(pools: DataFrame, ends: list[int], s: float, delta: float, most: float | None, reserve: int | None) -> tuple[DataFrame, list[int]]:
    """One segment after another; the pool is pruned when it holds more than ``most`` sets."""
    pools, pool, sizes = cut(pools), None, []
    for g, n in enumerate(ends):
        new = pools.where(F.col("seg") == g).select("items", "cnt")
        pool = new if pool is None else pool.unionByName(new).groupBy("items").agg(F.sum("cnt").alias("cnt"))
        pool = cut(pool)
        size = pool.count()
        sizes.append(size)
        if most is not None and size > most:
            pool = pool.where(F.col("cnt") >= prune_floor(n, s, delta))
        if reserve is not None:
            # Of equal counts the shorter set stays, so a subset is never lost before its superset.
            pool = pool.orderBy(F.desc("cnt"), F.size("items"), "items").limit(reserve)
        pool = cut(pool)
    return pool, sizes


def chernoff_itemsets(
    baskets: DataFrame,
    s: float,
    delta: float = 0.1,
    k: float = 5,
    max_len: int | None = None,
    local: str = "arrow",
    fold: str = "merge",
    c_max: float | None = None,
    reserve: int | None = None,
    tail: str = "merge",
    output: str = "frequent",
    segment_size: int | None = None,
    total: int | None = None,
    budget: int | None = BUDGET,
    inner_prune: str = "end",
    presample: int | None = None,
) -> DataFrame:
    """(items, k, cnt) of itemsets with at least s of all baskets for certain, some perhaps missing.

    Segments are mined by themselves and merged. ``merge`` adds all segments up at once and prunes at
    the end; ``eager`` prunes after each segment, still in one pass; ``sequential`` goes segment by
    segment and prunes when the pool is above the bound that ``c_max`` gives (never without one).
    ``inner_prune`` is that of ``segment_itemsets``. ``presample`` mines a reservoir of so many baskets
    in random order instead; counts and support are then the sample's.
    """
    MiningParams(s, delta)
    if presample is not None:
        baskets, total = reservoir(baskets.select("seq", "items"), presample), None
    if fold not in FOLDS:
        raise ValueError(f"no such fold: {fold}")
    n = baskets.count() if total is None else total
    if not n:
        return _none(baskets).limit(0).select("items", F.size("items").alias("k"), "cnt")
    if output == "frequent" and tail != "drop" and inner_prune == "end" and reserve is None and c_max is None:
        # No set is reported that holds an item which is not frequent itself, nor does it meet others.
        baskets = cut(with_items(baskets, max(1, min_count(s, n))))
    pools = segment_itemsets(baskets, s, delta, k, max_len, local, tail, segment_size, n, budget, inner_prune)
    if fold == "merge" and reserve is None:
        pool = pools.groupBy("items").agg(F.sum("cnt").alias("cnt")).where(F.col("cnt") >= prune_floor(n, s, delta))
    else:
        ends = segment_ends(n, max(1, round(k * pool_size(s, delta))) if segment_size is None else segment_size, tail)
        if fold == "eager" and reserve is None:
            pool = _eager_fold(pools, ends, s, delta)
        else:
            most = None if c_max is None else itemset_pool_bound(s, delta, c_max)[1]
            pool, _ = _sequential_fold(pools, ends, s, delta, most, reserve)
    seen = n if tail != "drop" else (n // max(1, segment_size or round(k * pool_size(s, delta)))) * (segment_size or round(k * pool_size(s, delta)))
    if output == "frequent":
        pool = pool.where(F.col("cnt") >= min_count(s, seen))
    return pool.select("items", F.size("items").alias("k"), "cnt")


def segment_ends(n: int, size: int, tail: str) -> list[int]:
    """Arrivals after each segment."""
    full, rest = divmod(n, size)
    ends = [size * (g + 1) for g in range(full)]
    if rest and (tail == "own" or not full):
        ends.append(n)
    elif rest and tail == "merge":
        ends[-1] = n
    return ends


def pool_trace(pools: DataFrame) -> DataFrame:
    """(seg, p_size, f_size): sets of each segment, and distinct sets met until then."""
    from pyspark.sql.window import Window

    first = pools.groupBy("items").agg(F.min("seg").alias("seg")).groupBy("seg").agg(F.count(F.lit(1)).alias("new"))
    own = pools.groupBy("seg").agg(F.count(F.lit(1)).alias("p_size"))
    rows = own.join(first, "seg", "left")  # a row for each segment
    return rows.select("seg", "p_size", F.sum(F.coalesce("new", F.lit(0))).over(Window.orderBy("seg")).alias("f_size"))


# ---- counting without naming ----------------------------------------------------------------------


def maximal_sets(baskets: list[list[str]] | pa.Array | pa.ChunkedArray, floor: int) -> tuple[list[str], list[int]]:
    """The itemsets in at least ``floor`` of the baskets that no other such set holds, as bits over names;
    all others are their subsets, of which copies of a line of thirty words alone have a milliard."""
    names, sizes, bits = bit_rows(baskets, floor)
    # Rare items first: few sets hold them, and those are long.
    order = sorted(range(len(names)), key=lambda k: (sizes[k], names[k]))
    names, bits = [names[k] for k in order], bits[order]

    def deeper(prefix: int, count: int, rows: np.ndarray, items: list[int], near: list[int]) -> None:
        """``near`` has the sets found so far that hold the prefix, and gets the new ones."""
        counts = np.bitwise_count(rows).sum(1)
        rest = []
        for j in np.flatnonzero(counts >= floor).tolist():
            if counts[j] == count:  # in every basket that holds the prefix, so in every maximal set with it
                prefix |= 1 << items[j]
            else:
                rest.append(j)
        whole = prefix
        for j in rest:
            whole |= 1 << items[j]
        if any(whole & m == whole for m in near):
            return
        if not rest:
            near.append(prefix)  # sets that hold it and come later in order hold a later item
            return
        rows, counts, items = rows[rest], counts[rest].tolist(), [items[j] for j in rest]
        for j, x in enumerate(items):
            own = [m for m in near if m >> x & 1]
            old = len(own)
            deeper(prefix | 1 << x, counts[j], rows[j + 1 :] & rows[j], items[j + 1 :], own)
            near += own[old:]

    found: list[int] = []
    if names:
        deeper(0, len(baskets), bits, list(range(len(names))), found)
    return names, found


def places(mask: int) -> list[int]:
    """Those of the bits that are set."""
    out = []
    while mask:
        low = mask & -mask
        out.append(low.bit_length() - 1)
        mask ^= low
    return out


def family_size(sets: list[int]) -> int:
    """How many sets, the empty one not counted, lie in at least one of these: by their lowest item."""
    by: dict[int, set[int]] = {}
    for m in sets:
        for k in places(m):
            by.setdefault(k, set()).add(m >> k + 1)
    return sum(map(subsets_of, by.values()))


def subsets_of(sets: set[int]) -> int:
    """How many sets, the empty one included, lie in at least one of these, as bits: by their lowest
    item, and at once where one or two are left."""
    if len(sets) < 3:
        a, b = (*sets, 0, 0)[:2] if sets else (0, 0)
        return (1 << a.bit_count()) + (1 << b.bit_count()) - (1 << (a & b).bit_count())
    if len(sets) <= 256:  # none that another one holds
        kept: list[int] = []
        for m in sorted(sets, key=int.bit_count, reverse=True):
            if not any(m & x == m for x in kept):
                kept.append(m)
        if len(kept) < 3:
            return subsets_of(set(kept))
        sets = set(kept)
    total, every = 1, 0
    for m in sets:
        every |= m
    while every:
        low = every & -every
        have = {m ^ low for m in sets if m & low}
        total += subsets_of(have)
        sets = {m for m in sets if not m & low} | have
        every ^= low
        if len(sets) < 3:
            return total + subsets_of(sets) - 1
    return total


class SetFamily:
    """Itemsets and all of their subsets; ``size`` is how many that are, the empty one not counted."""

    def __init__(self):
        self.bit: dict[str | int, int] = {}
        self.sets: list[int] = []
        self.size = 0

    def add(self, items: list[str] | list[int]) -> None:
        new = 0
        for x in items:
            new |= 1 << self.bit.setdefault(x, len(self.bit))
        met = {m & new for m in self.sets}
        if new in met:
            return
        self.size += (1 << new.bit_count()) - subsets_of(met or {0})
        self.sets = [m for m in self.sets if m & new != m]
        self.sets.append(new)


def _maximal_in_task(s: float, delta: float):
    def run(t: pa.Table) -> pa.Table:
        seg, n = t["seg"][0].as_py(), t["n_seg"][0].as_py()
        names, found = maximal_sets(t["items"], prune_floor(n, s, delta))
        # A row without items has the size.
        sets = [None] * bool(found) + [[names[k] for k in places(m)] for m in found]
        sizes = [family_size(found)] * bool(found) + [None] * len(found)
        return pa.table({"seg": pa.array([seg] * len(sets), pa.int64()), "items": pa.array(sets, pa.list_(pa.string())), "p_size": pa.array(sizes, pa.int64())})

    return run


def _dealt_by_rarest(names: list[str]):
    """(x, rest, seg): for each set and each of its items, as numbers, the later ones."""
    known = pa.array(names, pa.string())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in batches:
            code = pc.index_in(t.column(0).flatten(), value_set=known).to_numpy()
            basket = pc.list_parent_indices(t.column(0)).to_numpy()
            order = np.lexsort((code, basket))
            code, basket = code[order], basket[order]
            left = np.searchsorted(basket, basket, "right") - np.arange(len(basket)) - 1
            ends = np.cumsum(left)
            rest = code[np.arange(ends[-1] if len(ends) else 0) - np.repeat(ends - left, left) + np.repeat(np.arange(len(code)) + 1, left)]
            lists = pa.ListArray.from_arrays(pa.array(np.r_[0, ends].astype(np.int32)), pa.array(rest.astype(np.int32)))
            yield pa.RecordBatch.from_arrays([pa.array(code.astype(np.int32)), lists, pa.array(t.column(1).to_numpy()[basket])], ["x", "rest", "seg"])

    return run


def _new_with_item(t: pa.Table) -> pa.Table:
    """(seg, new): how many sets with one item, and only later ones beside it, each segment has first."""
    family, rows, size = SetFamily(), [], 0
    # Of a segment the long ones first, for they hold others.
    for seg, _, items in sorted(zip(t["seg"].to_pylist(), (-x for x in pc.list_value_length(t["rest"]).to_pylist()), t["rest"].to_pylist(), strict=True)):
        family.add(items)
        if not rows or rows[-1][0] != seg:
            rows.append([seg, 0])
        rows[-1][1] += family.size + 1 - size  # the item alone is one more
        size = family.size + 1
    segs, new = zip(*rows, strict=True)
    return pa.table({"seg": pa.array(segs, pa.int64()), "new": pa.array(new, pa.int64())})


def pool_sizes(baskets: DataFrame, s: float, delta: float, k: float = 5, total: int | None = None) -> DataFrame:
    """(seg, p_size, f_size) of ``pool_trace`` for the sets of every length that segments keep, without
    naming them: what a segment keeps are the subsets of its maximal sets, and only these are handed on."""
    from pyspark.sql.window import Window

    size = max(1, round(k * pool_size(s, delta)))
    n = baskets.count() if total is None else total
    if prune_floor(min(size, max(n, 1)), s, delta) < 2:
        raise ValueError("segments are too short: their floor is below 2; take a larger k")
    cut_ = with_segments(baskets.select("seq", "items"), size, "merge", n)
    most = cut(cut_.groupBy("seg").applyInArrow(_maximal_in_task(s, delta), "seg long, items array<string>, p_size long"))
    # A set is handed on with the first segment that has it, and its subsets are met by their rarest
    # item: those of an item in one task, none in two.
    first = cut(most.where(F.col("items").isNotNull()).groupBy("items").agg(F.min("seg").alias("seg")))
    counts = first.select(F.explode("items").alias("item")).groupBy("item").agg(F.count(F.lit(1)).alias("cnt")).collect()
    names = [x for _, x in sorted((r.cnt, r.item) for r in counts)]
    dealt = first.select("items", "seg").mapInArrow(_dealt_by_rarest(names), "x int, rest array<int>, seg long")
    once = dealt.groupBy("x", "rest").agg(F.min("seg").alias("seg"))
    new = once.groupBy("x").applyInArrow(_new_with_item, "seg long, new long").groupBy("seg").agg(F.sum(F.col("new").cast("decimal(38,0)")).alias("new"))
    rows = most.where(F.col("p_size").isNotNull()).select("seg", "p_size").join(new, "seg", "left")  # a row for each segment
    held = F.sum(F.coalesce("new", F.lit(0).cast("decimal(38,0)"))).over(Window.orderBy("seg"))
    over = F.raise_error(F.lit("the sets of a pool do not fit a long")).cast("long")
    return rows.select("seg", "p_size", F.when(held < F.lit(2**63 - 1), held.cast("long")).otherwise(over).alias("f_size"))


# ---- error-bounded batches ----------------------------------------------------------------------


def candidate_counts(baskets: DataFrame, candidates: list[DataFrame], by: tuple[str, ...]) -> DataFrame:
    """(``by``..., items, cnt) of given sets, a table for each length, closed under subsets."""
    found = levels(baskets, lambda k, c: c.join(candidates[k - 1], "items", "left_semi") if k <= len(candidates) else c.limit(0), len(candidates), by)
    none = baskets.select(*by, "items", F.lit(0).cast("long").alias("cnt"))
    return stacked(found, none).select(*by, "items", "cnt")


def _mine_buffer(beta: int, max_len: int | None, budget: int | None):
    def run(t: pa.Table) -> pa.Table:
        found = _within(mine_segment(t["items"], beta, max_len), budget)
        return pa.table({"b": pa.array([t["b"][0].as_py()] * len(found), pa.int64()), "items": pa.array([x for x, _ in found], pa.list_(pa.string())), "cnt": pa.array([c for _, c in found], pa.int64())})

    return run


def _count_in_buffer(left: pa.Table, right: pa.Table) -> pa.Table:
    """Counts in one buffer's baskets of the sets that were found in others."""
    sets, counts = right["items"].to_pylist(), []
    wanted = pc.unique(pc.list_flatten(right["items"]))
    lists = left["items"].combine_chunks()
    code, place = pc.fill_null(pc.index_in(lists.flatten(), value_set=wanted), -1).to_numpy(), pc.list_parent_indices(lists).to_numpy().astype(np.int64)
    place, code = place[code >= 0], code[code >= 0].astype(np.int64)
    found = np.zeros((len(wanted), -(-left.num_rows // 64)), np.uint64)
    np.bitwise_or.at(found.reshape(-1), code * found.shape[1] + (place >> 6), np.uint64(1) << (place & 63).astype(np.uint64))
    bits = dict(zip(wanted.to_pylist(), found, strict=True))
    for z in sets:
        row = bits[z[0]]
        for x in z[1:]:
            row = row & bits[x]
        counts.append(int(np.bitwise_count(row).sum()))
    got = pa.table({"b": right["b"], "items": right["items"], "cnt": pa.array(counts, pa.int64())})
    return got.filter(pa.array([c > 0 for c in counts], pa.bool_()))


def _counted_elsewhere(rows: DataFrame, mined: DataFrame, last: int) -> DataFrame:
    """``mined(b, items, cnt)`` and the counts of its sets in the other parts 0 to ``last`` of ``rows``."""
    if not last:
        return mined
    every = F.explode(F.sequence(F.lit(0).cast("long"), F.lit(last).cast("long"))).alias("b")
    missing = mined.select("items").distinct().select("items", every).join(mined.select("b", "items"), ["b", "items"], "left_anti")
    rest = rows.groupBy("b").cogroup(missing.groupBy("b")).applyInArrow(_count_in_buffer, "b long, items array<string>, cnt long")
    return mined.unionByName(rest)


def counts_by_part(baskets: DataFrame, part: Column, sets: DataFrame, last: int) -> DataFrame:
    """(b, items, cnt) of the given sets in each of the parts 0 to ``last`` that holds any."""
    every = F.explode(F.sequence(F.lit(0).cast("long"), F.lit(last).cast("long"))).alias("b")
    rows = baskets.select("items", part.cast("long").alias("b"))
    asked = sets.select("items").select("items", every)
    return rows.groupBy("b").cogroup(asked.groupBy("b")).applyInArrow(_count_in_buffer, "b long, items array<string>, cnt long")


def _buffer_counts(baskets: DataFrame, size: int, beta: int, max_len: int | None, n: int, budget: int | None, local: str) -> DataFrame | None:
    """(b, items, cnt): counts by buffer of the sets with at least beta occurrences in some buffer."""
    rows = baskets.select("seq", "items", F.floor((F.col("seq") - 1) / size).cast("long").alias("b"))
    if local == "arrow":  # a buffer in one task, for both searches
        mined = cut(rows.groupBy("b").applyInArrow(_mine_buffer(beta, max_len, budget), "b long, items array<string>, cnt long"))
        return _counted_elsewhere(rows, mined, max(0, (n - 1) // size))
    entered = levels(rows, lambda _, c: c.where(F.col("cnt") >= beta), max_len, ("b",), budget)
    if not entered:
        return None
    return candidate_counts(rows, [cut(p.select("items").distinct()) for p in entered], ("b",))


def _mine_part(s: float, n: int, parts: int, max_len: int | None, budget: int | None):
    def run(t: pa.Table) -> pa.Table:
        b = t["b"][0].as_py()
        size = -(-(b + 1) * n // parts) - -(-b * n // parts)
        found = _within(mine_segment(t["items"], max(1, min_count(s, size)), max_len), budget)
        return pa.table({"b": pa.array([b] * len(found), pa.int64()), "items": pa.array([x for x, _ in found], pa.list_(pa.string())), "cnt": pa.array([c for _, c in found], pa.int64())})

    return run


def partitioned_itemsets(baskets: DataFrame, s: float, max_len: int | None = None, total: int | None = None, part: int = PART, budget: int | None = BUDGET) -> DataFrame:
    """(items, k, cnt) of the frequent itemsets, exactly: what is frequent in all is so in some part, so
    parts are mined in a task each, and what any part found is counted in the others.

    Parts are equally long, for in a short one a few baskets would be enough for all of their subsets.
    """
    n = baskets.count() if total is None else total
    parts = max(1, n // part)
    b = F.expr(f"(seq - 1) * {parts} div {max(1, n)}")
    rows = cut(with_items(baskets, max(1, min_count(s, n))).select("items", b.cast("long").alias("b")))
    mined = cut(rows.groupBy("b").applyInArrow(_mine_part(s, n, parts, max_len, budget), "b long, items array<string>, cnt long"))
    counts = _counted_elsewhere(rows, mined, parts - 1)
    found = counts.groupBy("items").agg(F.sum("cnt").alias("cnt")).where(F.col("cnt") >= max(1, min_count(s, n)))
    return found.select("items", F.size("items").alias("k"), "cnt")


def batch_lossy_history(baskets: DataFrame, s: float, eps: float, beta: int, max_len: int | None = None, total: int | None = None, budget: int | None = BUDGET, local: str = "arrow") -> DataFrame:
    """(items, cnt, delta, lives): every set that was ever an entry of lossy counting over itemsets, a
    buffer of beta buckets at a time; its entry at the end (cnt null if it has none) and the buffers
    after which it was held, as disjoint (start, end) spans.

    In each buffer the sets with at least beta occurrences are found; only they can enter. The buffer
    counts of all that enter anywhere are then taken exactly, and each set is a fold over its buffers:
    an entry gains its count and goes if that and its error stay at or below the bucket number.
    """
    n = baskets.count() if total is None else total
    size = beta * width(eps)
    counts = _buffer_counts(baskets, size, beta, max_len, n, budget, local)
    if counts is None:
        return _none(baskets).limit(0).withColumn("delta", F.lit(0).cast("long")).withColumn("lives", F.array().cast(LIVES))
    return _lossy_fold(counts, beta, n, size)


def _lossy_fold(counts: DataFrame, beta: int, n: int, size: int) -> DataFrame:
    """Each set of ``counts(b, items, cnt)`` over its buffers."""
    full = n // size
    last = max(0, (n - 1) // size)
    lists = counts.groupBy("items").agg(F.array_sort(F.collect_list(F.struct("b", "cnt"))).alias("by"))
    start = F.struct(F.lit(0).cast("long").alias("f"), F.lit(0).cast("long").alias("d"), F.lit(-1).cast("long").alias("b"), F.array().cast(LIVES).alias("lives"))
    long = lambda c: c.cast("long")

    def step(acc, x):
        # Buckets that are over before this buffer, and at its end.
        before, end = x.b * beta, (x.b + 1) * beta
        # An entry that is kept at the end of a buffer lives through it; a later gap is decided by its end.
        lived = (acc.f > 0) & ((acc.b == x.b - 1) | (acc.f + acc.d > before))
        f = F.when(lived, acc.f + x.cnt).when(x.cnt >= beta, x.cnt).otherwise(F.lit(0))
        d = F.when(lived, acc.d).otherwise(end - beta)
        # A new entry of exactly beta has f + d at the bucket number, and is kept until the next buffer.
        stay = (f > 0) & (F.when(lived, f + d > end).otherwise(F.lit(True)) | (x.b >= full))
        # Without another count it is held as long as f + d is above the buckets so far.
        reach = F.greatest(x.b, F.ceil((f + d) / F.lit(beta)) - 2)
        reach = F.least(F.when(reach >= full - 1, F.lit(last)).otherwise(reach), F.lit(last))
        lives = F.when(stay, F.concat(acc.lives, F.array(F.struct(long(x.b).alias("start"), long(reach).alias("end"))))).otherwise(acc.lives)
        return F.struct(long(F.when(stay, f).otherwise(F.lit(0))).alias("f"), long(F.when(stay, d).otherwise(F.lit(0))).alias("d"), x.b.alias("b"), lives.alias("lives"))

    done = lists.select("items", F.aggregate("by", start, step).alias("l")).where(F.size("l.lives") > 0)
    # Entries whose last buffer lies before the last full one met its prune without a count.
    alive = (F.col("l.f") > 0) & ((F.col("l.b") >= full - 1) | (F.col("l.f") + F.col("l.d") > full * beta))
    after = F.slice("l.lives", F.lit(2), F.size("l.lives"))
    lives = F.zip_with("l.lives", after, lambda x, y: F.struct(x.start.alias("start"), F.least(x.end, F.coalesce(y.start - 1, F.lit(last).cast("long"))).alias("end")))
    return done.select("items", F.when(alive, F.col("l.f")).alias("cnt"), F.when(alive, F.col("l.d")).alias("delta"), lives.alias("lives"))


def batch_lossy_entries(baskets: DataFrame, s: float, eps: float, beta: int, max_len: int | None = None, total: int | None = None, budget: int | None = BUDGET, local: str = "arrow") -> DataFrame:
    """(items, cnt, delta): the entries of lossy counting over itemsets after the last arrival.

    ``arrow`` mines a buffer in one task, whose memory the buffer's length bounds; ``levelwise`` stays
    in the engine.
    """
    return batch_lossy_history(baskets, s, eps, beta, max_len, total, budget, local).where(F.col("cnt").isNotNull()).select("items", "cnt", "delta")


def batch_lossy_itemsets(baskets: DataFrame, s: float, eps: float, buffer: int = 50_000, max_len: int | None = None, raise_threshold: str | None = None, total: int | None = None, budget: int | None = BUDGET, local: str = "arrow") -> DataFrame:
    """(items, k, cnt) that the batch miner reports; ``buffer`` is in baskets.

    ``raise_threshold`` turns it into a miner without false positives: ``strict`` reports only what
    has s + eps, ``deficient`` runs at s + eps with its own allowance and so reports from s on.
    """
    MiningParams(s, 0.5, eps)
    n = baskets.count() if total is None else total
    beta = max(2, buffer // width(eps))
    least = {None: reported(s, eps, n), "deficient": min_count(s, n), "strict": min_count(s + eps, n)}[raise_threshold]
    if local == "arrow":
        # An entry never counts more than there are, and sets do not meet: others need no entry here.
        asked = partitioned_itemsets(baskets, {None: s - eps, "deficient": s, "strict": s + eps}[raise_threshold], max_len, n, budget=budget)
        counts = counts_by_part(with_items(baskets, max(1, least)), F.expr(f"(seq - 1) div {beta * width(eps)}"), asked, max(0, (n - 1) // (beta * width(eps))))
        entries = _lossy_fold(counts, beta, n, beta * width(eps)).where(F.col("cnt").isNotNull())
    else:
        entries = batch_lossy_entries(baskets, s, eps, beta, max_len, n, budget, local)
    return entries.where(F.col("cnt") >= least).select("items", F.size("items").alias("k"), "cnt")


# ---- entries counted without naming ---------------------------------------------------------------


def _alive(counts: np.ndarray, beta: int, lo: int, full: int) -> tuple[np.ndarray, np.ndarray]:
    """Whether sets with these counts, a row each, in the buffers from ``lo`` on are entries at the end of
    each, and whether they or a set that holds them may be; none is an entry before ``lo``.

    A new entry of exactly beta is kept in its own buffer, and one that lives must have more: so a set
    may be gone while a larger one has just entered. With ``may`` it stays, and subsets never go first.
    """
    held = np.zeros(counts.shape[::-1], bool)
    may = np.zeros(counts.shape[::-1], bool)
    gains = np.ascontiguousarray(counts.T - beta)
    # How far f + d is above the bucket number at the end of a buffer, where there is an entry.
    over = np.zeros((2, len(counts)), np.int64)
    was = np.zeros((2, len(counts)), bool)
    # Nothing is an entry before the first count of beta.
    first = np.flatnonzero((gains >= 0).any(1))
    for k in range(first[0] if len(first) else len(gains), len(gains)):
        new = gains[k] >= 0
        over *= was
        over += gains[k]
        if lo + k >= full:  # never pruned
            was |= new
        else:
            lives = was & (over > 0)
            lives[0] |= new & ~was[0]
            lives[1] |= new
            was = lives
        held[k], may[k] = was
    return held.T, may.T


def _spans(flags: np.ndarray) -> list[tuple[int, int]]:
    """(start, end) of the runs of true ones, the end not included."""
    edges = np.flatnonzero(np.diff(np.r_[False, flags, False]))
    return list(zip(edges[::2].tolist(), edges[1::2].tolist(), strict=True))


def entries_held(buffers: np.ndarray, others: list[np.ndarray], beta: int, full: int, last: int) -> dict[int, int]:
    """Entries at the end of each buffer that hold one item, whose baskets these are, and any of the
    others: ``buffers`` has the buffer of each basket, in order, and ``others`` for each other item the
    places of the baskets with it.

    Depth first like ``mine_segment``, in the buffers where the prefix may be an entry. Items that are
    in the same baskets there are one, which stands for all choices of them, and such as are in every
    basket only double what is counted: copies of a line of thirty words are a few steps.
    """
    held: dict[int, dict[int, int]] = {}

    def note(times: int, lo: int, flags: np.ndarray) -> None:
        for k in np.flatnonzero(flags).tolist():
            by = held.setdefault(lo + k, {})
            by[times] = by.get(times, 0) + 1

    def deeper(times: int, lo: int, first: np.ndarray, prefix: np.ndarray, flags: np.ndarray, rows: np.ndarray, like: list[int]) -> None:
        """``first`` has the first word of each buffer in the rows, ``flags`` where the prefix is an entry,
        ``like`` how many items each row stands for."""
        counts = np.add.reduceat(np.bitwise_count(rows), first, axis=1, dtype=np.int64)
        some = np.flatnonzero(counts.max(1) >= beta)  # others never enter
        if not len(some):
            return
        groups: dict[bytes, list[int]] = {}
        for j in some.tolist():
            groups.setdefault(rows[j].tobytes(), []).append(j)
        free = sum(like[j] for j in groups.pop(prefix.tobytes(), []))
        if free:
            note(times * ((1 << free) - 1), lo, flags)
            times <<= free
        if not groups:
            return
        sizes = [sum(like[j] for j in g) for g in groups.values()]
        at = np.array([g[0] for g in groups.values()])
        total = counts[at].sum(1)
        order = np.argsort(total, kind="stable")  # rare items first: few sets hold them, and those are long
        at, sizes = at[order], [sizes[k] for k in order.tolist()]
        now, may = _alive(counts[at], beta, lo, full)
        rows = rows[at]
        ends = np.r_[first[1:], rows.shape[1]]
        for j, size in enumerate(sizes):
            many = times * ((1 << size) - 1)
            note(many, lo, now[j])
            if j + 1 == len(sizes):
                continue
            for a, z in _spans(may[j]):
                left, right = first[a], ends[z - 1]
                mine = rows[j, left:right]
                both = rows[j + 1 :, left:right] & mine
                some = both.any(1)
                if some.any():
                    deeper(many, lo + a, first[a:z] - left, mine, now[j, a:z], both[some], [k for k, x in zip(sizes[j + 1 :], some.tolist(), strict=True) if x])

    if not len(buffers):
        return {}
    lo = int(buffers[0])
    size = np.bincount(buffers - lo, minlength=last - lo + 1)
    now, may = _alive(size[None, :], beta, lo, full)  # an entry may outlive its last basket
    words = np.maximum(1, -(-size // 64))
    first = np.r_[0, np.cumsum(words)[:-1]]
    column = np.arange(len(buffers)) - np.repeat(np.r_[0, np.cumsum(size)[:-1]], size) + np.repeat(first * 64, size)
    bits = np.zeros((len(others) + 1, int(words.sum())), np.uint64)
    for row, places in zip(bits, [np.arange(len(buffers)), *others], strict=True):
        np.bitwise_or.at(row, column[places] >> 6, np.uint64(1) << (column[places] & 63).astype(np.uint64))
    note(1, lo, now[0])
    ends = np.r_[first[1:], bits.shape[1]]
    for a, z in _spans(may[0]) if others else []:
        left, right = first[a], ends[z - 1]
        deeper(1, lo + a, first[a:z] - left, bits[0, left:right], now[0, a:z], bits[1:, left:right], [1] * len(others))
    return {b: sum(times * k for times, k in by.items()) for b, by in held.items()}


def _may_live(beta: int, full: int, last: int):
    """(item, cnt, start, end): the runs of buffers in which an item, and so sets with it, may be entries."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in batches:
            rows = []
            for part in range(0, t.num_rows, 1024):
                own = t.slice(part, 1024)
                by, at = own.column(1).flatten(), pc.list_parent_indices(own.column(1)).to_numpy()
                counts = np.zeros((own.num_rows, last + 1), np.int64)
                counts[at, by.field("b").to_numpy()] = by.field("cnt").to_numpy()
                may = _alive(counts, beta, 0, full)[1]
                for item, c, flags in zip(own.column(0).to_pylist(), counts.sum(1).tolist(), may, strict=True):
                    rows += [(item, c, a, z) for a, z in _spans(flags)]
            cols = list(zip(*rows, strict=True)) if rows else [(), (), (), ()]
            yield pa.RecordBatch.from_arrays([pa.array(cols[0], pa.string()), *[pa.array(c, pa.int64()) for c in cols[1:]]], ["item", "cnt", "start", "end"])

    return run


def _dealt_by_item(names: list[str], spans: list[tuple[int, int, int]], last: int):
    """(x, b, size, rest): for each item, as a number, the buffers of baskets with it, how many later items
    each of them has, and these one after another; only items that may be entries in a basket's buffer.
    A row has what one batch holds of an item, for a row of each basket and item would cost more than
    what is in it."""
    may = np.zeros((len(names), last + 1), bool)
    for x, a, z in spans:
        may[x, a:z] = True
    known = pa.array(names, pa.string())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in batches:
            code = pc.fill_null(pc.index_in(t.column(1).flatten(), value_set=known), -1).to_numpy()
            basket = pc.list_parent_indices(t.column(1)).to_numpy()
            b = t.column(0).to_numpy()[basket]
            stay = (code >= 0) & may[code, b]
            code, basket, b = code[stay], basket[stay], b[stay]
            order = np.lexsort((code, basket))
            code, basket, b = code[order].astype(np.int32), basket[order], b[order].astype(np.int32)
            left = (np.searchsorted(basket, basket, "right") - np.arange(len(basket)) - 1).astype(np.int32)
            by = np.argsort(code, kind="stable")
            sizes = left[by].astype(np.int64)
            ends = np.cumsum(sizes)
            rest = code[np.arange(ends[-1] if len(ends) else 0) - np.repeat(ends - sizes, sizes) + np.repeat(by + 1, sizes)]
            starts = np.flatnonzero(np.diff(code[by], prepend=-1))
            edges = np.r_[starts, len(by)]
            lists = lambda at, flat: pa.ListArray.from_arrays(pa.array(at.astype(np.int32)), pa.array(flat))
            cols = [pa.array(code[by][starts]), lists(edges, b[by]), lists(edges, left[by]), lists(np.r_[0, ends][edges], rest)]
            yield pa.RecordBatch.from_arrays(cols, ["x", "b", "size", "rest"])

    return run


def _held_with_item(beta: int, full: int, last: int):
    def run(t: pa.Table) -> pa.Table:
        b, size, item = (t[c].combine_chunks().flatten().to_numpy() for c in ("b", "size", "rest"))
        by = np.argsort(b, kind="stable")
        rank = np.empty(len(b), np.int64)
        rank[by] = np.arange(len(b))
        place = np.repeat(rank, size)
        order = np.argsort(item, kind="stable")
        others = np.split(place[order], np.flatnonzero(np.diff(item[order])) + 1) if len(item) else []
        held = entries_held(b[by].astype(np.int64), others, beta, full, last)
        return pa.table({"b": pa.array(list(held), pa.int64()), "held": pa.array([str(k) for k in held.values()], pa.string())})

    return run


def batch_lossy_most(baskets: DataFrame, eps: float, beta: int, total: int | None = None) -> int:
    """Entries of lossy counting over itemsets of every length at the ends of its buffers, at the most:
    those of ``batch_lossy_history``, counted without naming them, for there can be more than can be listed.

    What holds an item and only more frequent ones is counted in a task; no set is met in two.
    """
    n = baskets.count() if total is None else total
    if not n:
        return 0
    size = beta * width(eps)
    full, last = n // size, (n - 1) // size
    rows = baskets.select(F.floor((F.col("seq") - 1) / size).cast("long").alias("b"), "items")
    counts = rows.select("b", F.explode("items").alias("item")).groupBy("item", "b").agg(F.count(F.lit(1)).alias("cnt"))
    counts = cut(counts)
    # Lists are made only of the items that enter in some buffer.
    entering = counts.where(F.col("cnt") >= beta).select("item").distinct()
    lists = counts.join(F.broadcast(entering), "item", "left_semi").groupBy("item").agg(F.collect_list(F.struct("b", "cnt")).alias("by"))
    runs = lists.select("item", "by").mapInArrow(_may_live(beta, full, last), "item string, cnt long, start long, end long").collect()
    # Rare items first: sets with one of them are in few baskets, and those of copies in the same ones.
    names = [x for _, x in sorted({(r.cnt, r.item) for r in runs})]
    number = {x: k for k, x in enumerate(names)}
    dealt = rows.mapInArrow(_dealt_by_item(names, [(number[r.item], r.start, r.end) for r in runs], last), "x int, b array<int>, size array<int>, rest array<int>")
    held = dealt.groupBy("x").applyInArrow(_held_with_item(beta, full, last), "b long, held string")
    most: dict[int, int] = {}
    for r in held.groupBy("b").agg(F.collect_list("held").alias("held")).toLocalIterator():
        most[r.b] = sum(map(int, r.held))
    return max(most.values(), default=0)


# ---- two scans ----------------------------------------------------------------------------------


def two_scan_sample(baskets: DataFrame, s: float, eps: float, delta: float = 0.1, max_len: int | None = 3, sample: int | None = None, seed: str = "two-scan", total: int | None = None) -> DataFrame:
    """(items, k, cnt, border): sets mined from a sample at a lower support, then counted exactly.

    ``border`` marks sets that are not frequent in the sample while all their subsets are: one that
    turns out frequent says that supersets of it may be missing.
    """
    MiningParams(s, delta, eps)
    n = baskets.count() if total is None else total
    size = min(n, math.ceil(observations_for(s, eps, delta) - HAIR)) if sample is None else min(n, sample)
    part = cut(reservoir(baskets.select("seq", "items"), size, seed))
    low = max(1, min_count(max(s - eps, HAIR), size))
    borders: list[DataFrame] = []

    def keep(_: int, counts: DataFrame) -> DataFrame:
        counts = cut(counts)
        borders.append(counts.where(F.col("cnt") < low).select("items"))
        return counts.where(F.col("cnt") >= low)

    found = levels(part, keep, max_len, (), BUDGET)
    named = []
    for k in range(len(borders)):
        own = borders[k].withColumn("border", F.lit(True))
        if k < len(found):
            own = own.unionByName(found[k].select("items", F.lit(False).alias("border")))
        named.append(cut(own))
    marked = cut(stacked(named, baskets.select("items", F.lit(True).alias("border"))))
    # Sets with an item that is not frequent are not either, and need no count.
    rows = cut(with_items(baskets, max(1, min_count(s, n))))
    often = rows.select(F.explode("items").alias("item")).distinct()
    size_ = F.size("items").alias("size")
    whole = marked.select("items", size_, F.explode("items").alias("item")).join(F.broadcast(often), "item", "left_semi").groupBy("items", "size").count().where(F.col("count") == F.col("size"))
    parts = max(1, n // PART)
    counts = counts_by_part(rows, F.expr(f"(seq - 1) * {parts} div {max(1, n)}"), whole, parts - 1).groupBy("items").agg(F.sum("cnt").alias("cnt"))
    got = counts.join(marked, "items").where(F.col("cnt") >= min_count(s, n))
    return got.select("items", F.size("items").alias("k"), "cnt", "border")
