"""SimHash near-duplicates: exact radius search over tiles of fingerprints.

Two fingerprints within 3 of 64 bits agree on at least one of four 16-bit quarters, so the tiles
are dealt by quarter: a quarter value's fingerprints meet in one unit, and a value with many of them
is cut into tiles of one population count each, compared pairwise in units of their own. Inside a
unit numpy exclusive-or and bit counts compare everything with everything, but for tile pairs whose
population counts differ by more than the radius. No pair within the radius is lost at any size.

Null and empty texts have fingerprint zero and are linked like any other; a null doc_id keeps its
row and never becomes a component id while another member has one; repeated rows stay.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import cut, escaped, free_name, sent_in_parts, worker_store
from .components import connected_components

RADIUS = 3
#: Fingerprints of a unit that is compared whole, and of a tile of a larger one.
TILE = 2048
#: Units up to this size are compared many at a time, by distance in the order of population counts.
SHIFTS = 48
WORDS = 3
#: A fingerprint or component with more rows than this, and more than one in HOT_SHARE, is hot.
HOT, HOT_SHARE = 500, 1000


def simhash(text: bytes | None, words: int = WORDS, seed: int = 42) -> int:
    """64-bit fingerprint of one text over shingles of its white-space words, repeats included."""
    parts = text.lower().split() if text else []
    if not parts:
        return 0
    if len(parts) <= words:
        h = np.array([xxhash.xxh64_intdigest(b" ".join(parts), seed)], np.uint64)
    else:
        joined = b" ".join(parts)
        size = np.fromiter(map(len, parts), np.int64, len(parts))
        end = np.cumsum(size + 1) - 1
        start = end - size
        digest = xxhash.xxh64_intdigest
        spans = zip(start[: len(parts) - words + 1].tolist(), end[words - 1 :].tolist(), strict=True)
        h = np.array([digest(joined[a:b], seed) for a, b in spans], np.uint64)
    ones = np.zeros(64, np.int64)
    for at in range(0, len(h), 1 << 14):
        part = h[at : at + (1 << 14)]
        ones += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int32)
    return int.from_bytes(np.packbits(ones * 2 > len(h), bitorder="little").tobytes(), "little")


def _prints(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    worker_store("simhash")
    for b in batches:
        fp = np.array([simhash(t.as_py()) for t in b.column(2)], np.uint64).view(np.int64)
        yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(fp, pa.int64())], ["doc_id", "th", "fp"])


def fingerprints(docs: DataFrame) -> DataFrame:
    """(doc_id, th, fp) of every row; th is a hash of the text that tells rows of one id apart."""
    cols = docs.select(F.col("doc_id").cast("long"), F.xxhash64("text").alias("th"), F.col("text").cast("binary"))
    return sent_in_parts(cols).mapInArrow(_prints, "doc_id long, th long, fp long")


def _forest(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A star for each component of the pairs: no more rows than members."""
    nodes, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y = at[: len(a)], at[len(a) :]
    label = np.arange(len(nodes))
    while True:
        low = np.minimum(label[x], label[y])
        new = label.copy()
        np.minimum.at(new, x, low)
        np.minimum.at(new, y, low)
        np.minimum.at(new, label[x], low)
        np.minimum.at(new, label[y], low)
        new = new[new]
        if (new == label).all():
            break
        label = new
    far = label != np.arange(len(nodes))
    return nodes[far], nodes[label[far]]


def _grid(fp: np.ndarray, other: np.ndarray | None, radius: int, step: int = 512) -> list:
    """Pairs within the radius between two tiles, or within one."""
    out = []
    pa_ = np.bitwise_count(fp)
    fp = fp[np.argsort(pa_, kind="stable")]
    own = other is None
    right = fp if own else other[np.argsort(np.bitwise_count(other), kind="stable")]
    pl, pr = np.bitwise_count(fp).astype(np.int16), np.bitwise_count(right).astype(np.int16)
    for i in range(0, len(fp), step):
        for j in range(i if own else 0, len(right), step):
            x, y = pl[i : i + step], pr[j : j + step]
            if y[0] - x[-1] > radius or x[0] - y[-1] > radius:
                continue
            hit = np.bitwise_count(fp[i : i + step, None] ^ right[None, j : j + step]) <= radius
            if own and i == j:
                hit = np.triu(hit, 1)
            r, c = np.nonzero(hit)
            if len(r):
                out.append((fp[i + r], right[j + c]))
    return out


def _near(unit: np.ndarray, side: np.ndarray, fp: np.ndarray, radius: int) -> list:
    """Pairs within the radius of many small units; rows of a side of 0 or more are met across only.

    Rows go by unit and population count, so the tiles that a row's tile meets end where the counts
    are more than the radius above its own: rows are compared at growing distance up to there.
    """
    pop = np.bitwise_count(fp).astype(np.int64)
    order = np.lexsort((pop, unit))
    side, fp = side[order], fp[order]
    rank = (unit.astype(np.int64) * 128 + pop)[order]
    reach = np.searchsorted(rank, rank + radius, "right")
    out = []
    at, d = np.arange(len(fp)), 1
    while len(at := at[at + d < reach[at]]):
        hit = np.bitwise_count(fp[at] ^ fp[at + d]) <= radius
        hit &= (side[at] < 0) | (side[at] != side[at + d])
        if hit.any():
            out.append((fp[at[hit]], fp[at[hit] + d]))
        d += 1
    return out


def _compare(radius: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def emit(found: list) -> Iterator[pa.RecordBatch]:
            if found:
                a, b = _forest(np.concatenate([f[0] for f in found]), np.concatenate([f[1] for f in found]))
                yield pa.RecordBatch.from_arrays([pa.array(x.view(np.int64)) for x in (a, b)], ["u", "v"])

        def units(key, code, side, fp) -> Iterator[pa.RecordBatch]:
            cuts = np.flatnonzero((np.diff(key) != 0) | (np.diff(code) != 0)) + 1
            start, end = np.r_[0, cuts], np.r_[cuts, len(key)]
            size = end - start
            unit = np.repeat(np.arange(len(size)), size)
            small = (size <= SHIFTS)[unit]
            found = _near(unit[small], side[small], fp[small], radius)
            for k in np.flatnonzero(size > SHIFTS):
                f, s1 = fp[start[k] : end[k]], side[start[k] : end[k]]
                if s1[0] < 0:
                    found += _grid(f, None, radius)
                else:
                    found += _grid(f[s1 == 0], f[s1 == 1], radius)
                if sum(len(x[0]) for x in found) > 1 << 20:
                    yield from emit(found)
                    found = []
            yield from emit(found)

        rest = None
        for b in batches:
            cols = [b.column(i).to_numpy(zero_copy_only=False) for i in range(4)]
            if rest is not None:
                cols = [np.concatenate(x) for x in zip(rest, cols, strict=True)]
            if not len(cols[0]):
                continue
            last = np.flatnonzero((cols[0] != cols[0][-1]) | (cols[1] != cols[1][-1]))
            at = int(last[-1]) + 1 if len(last) else 0
            if at:
                yield from units(cols[0][:at], cols[1][:at], cols[2][:at], cols[3][:at].view(np.uint64))
            rest = [c[at:] for c in cols]
        if rest is not None and len(rest[0]):
            yield from units(rest[0], rest[1], rest[2], rest[3].view(np.uint64))

    return run


def links(prints: DataFrame, radius: int = RADIUS, tile: int = TILE) -> DataFrame:
    """(u, v): pairs of distinct fingerprints that span every group linked within the radius.

    ``prints`` holds distinct fingerprints in ``fp``. The number of rows stays near the number of
    linked fingerprints, however dense the groups are.
    """
    if not 0 <= radius <= 3:
        raise ValueError("four quarters find every pair up to a radius of 3")
    quarter = F.explode(F.array(*[F.struct(F.lit(q).alias("q"), F.shiftrightunsigned("fp", 16 * q).bitwiseAND(F.lit(0xFFFF)).alias("w")) for q in range(4)]))
    rows = prints.select("fp", F.bit_count("fp").alias("pop"), quarter.alias("s"))
    rows = rows.select((F.col("s.q") * 65536 + F.col("s.w")).cast("int").alias("key"), "pop", "fp")
    parts = rows.groupBy("key", "pop").count()
    hot = parts.groupBy("key").agg(F.sum("count").alias("n")).where(F.col("n") > tile).select("key")
    tiles = cut(parts.join(hot, "key", "left_semi").select("key", "pop", F.ceil(F.col("count") / tile).cast("int").alias("tiles")))
    cold = rows.join(tiles.select("key").distinct(), "key", "left_anti")
    cold = cold.select("key", F.lit(0).cast("long").alias("code"), F.lit(-1).alias("side"), "fp")
    own = rows.join(tiles, ["key", "pop"]).withColumn("tile", F.pmod(F.xxhash64("fp"), "tiles").cast("int"))
    near = tiles.select("key", F.col("pop").alias("pop2"), F.explode(F.sequence(F.lit(0), F.col("tiles") - 1)).alias("tile2"))
    met = own.join(near, "key").where(F.abs(F.col("pop") - F.col("pop2")) <= radius)
    here, there = (F.col(p).cast("long") * (1 << 20) + F.col(t) for p, t in (("pop", "tile"), ("pop2", "tile2")))
    code = F.least(here, there) * (1 << 28) + F.greatest(here, there) + 1
    side = F.when(here == there, -1).when(here < there, 0).otherwise(1)
    hot_rows = met.select("key", code.alias("code"), side.alias("side"), "fp")
    dealt = cold.unionByName(hot_rows).repartition("key", "code").sortWithinPartitions("key", "code")
    return dealt.mapInArrow(_compare(radius), "u long, v long")


def _spread(rows: DataFrame, few: DataFrame, key: str, total: int) -> DataFrame:
    """``rows`` with the columns of ``few(key, ..., n)``, which has each key once; n is its rows.

    A key of many rows would send them all to one task: these few go to the rows instead. No more
    than HOT_SHARE of them can have that part of the rows each.
    """
    least = max(HOT, total // HOT_SHARE)
    hot = F.broadcast(cut(few.where(F.col("n") > least).drop("n")))
    rest = rows.join(hot, key, "left_anti").join(few.where(F.col("n") <= least).drop("n"), key)
    return rows.join(hot, key).unionByName(rest)


def near_duplicates(docs: DataFrame, radius: int = RADIUS, tile: int = TILE) -> DataFrame:
    """(doc_id, th, fp, component_id) of every row of ``docs(doc_id, text)``."""
    prints = cut(fingerprints(docs))
    nodes = cut(prints.groupBy("fp").agg(F.min("doc_id").alias("first"), F.count(F.lit(1)).alias("n")))
    roots = connected_components(links(nodes.select("fp"), radius, tile))
    linked = cut(roots.join(nodes, roots.node == nodes.fp).select("fp", "root", "first"))
    low = linked.groupBy("root").agg(F.min("first").alias("low"), F.count(F.lit(1)).alias("n"))
    of = _spread(linked.select("fp", "root"), low, "root", linked.count()).select("fp", "low")
    ids = nodes.join(of, "fp", "left").select("fp", F.coalesce("low", "first").alias("component_id"), "n")
    return _spread(prints, ids, "fp", prints.count()).select("doc_id", "th", "fp", "component_id")


def one_of_each(docs: DataFrame) -> DataFrame:
    """``docs`` with one row of each group of near-duplicates: the one of the smallest id, null ids
    last and a null group for themselves; of equal ids the smallest text hash, of equal rows any."""
    did, th = free_name(docs, "s_did"), free_name(docs, "s_th")
    last = F.lit((1 << 63) - 1)
    rows = near_duplicates(docs.select("doc_id", "text"))
    first = F.min(F.struct(F.coalesce("doc_id", last).alias("did"), F.col("th").alias("th")))
    named = rows.where(F.col("component_id").isNotNull()).groupBy("component_id").agg(first.alias("k"))
    null = rows.where(F.col("component_id").isNull()).groupBy("fp").agg(first.alias("k"))
    keep = named.select("k.*").unionByName(null.select("k.*")).select(F.col("did").alias(did), F.col("th").alias(th))
    keyed = docs.select("*", F.coalesce(F.col("doc_id").cast("long"), last).alias(did), F.xxhash64("text").alias(th))
    met = keyed.join(keep, [did, th], "left_semi")
    rank = free_name(docs, "s_rank")
    met = met.withColumn(rank, F.row_number().over(Window.partitionBy(did, th).orderBy(F.lit(0))))
    return met.where(F.col(rank) == 1).select(*[F.col(escaped(c)) for c in docs.columns])
