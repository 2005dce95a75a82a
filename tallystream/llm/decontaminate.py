"""Benchmark decontamination with suffix arrays of the training words.

Each Arrow batch of documents is a shard: its words become numbers of the benchmark's vocabulary (all
other words are 0 and match nothing), and the suffixes that could start a test window are sorted into
the shard's suffix array, down to the window's length. Every test suffix is then found by binary
search in every shard; runs of neighbouring windows give the longest verbatim matches and their
places. The benchmark is taken in blocks of bounded bytes, each broadcast as plain rows to all tasks in
turn, with a table written between two blocks, so neither its size nor the documents' number meets a
limit; a block holds one item at least, whatever its length.

A document or item without words (null, empty, junk) is in no window. An item shorter than the window
is one window of all its words. Null item ids count as items named by the empty string; repeated items
count once; repeated documents each keep their row. Very common windows cost their matches in their
own shard only.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import escaped, free_name, octets, sent_in_parts, worker_store, written

WINDOW = 13
#: A document with hits is contaminated if they are one word in so many, or more.
ONE_IN = 20
#: UTF-8 bytes of benchmark text that are broadcast at a time.
BLOCK_BYTES = 8 << 20

#: A-Z to lower case, and all that is no ASCII letter or digit nor above ASCII to a space.
_FOLD = bytes(c + 32 if 65 <= c <= 90 else c if c >= 128 or 48 <= c <= 57 or 97 <= c <= 122 else 32 for c in range(256))


def words(text: bytes | None) -> list[bytes]:
    return text.translate(_FOLD).split() if text else []


class Windows:
    """The distinct windows of some benchmark items, packed for comparison with suffixes."""

    def __init__(self, items: list[tuple[str, bytes | None]], window: int = WINDOW):
        self.window = window
        self.vocabulary: dict[bytes, int] = {}
        self.names = sorted({item for item, _ in items})
        place = {name: k for k, name in enumerate(self.names)}
        number, ids = self.vocabulary.setdefault, []
        for item, text in items:
            ids.append(np.array([number(w, len(self.vocabulary) + 1) for w in words(text)], np.int32))
        self.bits = max(1, len(self.vocabulary).bit_length())
        self.each = 63 // self.bits
        n = np.array([len(x) for x in ids], np.int64)
        many = np.where(n > 0, np.maximum(1, n - window + 1), 0)
        of = np.repeat(np.arange(len(ids)), many)
        offset = np.arange(len(of)) - np.repeat(np.cumsum(many) - many, many)
        size = np.minimum(n, window)[of]
        flat = np.concatenate([*ids, np.zeros(window, np.int32)])
        begin = (np.cumsum(n) - n)[of] + offset
        keys = np.empty(len(of), f"S{8 * -(-window // self.each)}")
        for i in range(0, len(of), 1 << 18):
            s = slice(i, i + (1 << 18))
            keys[s] = self.packed(np.where(np.arange(window) < size[s, None], flat[begin[s, None] + np.arange(window)], 0))
        item = np.array([place[name] for name, _ in items], np.int64)[of] if len(of) else of
        order = np.argsort(keys, kind="stable")
        keys, size = keys[order], size[order]
        first = np.flatnonzero(np.r_[True, keys[1:] != keys[:-1]]) if len(keys) else np.empty(0, np.int64)
        #: Where the window of each number stands: items and offsets of places[k] to places[k + 1].
        self.places, self.item, self.offset = np.r_[first, len(keys)], item[order], offset[order]
        self.low, self.size = keys[first], size[first]
        self.least = int(self.size.min(initial=window))
        short = np.flatnonzero(self.size < window)
        full = np.zeros((len(short), window), np.int64)
        for row, k in enumerate(short):
            at = int(begin[order[first[k]]])
            full[row] = np.r_[flat[at : at + self.size[k]], np.full(window - self.size[k], (1 << self.bits) - 1)]
        self.high = self.low.copy()
        self.high[short] = self.packed(full)

    def packed(self, ids: np.ndarray) -> np.ndarray:
        """Rows of word numbers as strings of bytes that sort like them."""
        cols = []
        for at in range(0, self.window, self.each):
            key = np.zeros(len(ids), np.uint64)
            for j in range(at, at + self.each):
                key <<= np.uint64(self.bits)
                if j < self.window:
                    key |= ids[:, j].astype(np.uint64)
            cols.append(key)
        return np.ascontiguousarray(np.stack(cols, 1).astype(">u8")).view(f"S{8 * len(cols)}").ravel()

    def suffix_array(self, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Sorted suffixes that could hold a window, and their keys; 0 ends a document."""
        ends = np.flatnonzero(ids == 0)
        at = np.flatnonzero(ids)
        at = at[ends[np.searchsorted(ends, at)] - at >= self.least]
        ids = np.concatenate([ids, np.zeros(self.window, ids.dtype)])
        keys = np.empty(len(at), self.low.dtype)
        for i in range(0, len(at), 1 << 18):
            part = at[i : i + (1 << 18)]
            keys[i : i + len(part)] = self.packed(ids[part[:, None] + np.arange(self.window)])
        order = np.argsort(keys, kind="stable")
        return at[order], keys[order]

    def search(self, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(position, window) of every occurrence of a window in the words."""
        if not len(self.size) or not len(ids):
            return np.empty(0, np.int64), np.empty(0, np.int64)
        sa, keys = self.suffix_array(ids)
        lo, hi = np.searchsorted(keys, self.low, "left"), np.searchsorted(keys, self.high, "right")
        many = hi - lo
        window = np.repeat(np.arange(len(many)), many)
        at = np.arange(many.sum()) - np.repeat(np.cumsum(many) - many, many) + np.repeat(lo, many)
        return sa[at], window

    def numbers(self, texts) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Word numbers of a shard, 0 after each document; where each starts; its words."""
        get, parts, size = self.vocabulary.get, [], []
        for t in texts:
            w = words(t.as_py())
            size.append(len(w))
            parts.append(np.array([get(x, 0) for x in w] + [0], np.int32))
        n = np.array(size, np.int64)
        start = np.cumsum(n + 1) - (n + 1)
        return (np.concatenate(parts) if parts else np.empty(0, np.int32)), start, n


def _spans(start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Sorted disjoint spans that cover the same words."""
    if not len(start):
        return np.empty((0, 2), np.int64)
    order = np.argsort(start, kind="stable")
    start, end = start[order], np.maximum.accumulate(end[order])
    first = np.r_[True, start[1:] > end[:-1]]
    last = np.r_[first[1:], True]
    return np.stack([start[first], end[last]], 1)


def _sent(spark, items: list[tuple[str, bytes | None]]) -> Broadcast:
    return spark.sparkContext.broadcast((uuid.uuid4().hex, items))


def _windows(items: Broadcast, window: int) -> Windows:
    """What a worker builds once of the items that it was sent: plain rows travel, not objects of
    this package, and the driver holds no more than the rows."""
    store = worker_store("decontaminate")
    name, rows = items.value
    if store.get("of") != (name, window):
        store.pop("windows", None)
        store.update(of=(name, window), windows=Windows(rows, window))
    return store["windows"]


def _mark(sent: Broadcast, window: int, names: list[str]):
    """Adds what the windows hit to the columns n_words, spans, items, which are the last three."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        w = _windows(sent, window)
        for b in batches:
            if not b.num_rows:
                continue
            ids, start, n = w.numbers(b.column(0))
            at, window_ = w.search(ids)
            doc = np.searchsorted(start, at, "right") - 1
            spans, items = b.column(b.num_columns - 2).to_pylist(), b.column(b.num_columns - 1).to_pylist()
            order = np.argsort(doc, kind="stable")
            at, window_, doc = at[order], window_[order], doc[order]
            cuts = np.flatnonzero(np.diff(doc)) + 1
            for lo, hi in zip(np.r_[0, cuts], np.r_[cuts, len(doc)], strict=True) if len(doc) else ():
                d = int(doc[lo])
                had = np.frombuffer(spans[d], np.int64).reshape(-1, 2)
                begin = at[lo:hi] - start[d]
                ends = begin + w.size[window_[lo:hi]]
                spans[d] = _spans(np.r_[had[:, 0], begin], np.r_[had[:, 1], ends]).tobytes()
                held = {int(x) for k in set(window_[lo:hi].tolist()) for x in w.item[w.places[k] : w.places[k + 1]]}
                items[d] = sorted({*items[d], *(w.names[x] for x in held)})
            new = [pa.array(n), pa.array(spans, pa.binary()), pa.array(items, pa.list_(pa.string()))]
            yield pa.RecordBatch.from_arrays(b.columns[:-3] + new, names)

    return run


def _count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        hit = [int((s := np.frombuffer(x.as_py(), np.int64).reshape(-1, 2))[:, 1].sum() - s[:, 0].sum()) for x in b.column(b.num_columns - 2)]
        yield pa.RecordBatch.from_arrays(b.columns[:-2] + [pa.array(hit, pa.int64()), b.column(b.num_columns - 1)], b.schema.names)


def blocks(bench: DataFrame, block_bytes: int = BLOCK_BYTES) -> Iterator[list[tuple[str, bytes | None]]]:
    """The benchmark's items in parts of about so many bytes, one at a time on the driver."""
    rows = bench.select(F.coalesce(F.col("item_id").cast("string"), F.lit("")).alias("item"), F.col("text").cast("binary").alias("text"))
    total = rows.agg(F.sum(octets(F.col("text")))).first()[0] or 0
    n = max(1, -(-total // block_bytes))
    for k in range(n):
        part = rows if n == 1 else rows.where(F.pmod(F.xxhash64("item", "text"), F.lit(n)) == k)
        yield [(r.item, r.text) for r in part.collect()]


def hits(docs: DataFrame, bench: DataFrame, window: int = WINDOW, block_bytes: int = BLOCK_BYTES) -> tuple[DataFrame, list[str]]:
    """All columns of ``docs`` and three more, with the names of those: words in the text, words
    hit, and the ids of the items with occurring windows as sorted strings."""
    names = [free_name(docs, x) for x in ("n_words", "n_hit", "items")]
    first = free_name(docs, "folded")
    start = [F.lit(0).cast("long").alias(names[0]), F.lit(b"").alias(names[1]), F.array().cast("array<string>").alias(names[2])]
    df = docs.select(F.col("text").cast("binary").alias(first), *[F.col(escaped(c)) for c in docs.columns], *start)
    for k, items in enumerate(blocks(bench, block_bytes)):
        if k:  # a task holds the windows of one block
            df = written(df)
        sent = _sent(docs.sparkSession, items)
        df = sent_in_parts(df).mapInArrow(_mark(sent, window, df.columns), df.schema)
    df = df.drop(first)
    counted = T.StructType([T.StructField(f.name, T.LongType() if f.name == names[1] else f.dataType) for f in df.schema])
    return df.mapInArrow(_count, counted), names


def contaminated(n_words: str, n_hit: str, one_in: int = ONE_IN):
    return (F.col(n_hit) > 0) & (F.col(n_hit) * one_in >= F.col(n_words))


def clean(docs: DataFrame, bench: DataFrame) -> DataFrame:
    """``docs`` without the contaminated rows."""
    df, (n, hit, _) = hits(docs, bench)
    return df.where(~contaminated(n, hit)).select(*[F.col(escaped(c)) for c in docs.columns])


def matches(docs: DataFrame, bench: DataFrame, window: int = WINDOW, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """(doc_id, item_id, doc_start, item_start, n_words): the longest verbatim matches, in words,
    of ``window`` words or whole shorter items; none lies inside another along the same diagonal."""

    def run(sent: Broadcast):
        def locate(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            w = _windows(sent, window)
            for b in batches:
                ids, start, _ = w.numbers(b.column(1))
                at, win = w.search(ids)
                many = w.places[win + 1] - w.places[win]
                of = np.repeat(np.arange(len(win)), many)
                place = np.arange(len(of)) - np.repeat(np.cumsum(many) - many, many) + w.places[win[of]]
                doc = np.searchsorted(start, at[of], "right") - 1
                item, offset, size = w.item[place], w.offset[place], w.size[win[of]]
                diagonal = at[of] - start[doc] - offset
                order = np.lexsort((offset, diagonal, doc, item))
                item, doc, diagonal, offset, size = (x[order] for x in (item, doc, diagonal, offset, size))
                # Equal items meet a place more than once.
                step = np.ones(len(item), bool)
                step[1:] = (item[1:] != item[:-1]) | (doc[1:] != doc[:-1]) | (diagonal[1:] != diagonal[:-1]) | (offset[1:] > offset[:-1] + 1)
                first = np.flatnonzero(step)
                last = np.r_[first[1:], len(item)][: len(first)] - 1
                cols = [diagonal[first] + offset[first], offset[first], offset[last] + size[last] - offset[first]]
                names = pa.array([w.names[k] for k in item[first]], pa.string())
                yield pa.RecordBatch.from_arrays([b.column(0).take(pa.array(doc[first])), names, *[pa.array(c.astype(np.int64)) for c in cols]], ["doc_id", "item_id", "doc_start", "item_start", "n_words"])

        return locate

    cols = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("binary"))
    out = None
    for items in blocks(bench, block_bytes):
        sent = _sent(docs.sparkSession, items)
        part = sent_in_parts(cols).mapInArrow(run(sent), "doc_id long, item_id string, doc_start long, item_start long, n_words long")
        out = part if out is None else out.unionByName(part)
    return out
