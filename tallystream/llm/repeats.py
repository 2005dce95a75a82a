"""Repeated 50-byte strings: shard Burrows-Wheeler transforms merged by interleave refinement.

Which texts need indexing is found first, exactly. Every 50-byte window has one anchor, the least
hash of its 26-byte grams; equal windows have equal anchors, so windows can only be equal within an
anchor. A scan counts anchors in buckets and keeps two Bloom filters of bounded size: anchors that two
documents share, and anchors with so many occurrences that their group must be split by window.
Consecutive windows with one anchor are a fragment; fragments of shared anchors are made distinct
(with the smallest document of each) and dealt by anchor, or by window under a split anchor.

In its bucket, a shard of fragments gets its transform; the transforms' interleave is refined symbol
by symbol (each round sorts the merged rows stably by the symbol before them), rows that have become
unique are retired, and what is left in one block after 50 rounds is a repeated interval with a common
prefix of 50 bytes or more, no suffix having been sorted anew. The smallest document of an interval
keeps its bytes, the others lose theirs.

Null texts are empty. A null doc_id counts as larger than every id; rows with the same id never
remove from each other; equal rows get equal results. Texts of any length are scanned whole.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import octets, released, sent_in_parts, written

LENGTH = 50
GRAM = 26
#: Bytes of a Bloom filter, whatever the corpus; a fuller filter lets more through, and loses nothing.
BLOOM_BYTES = 24 << 20
#: Text bytes for each bucket of anchors or fragments.
BUCKET_BYTES = 8 << 20
#: Occurrences beyond which an anchor's group is split by window.
SPLIT = 50_000
#: Bytes of fragments in one shard's transform.
SHARD_BYTES = 1 << 18
LAST = (1 << 63) - 1
#: Bytes hashed at a time: places in a block have 16 bits.
BLOCK = 1 << 15
_U = np.uint64
_ODD = _U(0x9E3779B97F4A7C15)


def _mixed(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> _U(31))) * _U(0xBF58476D1CE4E5B9)
    return h ^ (h >> _U(29))


def _powers(gram: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of an odd number for a block of places, and their inverses."""
    up, down = np.full(BLOCK + gram, _ODD, _U), np.full(BLOCK, _U(pow(int(_ODD), -1, 1 << 64)))
    up[0], down[0] = 1, 0xD6E8FEB86659FD93
    return np.multiply.accumulate(up), np.multiply.accumulate(down)


def _starts(*columns: np.ndarray) -> np.ndarray:
    """Where a run of equal rows begins, of sorted columns."""
    new = np.zeros(len(columns[0]), bool)
    new[:1] = True
    for c in columns:
        new[1:] |= c[1:] != c[:-1]
    return np.flatnonzero(new)


def _distinct(x: np.ndarray) -> np.ndarray:
    x = np.sort(x)
    return x[_starts(x)]


def _sliding_min(x: np.ndarray, width: int) -> np.ndarray:
    have = 1
    while 2 * have <= width:
        x, have = np.minimum(x[:-have], x[have:]), 2 * have
    return np.minimum(x[: len(x) - (width - have)], x[width - have :]) if width > have else x


def _anchors(data: np.ndarray, length: int, gram: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hash of each run of ``gram`` bytes, the windows at which the anchor's place changes, and those places.

    Blocks that stay in a processor's cache: differences of sums of powers hash the grams, whose first
    16 bits above their place find the least, and the leftmost of equals, in every window.
    """
    up, down = _powers(gram)
    span, many = length - gram + 1, len(data) - gram + 1
    hashes, at, to = np.empty(many, _U), [], []
    places = np.arange(BLOCK, dtype=np.uint32)
    for lo in range(0, many - span + 1, BLOCK - span + 1):
        m = min(BLOCK, many - lo)
        sums = np.zeros(m + gram, _U)
        part = data[lo : lo + m + gram - 1].astype(_U)
        part += _U(1)
        part *= up[: len(part)]
        np.cumsum(part, out=sums[1 : len(part) + 1])
        h = hashes[lo : lo + m]
        np.subtract(sums[gram : m + gram], sums[:m], out=h)
        h *= down[:m]
        key = (h >> _U(48)).astype(np.uint32)
        key <<= np.uint32(16)
        key |= places[:m]
        low = _sliding_min(key, span).astype(np.uint16)
        new = np.flatnonzero(low[1:] != low[:-1])
        new += 1
        at.append(np.r_[0, new] + lo)
        to.append(low[np.r_[0, new]].astype(np.int64) + lo)
    at, to = np.concatenate(at), np.concatenate(to)
    new = np.r_[True, to[1:] != to[:-1]]
    return hashes, at[new], to[new]


def _print(hashes: np.ndarray, at: np.ndarray, n: np.ndarray, length: int, gram: int) -> np.ndarray:
    """64-bit hash of the bytes under ``n`` windows from ``at`` on: three grams cover them all."""
    out = _mixed(hashes[at]) * _ODD + _mixed(hashes[at + length - gram] + _U(0x1234567))
    out = _mixed(out) * _ODD + _mixed(hashes[at + n + (length - gram - 1)] + n.astype(_U))
    return _mixed(out)


def fragments(data: bytes, start: np.ndarray, end: np.ndarray, length: int = LENGTH, gram: int = GRAM) -> tuple[np.ndarray, ...]:
    """(anchor hash, text, first byte, windows) of the fragments of the texts data[start:end], in order.

    A fragment is the longest run of windows with one anchor; it spans windows + length - 1 bytes.
    """
    return _fragments(data, start, end, length, gram)[:4]


def _fragments(data: bytes, start: np.ndarray, end: np.ndarray, length: int = LENGTH, gram: int = GRAM) -> tuple[np.ndarray, ...]:
    """What ``fragments`` gives, and the hashes of all grams of the data."""
    if not gram < length <= 2 * gram:
        raise ValueError("two grams must cover a window")
    long = np.flatnonzero(end - start >= length)
    none = np.empty(0, _U), *(np.empty(0, np.int64),) * 3, np.empty(0, _U)
    if not len(long):
        return none
    hashes, at, anchor = _anchors(np.frombuffer(data, np.uint8), length, gram)
    begin, behind = start[long], end[long] - length + 1
    under = np.searchsorted(at, begin, "right") - 1
    new = at[under] != begin
    both, anchor = np.insert(at, under[new] + 1, begin[new]), np.insert(anchor, under[new] + 1, anchor[under[new]])
    of = np.searchsorted(begin, both, "right") - 1
    n = np.minimum(np.r_[both[1:], behind[-1]], behind[of]) - both
    keep = (of >= 0) & (n > 0)
    return _mixed(hashes[anchor[keep]]), long[of[keep]], both[keep], n[keep], hashes


def _chunks(b: pa.RecordBatch, most: int = 1 << 20) -> Iterator[tuple[int, bytes, np.ndarray, np.ndarray]]:
    """Texts of a batch (its last column) joined to about so many bytes: first row, data, starts, ends.

    A longer text is cut into parts that overlap by a window less a byte, each with its own row, so a
    part's windows are the text's; the last of the four then says where in its text a part begins.
    """
    texts = [t.as_py() or b"" for t in b.column(b.num_columns - 1)]
    rows, parts, offsets, size = [], [], [], 0
    for i, t in enumerate(texts):
        for lo in range(0, max(1, len(t) - LENGTH + 1), most):
            part = t[lo : lo + most + LENGTH - 1]
            if len(part) < LENGTH:
                continue
            if size + len(part) > 2 * most and parts:
                yield _joined(rows, parts, offsets)
                rows, parts, offsets, size = [], [], [], 0
            rows.append(i)
            parts.append(part)
            offsets.append(lo)
            size += len(part)
    if parts:
        yield _joined(rows, parts, offsets)


def _joined(rows, parts, offsets):
    n = np.array([len(p) for p in parts], np.int64)
    end = np.cumsum(n)
    return np.array(rows), b"".join(parts), end - n, end, np.array(offsets, np.int64)


def bucket_of(h: np.ndarray, buckets: int) -> np.ndarray:
    return (((h >> _U(40)) * _U(buckets)) >> _U(24)).astype(np.int64)


def shape(total_bytes: int) -> dict:
    """Buckets of work for so many bytes of text, and the parts of a filter and the bytes of each."""
    buckets = max(1, -(-total_bytes // BUCKET_BYTES))
    parts = min(buckets, 1024)
    return {"buckets": buckets, "parts": parts, "size": max(64, min(BLOOM_BYTES, total_bytes // 32) // parts)}


def _bit_places(low: np.ndarray, bucket: np.ndarray | int, of: dict) -> list[np.ndarray]:
    """The two bits of each hash, in the part of its bucket: of the hash only the last 32 bits count,
    which are enough to tell the anchors of one bucket apart."""
    part = np.asarray(bucket, np.int64) * of["parts"] // of["buckets"] * (8 * of["size"])
    low = low.astype(_U)
    return [part + (x % _U(8 * of["size"])).astype(np.int64) for x in (low, _mixed(low * _ODD) >> _U(32))]


def among(members: dict, h: np.ndarray) -> np.ndarray:
    """Which hashes may be members of a filter; members always are."""
    one, two = (members["bits"][at >> 3] >> (7 - (at & 7)).astype(np.uint8) for at in _bit_places(h & _U(0xFFFFFFFF), bucket_of(h, members["buckets"]), members))
    return (one & two & 1).astype(bool)


def _bits(h: np.ndarray, of: dict, bucket: int) -> tuple[int, bytes]:
    """The part of a filter that hashes of one bucket fall into, with their bits set."""
    part = bucket * of["parts"] // of["buckets"]
    out = np.zeros(8 * of["size"], bool)
    for at in _bit_places(h.astype(np.uint32), bucket, of):
        out[at - part * 8 * of["size"]] = True
    return part, np.packbits(out).tobytes()


def _or(t: pa.Table) -> pa.Table:
    out = {"part": t["part"][:1]}
    for name in t.column_names[1:]:
        bits = np.zeros(len(t[name][0].as_py()), np.uint8)
        for x in t[name]:
            bits |= np.frombuffer(x.as_buffer(), np.uint8)
        out[name] = pa.array([bits.tobytes()], pa.binary())
    return pa.table(out)


def filters(bits: DataFrame, of: dict) -> list[dict]:
    """Whole filters from the bits of their parts, one for each column behind ``part``: plain arrays,
    as what is broadcast must load where this package is not installed."""
    schema = ", ".join(f"{n} {t}" for n, t in bits.dtypes)
    whole = bits if of["parts"] == of["buckets"] else bits.groupBy("part").applyInArrow(_or, schema)
    rows = {r.part: r for r in whole.collect()}  # BLOOM_BYTES for each column
    none = b"\0" * of["size"]
    return [of | {"bits": np.frombuffer(b"".join(bytes(rows[k][n]) if k in rows else none for k in range(of["parts"])), np.uint8)} for n in bits.columns[1:]]


def _count_anchors(buckets: int):
    """For each bucket the batch's anchors, those of two of its documents twice, the frequent ones' counts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for rows, data, start, end, _ in _chunks(b):
                h, text, _, _, _ = _fragments(data, start, end)
                if not len(h):
                    continue
                order = np.argsort(h)
                h, doc = h[order], rows[text][order]
                first = _starts(h)
                many = np.minimum.reduceat(doc, first) != np.maximum.reduceat(doc, first)
                count, u = np.diff(np.r_[first, len(h)]), h[first]
                k = bucket_of(u, buckets)
                cuts = _starts(k)
                packed = lambda x: x.astype("<u4").tobytes()
                u, cols = u.astype(np.uint32), [[], [], []]
                for x, y in zip(cuts, np.r_[cuts[1:], len(k)], strict=True):
                    s = slice(x, y)
                    cols[0].append(packed(u[s][~many[s]]))
                    cols[1].append(packed(u[s][many[s]]))
                    often = count[s] > 1
                    cols[2].append(packed(np.stack([u[s][often], count[s][often].astype(np.uint32)], 1)))
                yield pa.RecordBatch.from_arrays([pa.array(k[cuts], pa.int32()), *[pa.array(c, pa.binary()) for c in cols]], ["bucket", "once", "shared", "often"])

    return run


def _read(t: pa.Table, name: str, kind: str) -> np.ndarray:
    return np.frombuffer(b"".join(t[name].to_pylist()), kind)


def _shared_and_hot(of: dict, split: int):
    def run(t: pa.Table) -> pa.Table:
        read = lambda name: _read(t, name, "<u4")
        once, shared, often = read("once"), read("shared"), read("often").reshape(-1, 2)
        h, n = np.unique(np.concatenate([once, shared]), return_counts=True)
        twice = _distinct(np.concatenate([h[n > 1], shared]))
        total = n.astype(np.int64)
        extra, at = np.unique(often[:, 0], return_inverse=True)
        np.add.at(total, np.searchsorted(h, extra), np.bincount(at, often[:, 1].astype(np.float64) - 1, len(extra)).astype(np.int64) if len(extra) else 0)
        bucket = t["bucket"][0].as_py()
        part, one = _bits(twice, of, bucket)
        return pa.table({"part": pa.array([part], pa.int32()), "shared": pa.array([one], pa.binary()), "hot": pa.array([_bits(h[total > split], of, bucket)[1]], pa.binary())})

    return run


def _docs(docs: DataFrame) -> DataFrame:
    text = F.coalesce(F.col("text"), F.lit("")).cast("binary")
    return docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(LAST)).alias("did"), F.xxhash64(text).alias("th"), text.alias("text"))


def anchors(docs: DataFrame, of: dict, split: int = SPLIT) -> dict[str, dict]:
    """Filters of the anchors that two documents share, and of those to split."""
    sent = docs.mapInArrow(_count_anchors(of["buckets"]), "bucket int, once binary, shared binary, often binary")
    made = sent.groupBy("bucket").applyInArrow(_shared_and_hot(of, split), "part int, shared binary, hot binary")
    return dict(zip(("shared", "hot"), filters(made, of), strict=True))


def _candidates(data: bytes, start: np.ndarray, end: np.ndarray, known: dict[str, dict]) -> tuple:
    """(key, hash, text, first byte, windows) of the fragments that may repeat, split ones by window."""
    h, text, at, n, hashes = _fragments(data, start, end)
    keep = among(known["shared"], h)
    h, text, at, n = h[keep], text[keep], at[keep], n[keep]
    wide = among(known["hot"], h)
    if wide.any():
        m = n[wide]
        each = np.repeat(at[wide], m) + np.arange(m.sum()) - np.repeat(np.cumsum(m) - m, m)
        one = np.ones(len(each), np.int64)
        key = _mixed(_print(hashes, each, one, LENGTH, GRAM) + _ODD)
        h = np.concatenate([h[~wide], key])
        text = np.concatenate([text[~wide], np.repeat(text[wide], m)])
        at, n = np.concatenate([at[~wide], each]), np.concatenate([n[~wide], one])
    return h, _print(hashes, at, n, LENGTH, GRAM), text, at, n


def _sent_fragments(shared: Broadcast, buckets: int, met: Broadcast | None = None):
    """For each bucket the distinct fragments of a chunk's shared anchors, side by side, with their
    smallest and largest document: their hashes only, or, once it is known which anchors have
    several, those anchors' bytes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            did = b.column(0).to_numpy()
            for rows, data, start, end, _ in _chunks(b):
                h, fh, text, at, n = _candidates(data, start, end, shared.value)
                if met is not None:
                    keep = among(met.value, h)
                    h, fh, text, at, n = h[keep], fh[keep], text[keep], at[keep], n[keep]
                if not len(h):
                    continue
                order = np.argsort(fh)
                h, fh, d = h[order], fh[order], did[rows[text[order]]]
                first = _starts(h, fh)
                at, n = at[order[first]], n[order[first]]
                cols = [h[first].view(np.int64), fh[first].view(np.int64), np.minimum.reduceat(d, first), np.maximum.reduceat(d, first), n.astype(np.uint8)]
                bucket = bucket_of(h[first], buckets)
                order = np.argsort(bucket, kind="stable")
                bucket, at, n = bucket[order], at[order], n[order]
                cuts = _starts(bucket)
                ends = np.r_[cuts[1:], len(bucket)]
                out = [pa.array(bucket[cuts], pa.int32())]
                for c in cols:
                    c = c[order].tobytes()
                    w = len(c) // len(order)
                    out.append(pa.array([c[w * x : w * y] for x, y in zip(cuts.tolist(), ends.tolist(), strict=True)], pa.binary()))
                if met is not None:
                    one = [data[x : x + m + LENGTH - 1] for x, m in zip(at.tolist(), n.tolist(), strict=True)]
                    out.append(pa.array([b"".join(one[x:y]) for x, y in zip(cuts.tolist(), ends.tolist(), strict=True)], pa.binary()))
                yield pa.RecordBatch.from_arrays(out, ["bucket", "h", "fh", "low", "high", "n", "frag"][: len(out)])

    return run


def _occurrences(shared: Broadcast, lost: Broadcast):
    """Where the fragments are that lose a window in some document."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for rows, data, start, end, offset in _chunks(b):
                h, fh, text, at, _ = _candidates(data, start, end, shared.value)
                keep = among(lost.value, h ^ fh)
                h, fh, text, at = h[keep], fh[keep], text[keep], at[keep]
                row = pa.array(rows[text])
                cols = [pa.array(h.view(np.int64)), pa.array(fh.view(np.int64)), b.column(0).take(row), b.column(1).take(row), pa.array((at - start[text] + offset[text]).astype(np.int64))]
                yield pa.RecordBatch.from_arrays(cols, ["h", "fh", "did", "th", "pos"])

    return run


class Transform:
    """Burrows-Wheeler transform of a shard of strings, each with an end of its own.

    Rows are the suffixes in order of their first ``depth`` symbols; ``before`` is the byte before
    each and ``to`` the row of the suffix that begins with it. ``ends`` are the rows of the suffixes
    that stand right behind a run of ``depth`` symbols of their string.
    """

    def __init__(self, strings: list[bytes], depth: int = LENGTH):
        size = np.array([len(s) + 1 for s in strings], np.int64)
        data = np.frombuffer(b"\0".join(strings) + b"\0", np.uint8).astype(np.int64) + 1
        last = np.cumsum(size) - 1
        data[last] = 0
        n = len(data)
        # Seven symbols at once; what stands behind a string's end only settles ties, never a prefix.
        key, width = data.copy(), min(7, depth)
        for j in range(1, width):
            key = (key << 9) | np.concatenate([data[j:], np.zeros(min(j, n), np.int64)])
        bits = n.bit_length()
        while True:
            order = np.argsort(key)
            rank = np.empty(n, np.int64)
            of = key[order]
            rank[order] = np.cumsum(np.r_[0, of[1:] != of[:-1]]) + 1
            if width >= depth:
                break
            # As many ranks side by side as a key has room for.
            key, have = rank, width
            for k in range(1, 63 // bits):
                step = min(k * width, depth - width)
                key = (key << bits) | np.concatenate([rank[step:], np.zeros(min(step, n), np.int64)])
                have = width + step
                if have >= depth:
                    break
            width = have
        self.sa = order
        row = np.empty(n, np.int64)
        row[order] = np.arange(n)
        self.before = (data[order - 1] - 1).astype(np.uint8)
        self.to = row[order - 1]
        self.string = np.repeat(np.arange(len(size)), size)[order]
        self.offset = order - (last - size + 1)[self.string]
        self.ends = np.flatnonzero(self.offset >= depth)


def merged(shards: list[Transform], depth: int = LENGTH, prefixes: bool = False):
    """Repeated intervals of the merged transform: (rows, interval) of all rows that share their first
    ``depth`` symbols with another, rows counted through the shards one after another.

    Round t holds the merged order, by their first t symbols, of the suffixes that lie ``depth`` - t
    symbols right of one that has ``depth`` symbols; those already unique are retired, as what
    extends a unique suffix to the left is unique as well. Two symbols are taken at a time. With
    ``prefixes``, the number of rows still sharing a prefix is returned too, for each round.
    """
    base = np.cumsum([0] + [len(s.sa) for s in shards])
    before = np.concatenate([s.before for s in shards])
    to = np.concatenate([s.to + b for s, b in zip(shards, base[:-1], strict=True)])
    rows = np.concatenate([s.ends + b for s, b in zip(shards, base[:-1], strict=True)])
    block, sharing = np.zeros(len(rows), np.int32), []
    # Of two bytes the one next to the suffix weighs less: the other begins what is sorted.
    pair, over = before.astype(np.uint16) | before[to].astype(np.uint16) << 8, to[to]
    for left in range(depth, 0, -2):
        symbol = pair[rows] if left > 1 else before[rows]
        order = np.argsort(symbol, kind="stable")
        symbol, block = symbol[order], block[order]
        rows = (over if left > 1 else to)[rows[order]]
        new = np.ones(len(rows) + 1, bool)
        new[1:-1] = (symbol[1:] != symbol[:-1]) | (block[1:] != block[:-1])
        kept = ~(new[:-1] & new[1:])
        block = np.cumsum(new[:-1], dtype=np.int32)[kept]
        rows = rows[kept]
        sharing.append(len(rows))
        if not len(rows):
            break
    return (rows, block, sharing) if prefixes else (rows, block)


def smallest(frags: list[bytes], low: np.ndarray, depth: int = LENGTH, shard_bytes: int = SHARD_BYTES) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(fragment, window, smallest document) of every window of the fragments, in order."""
    n = np.maximum(0, np.array([len(f) for f in frags], np.int64) - depth + 1)
    base = np.cumsum(n) - n
    owner = np.repeat(np.arange(len(frags)), n)
    least = low[owner]
    shards, start, size = [], 0, 0
    for i, f in enumerate(frags):
        size += len(f) + 1
        if size >= shard_bytes or i == len(frags) - 1:
            shards.append((start, Transform(frags[start : i + 1], depth)))
            start, size = i + 1, 0
    if shards:
        rows, block = merged([t for _, t in shards], depth)
        if len(rows):
            at = np.concatenate([base[t.string + s] + t.offset for s, t in shards])[rows]
            first = np.flatnonzero(np.r_[True, block[1:] != block[:-1]])
            least[at] = np.repeat(np.minimum.reduceat(least[at], first), np.diff(np.r_[first, len(block)]))
    return owner, np.arange(len(owner)) - base[owner], least


def _grouped(t: pa.Table) -> tuple[np.ndarray, ...]:
    """(h, fh, low, high, n, row) of the distinct fragments, and which are alone under their key."""
    h, fh, low, high = (_read(t, c, "<i8") for c in ("h", "fh", "low", "high"))
    n = _read(t, "n", "u1").astype(np.int64)
    order = np.lexsort((fh, h))
    h, fh = h[order], fh[order]
    first = _starts(h, fh)
    low, high = np.minimum.reduceat(low[order], first), np.maximum.reduceat(high[order], first)
    h, fh, row = h[first], fh[first], order[first]
    begin = _starts(h)
    size = np.diff(np.r_[begin, len(h)])
    return h, fh, low, high, n[row], row, np.repeat(size == 1, size)


def _ranges(h, fh, off, n, low) -> dict:
    return {k: pa.array(np.asarray(c, np.int64)) for k, c in zip(("h", "fh", "off", "n", "low"), (h, fh, off, n, low), strict=True)}


def _sift(of: dict):
    def run(t: pa.Table) -> pa.Table:
        """A fragment alone under its key has no other to meet: its own smallest document is its
        windows'. The keys of the others go into a filter, in a row of its own."""
        h, fh, low, high, n, _, alone = _grouped(t)
        part, bits = _bits(_distinct(h[~alone]).view(_U), of, t["bucket"][0].as_py())
        own = alone & (low < high)
        zero, k = np.zeros(1, np.int64), int(own.sum())
        cols = _ranges(*[np.concatenate([c, zero]) for c in (h[own], fh[own], np.zeros(k), n[own], low[own])])
        return pa.table(cols | {"part": pa.array([part] * (k + 1), pa.int32()), "met": pa.array([None] * k + [bits], pa.binary())})

    return run


def _index(t: pa.Table) -> pa.Table:
    """(h, fh, off, n, low): ranges of windows with their smallest document, of fragments that share
    their key with others and can lose any."""
    h, fh, low, high, n, row, alone = _grouped(t)
    met = np.flatnonzero(~alone)
    frags, end = b"".join(t["frag"].to_pylist()), np.cumsum(_read(t, "n", "u1").astype(np.int64) + LENGTH - 1)
    end = end[row[met]]
    begin = end - n[met] - LENGTH + 1
    own, window, least = smallest([frags[x:y] for x, y in zip(begin.tolist(), end.tolist(), strict=True)], low[met])
    own = met[own]
    lost = least < high[own]
    own, window, least = own[lost], window[lost], least[lost]
    runs = _starts(own, least, window - np.arange(len(window)))
    of = own[runs]
    return pa.table(_ranges(h[of], fh[of], window[runs], np.diff(np.r_[runs, len(own)]), least[runs]))


_FRAGMENT = "bucket int, h binary, fh binary, low binary, high binary, n binary"
_RANGE = "h long, fh long, off long, n long, low long"


def _alone(rows: DataFrame, shared: Broadcast, of: dict) -> DataFrame:
    sent = rows.select("did", "text").mapInArrow(_sent_fragments(shared, of["buckets"]), _FRAGMENT)
    return written(sent.groupBy("bucket").applyInArrow(_sift(of), f"{_RANGE}, part int, met binary"))


def _met(rows: DataFrame, shared: Broadcast, met: Broadcast, of: dict) -> DataFrame:
    sent = rows.select("did", "text").mapInArrow(_sent_fragments(shared, of["buckets"], met), f"{_FRAGMENT}, frag binary")
    return written(sent.groupBy("bucket").applyInArrow(_index, _RANGE))


def _dealt(buckets: int):
    """For each bucket the batch's fragments, as one hash each."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            h = _distinct((b.column(0).to_numpy() ^ b.column(1).to_numpy()).view(_U))
            first = _starts(bucket_of(h, buckets))
            own = [h[x:y].astype("<u8").tobytes() for x, y in zip(first, np.r_[first[1:], len(h)], strict=False)]
            yield pa.RecordBatch.from_arrays([pa.array(bucket_of(h[first], buckets), pa.int32()), pa.array(own, pa.binary())], ["bucket", "own"])

    return run


def _losing(of: dict):
    def run(t: pa.Table) -> pa.Table:
        h = _distinct(_read(t, "own", "<u8"))
        part, bits = _bits(h, of, t["bucket"][0].as_py())
        return pa.table({"part": pa.array([part], pa.int32()), "lost": pa.array([bits], pa.binary())})

    return run


def _lost(index: DataFrame, of: dict) -> dict:
    """A filter of the fragments in the index."""
    dealt = index.select("h", "fh").mapInArrow(_dealt(of["buckets"]), "bucket int, own binary")
    return filters(dealt.groupBy("bucket").applyInArrow(_losing(of), "part int, lost binary"), of)[0]


def spans(docs: DataFrame, split: int = SPLIT) -> DataFrame:
    """(did, th, spans): the removed windows of each text that loses any, as (start, n) ranges."""
    spark = docs.sparkSession
    send = spark.sparkContext.broadcast
    of = shape(docs.agg(F.sum(octets(F.col("text")))).first()[0] or 0)
    rows = sent_in_parts(_docs(docs))
    shared = send(anchors(rows, of, split))
    released(spark)
    alone = _alone(rows, shared, of)
    met = send(filters(alone.where(F.col("met").isNotNull()).select("part", "met"), of)[0])
    released(spark)
    index = alone.where(F.col("met").isNull()).select("h", "fh", "off", "n", "low").unionByName(_met(rows, shared, met, of))
    lost = send(_lost(index, of))
    released(spark)
    at = rows.mapInArrow(_occurrences(shared, lost), "h long, fh long, did long, th long, pos long")
    gone = at.join(index, ["h", "fh"]).where(F.col("low") < F.col("did"))
    gone = gone.select("did", "th", F.struct((F.col("pos") + F.col("off")).alias("start"), "n").alias("span"))
    found = written(gone.groupBy("did", "th").agg(F.collect_list("span").alias("spans")))
    del at, gone
    released(spark)
    return found


def _removed(doc: np.ndarray, start: np.ndarray, n: np.ndarray, length: int = LENGTH) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(document, start, end) of the maximal removed runs of bytes, from ranges of removed windows."""
    order = np.lexsort((start, doc))
    doc, start = doc[order], start[order]
    far = np.int64(1) << 40  # documents one behind another, further apart than any text is long
    reach = np.maximum.accumulate(doc * far + start + n[order] + length - 1)
    new = np.ones(len(doc), bool)
    new[1:] = (doc * far + start)[1:] > reach[:-1]
    first = np.flatnonzero(new)
    last = np.r_[first[1:], len(doc)][: len(first)] - 1
    return doc[first], start[first], reach[last] - doc[last] * far


def _cut_out(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        lists = b.column(2)
        many = np.array(pc.fill_null(pc.list_value_length(lists), 0), np.int64)
        flat = pc.list_flatten(lists)
        start, n = (np.array(flat.field(k), np.int64) for k in (0, 1))
        doc = np.repeat(np.arange(b.num_rows), many)
        runs = _removed(doc, start, n)
        cuts = np.searchsorted(runs[0], np.arange(b.num_rows + 1))
        begin, end, kept = runs[1].tolist(), runs[2].tolist(), []
        for i, text in enumerate(b.column(1)):
            text = text.as_py()
            if cuts[i] < cuts[i + 1]:
                own = slice(cuts[i], cuts[i + 1])
                text = b"".join(text[x:y] for x, y in zip([0, *end[own]], [*begin[own], len(text)], strict=True))
            kept.append(text)
        spans_ = pa.StructArray.from_arrays([pa.array(runs[1]), pa.array(runs[2])], ["start", "end"])
        removed = pa.ListArray.from_arrays(pa.array(cuts, pa.int32()), spans_)
        yield pa.RecordBatch.from_arrays([b.column(0), pa.array(kept, pa.binary()), removed], ["doc_id", "kept", "removed"])


def deduplicated(docs: DataFrame, split: int = SPLIT) -> DataFrame:
    """(doc_id, kept binary, removed array<struct<start,end>>): every text without its repeats."""
    lost = spans(docs, split)
    rows = _docs(docs).withColumn("doc_id", F.when(F.col("did") < LAST, F.col("did")))
    both = rows.join(lost, ["did", "th"], "left").select("doc_id", "text", "spans")
    return both.mapInArrow(_cut_out, "doc_id long, kept binary, removed array<struct<start:long,end:long>>")
