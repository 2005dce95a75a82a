"""Best-fit-decreasing packing of token sequences, with a segment tree over remaining capacities.

Documents are tokenised whole and only those longer than a sequence are cut. Pieces are dealt evenly
over groups of a bounded number of pieces; each group is sorted by length and packed by itself, the
tightest open sequence found in logarithmic time. A group's sequences are full but for its last few,
so the loss against one single group is a few sequences for each GROUP pieces.

Null and empty texts are documents without words: one piece, the separator alone. Repeated rows and
null ids are packed row by row. An empty table gives no sequence.
"""

from __future__ import annotations

import re
import struct
import unicodedata
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from .common import cut, sent_in_parts, worker_store

CAPACITY = 2048
SEPARATOR = 0
#: Pieces that one task packs at a time.
GROUP = 200_000
#: Words of which a worker remembers the ids, at about 200 bytes each.
REMEMBERED = 500_000
#: Documents of which a worker learns the words together.
AT_ONCE = 500


#: Letters of which a word goes to the tokenizer's model as it is: they are no others' parts, and
#: their lower case is one letter.
_LETTERS = [c for c in map(chr, range(0x41, 0x250)) if c.isalpha() and len(c.lower()) == 1 and ord(c.lower()) < 0x250 and unicodedata.normalize("NFC", c) == c]
_STOPS = ".,;:|!?"


def _byte_signs() -> dict[int, str]:
    """The character by which byte-level vocabularies write each byte."""
    own = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    rest = [b for b in range(256) if b not in set(own)]
    return {b: chr(b) for b in own} | {b: chr(256 + k) for k, b in enumerate(rest)}


class WordIds:
    """Ids of texts by a tokenizer that never joins characters across ASCII white space.

    Such a tokenizer gives for a text what it gives for the text's words, one after another, so the
    ids of words met before are looked up. A worker keeps the first words that it met, for all its
    tasks. A word of plain letters, with or without stops after it, is cut at the stops only, and its
    letters go to the tokenizer's model in the vocabulary's spelling; other words go the whole way.
    """

    def __init__(self, path: str, remember: int = REMEMBERED):
        from tokenizers import Tokenizer

        self.remember = remember
        store = worker_store("packing")
        if ("words", path) not in store:
            store["words", path] = (Tokenizer.from_file(path), {})
        self.tokenizer, self.known = store["words", path]
        signs = _byte_signs()
        self.spell = {ord(c): "".join(signs[b] for b in c.lower().encode()) for c in _LETTERS}
        self.plain = re.compile(f"([{''.join(_LETTERS)}]+)([{_STOPS}]*)").fullmatch

    def _learn(self, new: list[bytes]) -> dict[bytes, bytes]:
        out, whole, known = {}, [], self.known
        model, plain, spell, pack, stops = self.tokenizer.model.tokenize, self.plain, self.spell, struct.pack, {"": b"", b"": b""}

        def of(letters: str) -> bytes:
            ids = [t.id for t in model(letters)]
            return pack(f"<{len(ids)}I", *ids)

        for w in new:
            base = w.rstrip(_STOPS.encode())
            if base.isalpha():  # ASCII letters, of which the lower case is often known
                low, stop = base.lower(), w[len(base) :]
                got = known.get(low) or out.get(low)
                if got is None:
                    got = out[low] = of(low.decode())
            else:
                m = plain(text := w.decode("utf-8", "replace"))
                if m is None:
                    whole.append((w, text))
                    continue
                letters, stop = m.groups()
                got = of(letters.translate(spell))
            if stop not in stops:
                stops[stop] = self._whole([stop if isinstance(stop, str) else stop.decode()])[0]
            out[w] = got + stops[stop]
        out.update(zip((w for w, _ in whole), self._whole([t for _, t in whole]), strict=True))
        return out

    def _whole(self, texts: list[str]) -> list[bytes]:
        got = []
        for at in range(0, len(texts), 4096):
            for e in self.tokenizer.encode_batch_fast(texts[at : at + 4096], add_special_tokens=False):
                got.append(struct.pack(f"<{len(e.ids)}I", *e.ids))
        return got

    def of(self, texts: list[list[bytes]]) -> list[bytes]:
        """Little-endian 32-bit ids of each list of words."""
        known = self.known
        new = list(set().union(*texts) - known.keys()) if texts else []
        learned = self._learn(new)
        known.update(learned)
        look = known.__getitem__
        got = [b"".join(map(look, t)) for t in texts]
        if len(known) > self.remember:
            for w in learned:
                del known[w]
        return got


def _pieces(path: str, capacity: int, remember: int, at_once: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids = WordIds(path, remember)
        end = struct.pack("<I", SEPARATOR)
        for whole in batches:
            for at in range(0, whole.num_rows, at_once):
                b = whole.slice(at, at_once)
                rows = []
                words = [(t.as_py() or b"").split() for t in b.column(0)]
                for i, got in enumerate(ids.of(words)):
                    got += end
                    for p, lo in enumerate(range(0, len(got), 4 * capacity)):
                        part = got[lo : lo + 4 * capacity]
                        rows.append((i, p, lo // 4, len(part) // 4, zlib.crc32(part)))
                cols = [list(x) for x in zip(*rows, strict=True)]
                kept = [c.take(pa.array(cols[0])) for c in b.columns[1:]]
                new = [pa.array(cols[1], pa.int32())] + [pa.array(x, pa.int64()) for x in cols[2:]]
                yield pa.RecordBatch.from_arrays(kept + new, b.schema.names[1:] + ["piece", "start", "length", "ids_crc32"])

    return run


def pieces(docs: DataFrame, tokenizer: str, capacity: int = CAPACITY, remember: int = REMEMBERED, at_once: int = AT_ONCE) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32): every document's ids and the separator, cut only
    where longer than a sequence."""
    cols = docs.select(F.col("text").cast("binary"), F.col("doc_id").cast("long"))
    return sent_in_parts(cols).mapInArrow(_pieces(tokenizer, capacity, remember, at_once), "doc_id long, piece int, start long, length long, ids_crc32 long")


class OpenBins:
    """Segment tree over remaining capacities: which of them an open sequence has."""

    def __init__(self, capacity: int):
        self.leaves = 1 << capacity.bit_length()
        self.count = [0] * (2 * self.leaves)
        self.bins: list[list[int]] = [[] for _ in range(capacity + 1)]

    def add(self, room: int, name: int) -> None:
        self.bins[room].append(name)
        at = room + self.leaves
        while at:
            self.count[at] += 1
            at >>= 1

    def take(self, need: int) -> tuple[int, int] | None:
        """Removes the open sequence with the least room of at least ``need``: (name, room)."""
        count, at = self.count, need + self.leaves
        if not count[at]:
            while at > 1 and (at & 1 or not count[at + 1]):
                at >>= 1
            if at <= 1:
                return None
            at += 1
            while at < self.leaves:
                at = 2 * at if count[2 * at] else 2 * at + 1
        room = at - self.leaves
        while at:
            count[at] -= 1
            at >>= 1
        return self.bins[room].pop(), room


def best_fit_decreasing(lengths: np.ndarray, capacity: int = CAPACITY) -> tuple[np.ndarray, np.ndarray]:
    """Sequence and offset of each length; every length must be from 1 to the capacity."""
    order = np.argsort(-lengths, kind="stable")
    bins, seq, offset, n = OpenBins(capacity), np.zeros(len(lengths), np.int64), np.zeros(len(lengths), np.int64), 0
    for i, need in zip(order.tolist(), lengths[order].tolist(), strict=True):
        got = bins.take(need)
        if got is None:
            name, room, n = n, capacity, n + 1
        else:
            name, room = got
        seq[i], offset[i] = name, capacity - room
        if room > need:
            bins.add(room - need, name)
    return seq, offset


def _pack_group(capacity: int):
    def run(t: pa.Table) -> pa.Table:
        t = t.sort_by([("length", "descending"), ("ids_crc32", "ascending")])
        seq, offset = best_fit_decreasing(t["length"].to_numpy(), capacity)
        seq = seq + t["grp"][0].as_py() * (1 << 32)
        return t.drop_columns(["grp"]).append_column("sequence_id", pa.array(seq)).append_column("offset", pa.array(offset))

    return run


def pack(found: DataFrame, capacity: int = CAPACITY, group: int = GROUP) -> DataFrame:
    """Adds sequence_id and offset to rows with ``length`` and ``ids_crc32``; ``found`` must be cut
    off from its source, for it is read twice."""
    groups = max(1, -(-found.count() // group))
    dealt = found.withColumn("grp", F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32", F.monotonically_increasing_id()), F.lit(groups)))
    schema = T.StructType([*found.schema, T.StructField("sequence_id", T.LongType()), T.StructField("offset", T.LongType())])
    return dealt.groupBy("grp").applyInArrow(_pack_group(capacity), schema)


def packed(docs: DataFrame, tokenizer: str, capacity: int = CAPACITY, group: int = GROUP, remember: int = REMEMBERED, at_once: int = AT_ONCE) -> DataFrame:
    """Every piece of every document with its place; ``remember`` words are kept in each worker, and
    the words of ``at_once`` documents are learned together."""
    return pack(cut(pieces(docs, tokenizer, capacity, remember, at_once)), capacity, group)


def sequences(docs: DataFrame, places: DataFrame, tokenizer: str, capacity: int = CAPACITY) -> DataFrame:
    """(sequence_id, ids): the packed ids themselves.

    A piece is found again by document, number and checksum, null ids among them; of pieces equal in
    these each takes one of their places.
    """

    key = ["doc_id", "piece", "ids_crc32"]
    nth = F.row_number().over(Window.partitionBy(*key).orderBy(F.lit(0)))

    def cut_ids(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids = WordIds(tokenizer)
        for b in batches:
            rows = []
            words = [(t.as_py() or b"").split() for t in b.column(0)]
            for doc, got in zip(b.column(1).to_pylist(), ids.of(words), strict=True):
                got = np.frombuffer(got + struct.pack("<I", SEPARATOR), "<u4").astype(np.int32)
                parts = [got[lo : lo + capacity] for lo in range(0, len(got), capacity)]
                rows += [(doc, p, zlib.crc32(x.tobytes()), x) for p, x in enumerate(parts)]
            cols = list(zip(*rows, strict=True)) if rows else [(), (), (), ()]
            kinds = (pa.int64(), pa.int32(), pa.int64(), pa.list_(pa.int32()))
            yield pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(cols, kinds, strict=True)], [*key, "ids"])

    cols = docs.select(F.col("text").cast("binary"), F.col("doc_id").cast("long"))
    parts = sent_in_parts(cols).mapInArrow(cut_ids, "doc_id long, piece int, ids_crc32 long, ids array<int>").withColumn("nth", nth)
    to = places.withColumn("nth", nth).select("sequence_id", "offset", *[F.col(c).alias(f"to_{c}") for c in (*key, "nth")])
    parts = parts.join(to, [F.col(c).eqNullSafe(F.col(f"to_{c}")) for c in (*key, "nth")])
    parts = parts.groupBy("sequence_id").agg(F.sort_array(F.collect_list(F.struct("offset", "ids"))).alias("parts"))
    return parts.select("sequence_id", F.flatten("parts.ids").alias("ids"))
