"""Token counts by section, from one encoding of each whole document.

Every token is a span of characters, that of the tokenizer's offsets. Sections are spans of characters too,
sorted and disjoint, so the interval join is one merge of two sorted columns for each document, done
where the document was encoded; no token leaves its task. A token that crosses a boundary is allotted
by an explicit rule:

* ``start``: to the section of its first character;
* ``majority``: to the section that holds most of its characters, the earlier one of equals;
* ``share``: to each section by its part of the token's characters.

Tokens outside all sections are counted under section -1, so counts always add up to the document's.
Null and empty texts have no token and one empty section 0. Null ids and repeated rows each keep
their rows. Sections of a document are its lines, each with the line break that ends it.
"""

from __future__ import annotations

import json
from collections.abc import Callable, Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import sent_in_parts, worker_store

RULES = ("start", "majority", "share")
Spans = list[tuple[int, int]]


def lines(text: str) -> Spans:
    """Spans of the lines, the break included; an empty text is one empty line."""
    ends = np.flatnonzero(np.frombuffer(text.encode("utf-32-le", "surrogatepass"), "<u4") == 10) + 1
    edges = [0, *ends.tolist()]
    if edges[-1] < len(text) or not text:
        edges.append(len(text))
    return list(zip(edges[:-1], edges[1:], strict=True))


def attribute(tokens: np.ndarray, sections: np.ndarray, rule: str = "majority") -> np.ndarray:
    """Tokens of each section, and last those of none.

    ``tokens`` and ``sections`` are (n, 2) spans; sections are sorted and disjoint.
    """
    out = np.zeros(len(sections) + 1)
    if not len(tokens):
        return out
    begin, end = tokens[:, 0], tokens[:, 1]
    if not len(sections):
        out[-1] = len(tokens)
        return out
    first = np.searchsorted(sections[:, 1], begin, "right")
    # An empty token belongs where it stands.
    last = np.maximum(np.searchsorted(sections[:, 0], end, "left") - 1, 0)
    at = np.minimum(first, len(sections) - 1)
    inside = (first < len(sections)) & (sections[at, 0] <= begin)
    plain = inside & (end <= sections[at, 1])
    out[: len(sections)] += np.bincount(at[plain], minlength=len(sections))
    for t in np.flatnonzero(~plain):
        b, e = int(begin[t]), int(end[t])
        span = np.arange(min(first[t], len(sections)), min(last[t] + 1, len(sections)))
        part = np.maximum(0, np.minimum(sections[span, 1], e) - np.maximum(sections[span, 0], b)) if len(span) else np.empty(0)
        if rule == "start":
            out[at[t] if inside[t] else -1] += 1
        elif rule == "share" and e > b:
            out[span] += part / (e - b)
            out[-1] += 1 - part.sum() / (e - b)
        elif len(part) and part.max() * 2 >= e - b - part.sum() + part.max() and part.max() >= e - b - part.sum():
            out[span[int(part.argmax())]] += 1
        else:
            out[-1] += 1
    return out


def token_bytes(tokenizer) -> np.ndarray | None:
    """Bytes of each token, where tokens are the text's bytes cut up and nothing else: every byte has
    a character of its own, and none is added, dropped or rewritten. Otherwise None."""
    spec = json.loads(tokenizer.to_str())
    pre, model, vocab = spec["pre_tokenizer"] or {}, spec["model"], spec["model"].get("vocab", {})
    plain = pre.get("type") == "ByteLevel" and not pre["add_prefix_space"] and model["type"] == "BPE"
    rewrites = [spec["normalizer"], spec["post_processor"], spec["truncation"], spec["padding"]]
    rewrites += [model.get(k) for k in ("dropout", "unk_token", "continuing_subword_prefix", "end_of_word_suffix", "byte_fallback")]
    if not plain or any(rewrites) or not all(t["special"] for t in spec["added_tokens"]) or sum(len(t) == 1 for t in vocab) < 256:
        return None
    out = np.zeros(max(vocab.values()) + 1, np.int64)
    for t, k in vocab.items():
        out[k] = len(t)
    return out


class TokenSpans:
    """Character spans of the tokens of whole texts, each encoded once and as it is.

    Where tokens are the text's bytes, their lengths give the tokenizer's own offsets, which it then
    need not work out; what does not add up to the text is encoded with offsets.
    """

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        store = worker_store("token_counts")
        if ("spans", path) not in store:
            store["spans", path] = Tokenizer.from_file(path)
            store["spans", path].encode_special_tokens = True  # their strings in a text are text
            store["bytes", path] = token_bytes(store["spans", path])
        self.tokenizer, self.bytes = store["spans", path], store["bytes", path]

    def by_bytes(self, text: str) -> np.ndarray | None:
        ids = self.tokenizer.encode_batch_fast([text], add_special_tokens=False)[0].ids
        size = self.bytes[np.array(ids, np.int64)]
        end = np.cumsum(size)
        raw = np.frombuffer(text.encode(), np.uint8)
        if (end[-1] if len(end) else 0) != len(raw):
            return None
        spans = np.stack([end - size, end], 1)
        if len(raw) > len(text):  # to the characters that hold a token's first byte and its last
            at = np.cumsum((raw & 0xC0) != 0x80) - 1
            spans = np.stack([at[spans[:, 0]], at[spans[:, 1] - 1] + 1], 1)
        return spans

    def of(self, texts: list[str]) -> Iterator[np.ndarray]:
        for t in texts:
            spans = None if self.bytes is None else self.by_bytes(t)
            if spans is not None:
                yield spans
                continue
            offsets = self.tokenizer.encode(t, add_special_tokens=False).offsets
            yield np.fromiter(chain.from_iterable(offsets), np.int64, 2 * len(offsets)).reshape(-1, 2)


def _count(tokenizer: str, split: Callable[[str], Spans], rule: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = TokenSpans(tokenizer)
        names = ["doc_id", "section", "start", "end", "n_tokens"]
        for whole in batches:
            for lo in range(0, whole.num_rows, 1000):
                b = whole.slice(lo, 1000)
                texts = [t or "" for t in b.column(1).to_pylist()]
                row, number, start, end, count = [], [], [], [], []
                for i, (text, tokens) in enumerate(zip(texts, encoder.of(texts), strict=True)):
                    spans = np.array(split(text), np.int64).reshape(-1, 2)
                    n = attribute(tokens, spans, rule)
                    k = len(spans) + (n[-1] > 0)
                    row.append(np.full(k, i))
                    number.append(np.r_[np.arange(len(spans)), [-1] * (k - len(spans))])
                    start.append(np.r_[spans[:, 0], [0] * (k - len(spans))])
                    end.append(np.r_[spans[:, 1], [0] * (k - len(spans))])
                    count.append(n[:k])
                cols = [np.concatenate(x) for x in (number, start, end)]
                arrays = [b.column(0).take(pa.array(np.concatenate(row))), *[pa.array(c.astype(np.int64)) for c in cols], pa.array(np.concatenate(count))]
                yield pa.RecordBatch.from_arrays(arrays, names)

    return run


def token_counts(docs: DataFrame, tokenizer: str, split: Callable[[str], Spans] = lines, rule: str = "majority") -> DataFrame:
    """(doc_id, section, start, end, n_tokens double): tokens of every section of every document."""
    if rule not in RULES:
        raise ValueError(f"no such rule: {rule}")
    cols = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string"))
    return sent_in_parts(cols).mapInArrow(_count(tokenizer, split, rule), "doc_id long, section long, start long, end long, n_tokens double")


def field_counts(rows: DataFrame, fields: list[str], tokenizer: str, rule: str = "majority", between: str = "\n") -> DataFrame:
    """(doc_id, field, n_tokens): fields are joined by ``between`` into one document and encoded
    once; the separators' own tokens go by the rule, or to field null where they cross nothing."""
    text = F.concat_ws(between, *[F.coalesce(F.col(f).cast("string"), F.lit("")) for f in fields])
    sizes = F.array(*[F.length(F.coalesce(F.col(f).cast("string"), F.lit(""))) for f in fields])
    cols = rows.select(F.col("doc_id").cast("long"), text.alias("text"), sizes.alias("sizes"))
    gap = len(between)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = TokenSpans(tokenizer)
        for b in batches:
            ids, names, counts = [], [], []
            texts = b.column(1).to_pylist()
            for i, (tokens, sizes) in enumerate(zip(encoder.of(texts), b.column(2).to_pylist(), strict=True)):
                begin = np.cumsum([0] + [s + gap for s in sizes[:-1]])
                spans = np.stack([begin, begin + np.array(sizes)], 1)
                for f, n in zip([*fields, None], attribute(tokens, spans, rule), strict=True):
                    ids.append(i)
                    names.append(f)
                    counts.append(float(n))
            yield pa.RecordBatch.from_arrays([b.column(0).take(pa.array(ids, pa.int64())), pa.array(names, pa.string()), pa.array(counts, pa.float64())], ["doc_id", "field", "n_tokens"])

    return sent_in_parts(cols).mapInArrow(run, "doc_id long, field string, n_tokens double").where(F.col("field").isNotNull() | (F.col("n_tokens") > 0))
