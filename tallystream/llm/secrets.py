"""Secret scans over an incremental ledger of blobs.

Every version of every path is content-addressed; the ledger says which blob has been scanned under
which rule version, so a run scans only pairs it has not seen, each distinct blob once, and joins the
findings back to all paths that ever held the blob. Spans are code points, end exclusive.

Null text is the empty blob. Null ids and repeated rows are paths like any other. A blob without a
finding is in the ledger with none.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import sent_in_parts



@dataclass(frozen=True)
class Rule:
    """A kind of secret: where it may stand, and how long its group must be to be one."""

    kind: str
    pattern: str
    group: int = 0
    least: int = 0
    version: int = 1
    any_case: bool = False

    @property
    def key(self) -> str:
        """Changes with whatever can change a finding."""
        of = f"{self.kind}\0{self.pattern}\0{self.group}\0{self.least}\0{self.version}\0{self.any_case}"
        return f"{self.kind}@{self.version}#{hashlib.sha256(of.encode()).hexdigest()[:12]}"

    def spans(self, text: str) -> list[tuple[int, int]]:
        # Letters in either case: A-Z and a-z only.
        found = re.finditer(self.pattern, text, re.ASCII | (re.IGNORECASE if self.any_case else 0))
        return [m.span() for m in found if len(m[self.group]) >= self.least]


#: Fixed values of the contract: three base kinds, in their order.
BASE = (
    Rule("assign", r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 6, any_case=True),
    Rule("access", r"AKIA[A-Z0-9]+", 0, 20),
    Rule("hex", r"[0-9a-f]{24,}", 0, 24),  # the runs of [0-9a-f]+ that are long enough
)
#: Kinds with a prefix or frame of their own.
MORE = (
    # Headers and a body of any length, up to the next frame.
    Rule("pem", r"-----BEGIN [A-Z ]{0,40}PRIVATE KEY-----(?:[A-Za-z0-9+/=\s:,.]|-(?!----))*-----END [A-Z ]{0,40}PRIVATE KEY-----", version=2),
    Rule("jwt", r"\beyJ[A-Za-z0-9_-]{8,}\.eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}"),
    Rule("hosted", r"\b(?:gh[pousr]_[A-Za-z0-9]{36}|glpat-[A-Za-z0-9_-]{20}|xox[abprs]-[A-Za-z0-9-]{10,}|sk_live_[A-Za-z0-9]{24,})"),
    Rule("bearer", r"\b[Bb]earer\x20+[A-Za-z0-9+/_.=-]{20,}"),
)
RULES = BASE + MORE

_FOUND = "array<struct<start:int,end:int>>"


def versions(docs: DataFrame, path: str = "doc_id", text: str = "text") -> DataFrame:
    """(path, blob, text): what the ledger needs of a table of texts."""
    body = F.coalesce(F.col(text), F.lit(""))
    return docs.select(F.col(path).alias("path"), F.sha2(body.cast("binary"), 256).alias("blob"), body.alias("text"))


def empty_ledger(like: DataFrame) -> DataFrame:
    return like.sparkSession.createDataFrame([], f"blob string, rule string, found {_FOUND}")


def _scan(rules: tuple[Rule, ...]):
    by_key = {r.key: r for r in rules}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            blobs, keys, found = [], [], []
            for blob, text, due in zip(b.column(0), b.column(1), b.column(2), strict=True):
                text = text.as_py()
                for key in due.as_py():
                    blobs.append(blob.as_py())
                    keys.append(key)
                    found.append([{"start": s, "end": e} for s, e in by_key[key].spans(text)])
            kind = pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32())]))
            yield pa.RecordBatch.from_arrays([pa.array(blobs, pa.string()), pa.array(keys, pa.string()), pa.array(found, kind)], ["blob", "rule", "found"])

    return run


def scan(history: DataFrame, ledger: DataFrame | None = None, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """New ledger rows (blob, rule, found) for the pairs of ``history(path, blob, text)`` and
    ``rules`` that ``ledger`` lacks. Each blob's text is sent once, to one task, and scanned once."""
    keys = [r.key for r in rules]
    if len(set(keys)) < len(keys):
        raise ValueError("two rules are the same")
    due = F.array(*map(F.lit, keys))
    if ledger is None:
        todo = history.select("blob", "text", due.alias("due"))
    else:
        seen = ledger.where(F.col("rule").isin(keys)).groupBy("blob").agg(F.collect_set("rule").alias("seen"))
        todo = history.join(seen, "blob", "left")
        todo = todo.select("blob", "text", F.array_except(due, F.coalesce("seen", F.array().cast("array<string>"))).alias("due"))
        todo = todo.where(F.size("due") > 0)
    once = todo.groupBy("blob").agg(F.first("text").alias("text"), F.first("due").alias("due"))
    return sent_in_parts(once).mapInArrow(_scan(tuple(rules)), f"blob string, rule string, found {_FOUND}")


def findings(history: DataFrame, ledger: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """(path, blob, spans): for every version of every path its spans under ``rules``, as an array
    of (start, place, kind, end) in order, where place is the rule's place in the list."""
    places = F.create_map(*[F.lit(x) for i, r in enumerate(rules) for x in (r.key, i)])
    kinds = F.create_map(*[F.lit(x) for r in rules for x in (r.key, r.kind)])
    own = ledger.where(F.col("rule").isin([r.key for r in rules]) & (F.size("found") > 0))
    rows = own.select("blob", F.transform("found", lambda x: F.struct(x.start.alias("start"), places[F.col("rule")].alias("place"), kinds[F.col("rule")].alias("kind"), x.end.alias("end"))).alias("part"))
    by_blob = rows.groupBy("blob").agg(F.array_sort(F.flatten(F.collect_list("part"))).alias("spans"))
    none = F.array().cast("array<struct<start:int,place:int,kind:string,end:int>>")
    return history.select("path", "blob").join(by_blob, "blob", "left").select("path", "blob", F.coalesce("spans", none).alias("spans"))


def joined(spans) -> F.Column:
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", x.kind, x.start.cast("string"), x.end.cast("string"))), ",")
