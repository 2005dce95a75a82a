"""Quality rules: counts on the text itself, and lines that too many documents of a host repeat.

Lines are normalised (words in lower case, one space between them) and hashed. For each host the
distinct documents that hold a line are counted, equal texts being one document; a line that more
than ``LINE_DOCS`` of a host's documents hold is removed if they are more than ``LINE_SHARE`` of them
or more than ``LINE_MOST``, so the limit stops growing with the host. A document that fails a base rule, or that removal leaves depleted, is rejected. Everything runs in
DataFrame functions: texts never leave the scan, only hashes of lines are counted, summed before they
are shuffled, so a hot host or line is spread over all tasks.

Null and empty texts have no words and fail. A null host is a host of its own. Equal rows get equal
verdicts, whatever their ids; null ids keep their rows. Line hashes have 64 bits.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import SPACE, cut, escaped, free_name

#: Fixed values of the base rules.
SYMBOLS = "#*$%&|<>"
WINDOW = 8
LEAST_WORDS = 20
MOST_REPEATED = 30
#: A line is removed above so many documents of its host, and above such a part of them or so many in
#: any host, whichever is less.
LINE_DOCS = 20
LINE_SHARE = 0.05
LINE_MOST = 200
#: A document is depleted if fewer words than this are left, or a smaller part than this.
LEFT_WORDS = 20
LEFT_SHARE = 0.3


def _words(of: Column) -> Column:
    return F.array_remove(F.split(of, f"[{SPACE}]+", -1), "")


def _paired(a: Column, by: int) -> Column:
    """Hash of each element with the one ``by`` places on; the last ``by`` mean nothing."""
    on = F.slice(a, F.lit(by + 1), F.greatest(F.size(a), F.lit(0)))
    return F.zip_with(a, on, lambda x, y: F.xxhash64(x, y))


def measures(docs: DataFrame) -> tuple[DataFrame, dict[str, str]]:
    """All columns of ``docs`` and the measures of each text, with the measures' names.

    Measures: n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, and lines, an
    array of (h, n): hash and words of every line that has a word.
    """
    used = docs
    names = {}
    for k in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "lines", "a", "b"):
        names[k] = free_name(used, f"q_{k}")
        used = used.withColumn(names[k], F.lit(None))
    own = [F.col(escaped(c)) for c in docs.columns]
    a, b = names.pop("a"), names.pop("b")
    text = F.coalesce(F.col("text"), F.lit(""))
    raw = F.filter(F.split(text, "\n", -1), lambda x: x.rlike(f"[^{SPACE}]"))
    df = docs.select(*own, text.alias(a), raw.alias(b))
    gone = "\t\n\x0b\x0c\r "
    base = {
        "word_chars": F.length(F.translate(a, gone, "")),
        "n_symbols": F.length(a) - F.length(F.translate(a, SYMBOLS, "")),
        "n_dup_lines": F.size(b) - F.size(F.array_distinct(b)),
    }
    done = [v.cast("long").alias(names[k]) for k, v in base.items()]
    df = df.select(*own, *done, F.transform(b, _words).alias(a))
    line = F.transform(a, lambda w: F.struct(F.xxhash64(F.lower(F.array_join(w, " "))).alias("h"), F.size(w).alias("n")))
    done = [F.col(names[k]) for k in base]
    df = df.select(*own, *done, line.alias(names["lines"]), F.transform(F.flatten(a), lambda w: F.xxhash64(w)).alias(a))
    done = [*done, F.col(names["lines"])]
    df = df.select(*own, *done, F.size(a).cast("long").alias(names["n_words"]), _paired(F.col(a), 1).alias(a))
    done = [*done, F.col(names["n_words"])]
    for by in (2, 4):
        df = df.select(*own, *done, _paired(F.col(a), by).alias(a))
    df = df.select(*own, *done, F.slice(a, 1, F.greatest(F.size(a) - WINDOW + 1, F.lit(0))).alias(a))
    # Most texts repeat no window: only the others' windows are sorted with their places.
    again = F.when(F.size(F.array_distinct(a)) < F.size(a), F.sort_array(F.transform(a, lambda h, i: F.struct(h.alias("h"), i.alias("i")))))
    df = df.select(*own, *done, again.alias(a))
    twin = F.filter(a, lambda x, i: F.coalesce(F.get(F.col(a), i - 1).h == x.h, F.lit(False)) | F.coalesce(F.get(F.col(a), i + 1).h == x.h, F.lit(False)))
    df = df.select(*own, *done, F.sort_array(F.transform(twin, lambda x: x.i)).alias(a))
    steps = F.zip_with(a, F.slice(a, F.lit(2), F.greatest(F.size(a) - 1, F.lit(0))), lambda x, y: F.least(F.coalesce(y - x, F.lit(WINDOW)), F.lit(WINDOW)))
    covered = F.when(F.col(a).isNull(), F.lit(0).cast("long")).otherwise(F.aggregate(steps, F.lit(0).cast("long"), lambda s, x: s + x))
    df = df.select(*own, *done, covered.alias(names["n_repeat_words"]))
    n, rep = F.col(names["n_words"]), F.col(names["n_repeat_words"])
    return df.withColumn(names["base_failed"], (n < LEAST_WORDS) | (100 * rep > MOST_REPEATED * n)), names


def frequent_lines(lines: DataFrame, line_docs: int = LINE_DOCS, line_share: float = LINE_SHARE, line_most: int = LINE_MOST) -> DataFrame:
    """(host, h) of the lines above the limits, from rows of distinct texts (host, ..., lines)."""
    n = lines.groupBy("host").agg(F.count(F.lit(1)).alias("docs"))
    held = lines.select("host", F.explode(F.array_distinct(F.transform("lines", lambda x: x.h))).alias("h"))
    held = held.groupBy("host", "h").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > line_docs)
    return held.join(n, "host").where((F.col("n") > F.col("docs") * line_share) | (F.col("n") > line_most)).select("host", "h")


def _key(df: DataFrame, host: str) -> list[Column]:
    text = F.coalesce(F.col("text"), F.lit(""))
    named = F.concat(F.lit("="), F.col(escaped(host)).cast("string"))
    return [F.coalesce(named, F.lit("")).alias("host"), F.xxhash64(text).alias("t1"), F.crc32(text.cast("binary")).alias("t2")]


def judged(docs: DataFrame, host: str = "source", line_docs: int = LINE_DOCS, line_share: float = LINE_SHARE, line_most: int = LINE_MOST) -> DataFrame:
    """One row for each row of ``docs``: doc_id, the measures, n_words_left, kept, the key of its
    text (host, t1, t2) and gone, the hashes of its removed lines (null if none)."""
    cols = docs.select(F.col("doc_id"), F.col("text"), *_key(docs, host))
    df, names = measures(cols)
    keep = ["doc_id", "host", "t1", "t2"]
    df = cut(df.select(*keep, *[F.col(v).alias(k) for k, v in names.items()]))
    texts = df.select("host", "t1", "t2", "lines").where(F.size("lines") > 0).dropDuplicates(["host", "t1", "t2"])
    often = frequent_lines(texts, line_docs, line_share, line_most)
    lines = texts.select("host", "t1", "t2", F.explode("lines").alias("l")).select("host", "t1", "t2", F.col("l.h").alias("h"), F.col("l.n").alias("n"))
    hit = lines.join(often, ["host", "h"]).groupBy("host", "t1", "t2").agg(F.sum("n").alias("n_gone"), F.collect_set("h").alias("gone"))
    out = df.drop("lines").join(hit, ["host", "t1", "t2"], "left")
    left = F.col("n_words") - F.coalesce("n_gone", F.lit(0))
    depleted = F.col("n_gone").isNotNull() & ((left < LEFT_WORDS) | (left < F.col("n_words") * LEFT_SHARE))
    return out.withColumns({"n_words_left": left, "kept": ~F.col("base_failed") & ~depleted}).drop("n_gone")


def clean(docs: DataFrame, host: str = "source") -> DataFrame:
    """``docs`` without the rejected rows, and their texts without the removed lines; an ``n_chars``
    column is counted anew where the text changed."""
    verdicts = judged(docs, host).select("host", "t1", "t2", "kept", "gone").where(~F.col("kept") | F.col("gone").isNotNull())
    verdicts = verdicts.dropDuplicates(["host", "t1", "t2"])
    names = {k: free_name(docs, f"k_{k}") for k in ("host", "t1", "t2", "kept", "gone")}
    verdicts = verdicts.select(*[F.col(k).alias(v) for k, v in names.items()])
    keyed = docs.select("*", *[c.alias(names[k]) for c, k in zip(_key(docs, host), ("host", "t1", "t2"), strict=True)])
    df = keyed.join(verdicts, [names[k] for k in ("host", "t1", "t2")], "left").where(F.coalesce(F.col(names["kept"]), F.lit(True)))
    gone = F.col(names["gone"])
    stays = F.filter(F.split("text", "\n", -1), lambda x: ~F.array_contains(gone, F.xxhash64(F.lower(F.array_join(_words(x), " ")))) | ~x.rlike(f"[^{SPACE}]"))
    text = F.when(gone.isNull(), F.col("text")).otherwise(F.array_join(stays, "\n"))
    cols = [text.alias(c) if c.lower() == "text" else F.when(gone.isNull(), F.col(escaped(c))).otherwise(F.length(text)).cast(docs.schema[c].dataType).alias(c) if c.lower() == "n_chars" else F.col(escaped(c)) for c in docs.columns]
    return df.select(*cols)
