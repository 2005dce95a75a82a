"""From raw documents to packed training sequences, one written table after another."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tallystream.llm import decontaminate, packing, pseudonyms, quality, simhash
from tallystream.llm.common import PSEUDONYM_KEY, TOKENIZERS, escaped, free_name, table, written


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejected documents go; lines above the limits go from the others."""
    return quality.clean(docs)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates stays, the one of the smallest id."""
    return simhash.one_of_each(docs)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold enough of the benchmark go."""
    return decontaminate.clean(docs, table(spark, sf_dir, "benchmark"))


def pii(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Valid personal numbers, dates and addresses give way to pseudonyms."""
    n = free_name(docs, "n_replaced")
    new = pseudonyms.pseudonymise(docs, PSEUDONYM_KEY, count=n)
    if "n_chars" in docs.columns:
        size = F.length("text").cast(docs.schema["n_chars"].dataType)
        new = new.withColumn("n_chars", F.when(F.col(n) > 0, size).otherwise(F.col("n_chars")))
    return new.select(*[F.col(escaped(c)) for c in docs.columns])


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every piece of every document with its place in a training sequence."""
    # Workers share their machines with what the JVM has grown to in the stages before.
    return packing.packed(docs, f"{TOKENIZERS}/word_bpe_49k.json", remember=20_000, at_once=100)


STAGES = [
    ("quality_rules", quality_rules),
    ("near_dedup", near_dedup),
    ("decontamination", decontamination),
    ("pii", pii),
    ("pack", pack),
]

#: Fingerprints, keyed permutations and token ids have no SQL; a brute-force version stands in tests.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        out = stage(spark, docs, sf_dir)
        docs = written(out) if k < len(STAGES) - 1 else out
    return docs
