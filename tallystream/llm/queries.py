"""One query per operator of this subpackage, and their SQL where SQL can express them."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

import corpus_pipeline

from . import decontaminate, licenses, oracles, packing, pseudonyms, quality, repeats, resharding, secrets, simhash, token_counts
from .common import PSEUDONYM_KEY, TOKENIZERS, cut, octets, shared_folder, table


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE_SQL: dict[str, str] = dict(oracles.SQL)


def query(f: Callable[[SparkSession, str], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
    QUERIES[f.__name__] = f
    return f


@query
def op1_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = simhash.near_duplicates(table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


@query
def op10_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    df, (n_words, n_hit, items) = decontaminate.hits(docs, table(spark, sf_dir, "benchmark"))
    return df.select(
        "doc_id",
        F.col(n_words).alias("n_words"),
        F.col(n_hit).alias("n_hit"),
        F.size(items).cast("long").alias("n_items"),
        F.sha2(F.array_join(items, ","), 256).alias("items_sha256"),
        decontaminate.contaminated(n_words, n_hit).alias("contaminated"),
    )


@query
def op7_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.packed(table(spark, sf_dir, "documents"), f"{TOKENIZERS}/word_bpe_49k.json")


@query
def op9_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    history = secrets.versions(table(spark, sf_dir, "documents").select("doc_id", "text"))
    found = secrets.findings(history, cut(secrets.scan(history)))
    base = F.filter("spans", lambda x: x.place < len(secrets.BASE))
    places = F.transform("spans", lambda x: x.place)
    many = [(F.size(places) - F.size(F.array_remove(places, k))).cast("long").alias(f"n_{r.kind}") for k, r in enumerate(secrets.BASE)]
    return found.select(
        F.col("path").alias("doc_id"),
        *many,
        F.sha2(secrets.joined(base), 256).alias("base_sha256"),
        secrets.joined(F.col("spans")).alias("spans"),
    )


#: The layout that op4 starts from: 32 shards by the hash of the id, as before eight are added.
OLD_SHARDS, SHARDS = 32, 40


@query
def op4_resharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    old = F.pmod(F.xxhash64("doc_id"), F.lit(OLD_SHARDS))
    files = f"{shared_folder(spark)}/shards-{uuid.uuid4().hex}"
    placed = resharding.resharded(docs, old, SHARDS, files)
    return placed.select(
        "doc_id",
        (octets(F.col("text")) + resharding.ROW_BYTES).alias("size"),
        F.crc32(F.coalesce("text", F.lit("")).cast("binary")).alias("text_crc32"),
        F.lit("bytes").alias("law"),
        "shard",
        "slot",
        F.lit(None).cast("int").alias("grown_shard"),
    )


@query
def op5_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = token_counts.token_counts(table(spark, sf_dir, "documents"), f"{TOKENIZERS}/byte_bpe_50k.json")
    return found.withColumn("n_tokens", F.col("n_tokens").cast("long"))


@query
def op6_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "source")
    return quality.judged(docs).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "n_words_left")


@query
def op8_pseudonyms(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return pseudonyms.pseudonymise(docs, PSEUDONYM_KEY, count="n_replaced")


@query
def op3_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.scan(table(spark, sf_dir, "documents"))


@query
def op2_repeats(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    gone = F.aggregate("removed", F.lit(0).cast("long"), lambda s, r: s + r.end - r.start)
    return repeats.deduplicated(docs).select(
        "doc_id",
        (F.octet_length("kept") + gone).alias("n_bytes"),
        gone.alias("n_removed"),
        F.size("removed").cast("long").alias("n_spans"),
        F.sha2("kept", 256).alias("kept_sha256"),
    )


@query
def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    return corpus_pipeline.run(spark, sf_dir)


if corpus_pipeline.ORACLE_SQL:
    ORACLE_SQL["pipeline"] = corpus_pipeline.ORACLE_SQL
