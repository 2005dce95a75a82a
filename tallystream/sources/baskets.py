"""Builders of baskets (seq, tid, items): items distinct, sorted and never null, baskets never empty."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.hashing import uint32
from .arrivals import with_seq
from .streams import tokens
from .tables import table

#: Keeps two words of one item apart.
UNIT = "\x1f"


def canonical(items: Column) -> Column:
    return F.sort_array(F.array_distinct(F.array_compact(items)))


def to_long(baskets: DataFrame) -> DataFrame:
    """(seq, item), a row for each item of each basket."""
    return baskets.select("seq", F.explode("items").alias("item"))


def to_baskets(long: DataFrame) -> DataFrame:
    """(seq, items) from (seq, item): the way back."""
    return long.where(F.col("item").isNotNull()).groupBy("seq").agg(F.array_sort(F.collect_set("item")).alias("items"))


def dedupe_baskets(baskets: DataFrame) -> DataFrame:
    """The first of equal baskets, numbered anew."""
    first = baskets.groupBy("items").agg(F.min("seq").alias("_s"), F.min_by("tid", "seq").alias("tid"))
    return with_seq(first, ["_s"]).select("seq", "tid", "items")


def _sentence_rows(spark: SparkSession, sf_dir: str, docs: DataFrame | None = None) -> DataFrame:
    docs = table(spark, sf_dir, "documents") if docs is None else docs
    rows = docs.select("doc_id", F.posexplode(F.split("text", "[.\n]")).alias("pos", "sentence"))
    return rows.select("doc_id", "pos", canonical(tokens(F.col("sentence"))).alias("items")).where(F.size("items") > 0)


def sentences(spark: SparkSession, sf_dir: str, docs: DataFrame | None = None) -> DataFrame:
    """A basket for each sentence or line of ``documents``: its distinct words."""
    rows = with_seq(_sentence_rows(spark, sf_dir, docs), ["doc_id", "pos"])
    return rows.select("seq", F.concat_ws(":", "doc_id", "pos").alias("tid"), "items")


def sentence_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two neighbouring non-empty sentences of a document make one basket; a last one stays alone."""
    rows = _sentence_rows(spark, sf_dir)
    pair = F.floor((F.row_number().over(Window.partitionBy("doc_id").orderBy("pos")) - 1) / 2).alias("pair")
    both = rows.select("doc_id", pair, "items").groupBy("doc_id", "pair").agg(F.flatten(F.collect_list("items")).alias("items"))
    return with_seq(both.withColumn("items", canonical(F.col("items"))), ["doc_id", "pair"]).select("seq", F.concat_ws(":", "doc_id", "pair").alias("tid"), "items")


def _grouped(df: DataFrame, key: list[str], item: Column) -> DataFrame:
    rows = df.select(*key, item.alias("item")).where(F.col("item").isNotNull())
    got = rows.groupBy(*key).agg(F.array_sort(F.collect_set("item")).alias("items"))
    return with_seq(got, key).select("seq", F.concat_ws(":", *key).alias("tid"), "items")


def order_brands(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "lineitem").select("l_orderkey", F.col("l_partkey").alias("p_partkey"))
    rows = rows.join(table(spark, sf_dir, "part").select("p_partkey", "p_brand"), "p_partkey")
    return _grouped(rows, ["l_orderkey"], F.col("p_brand"))


def order_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "lineitem").select("l_orderkey", F.col("l_partkey").alias("p_partkey"))
    rows = rows.join(table(spark, sf_dir, "part").select("p_partkey", "p_brand", "p_type"), "p_partkey")
    return _grouped(rows, ["l_orderkey"], F.concat_ws(UNIT, "p_brand", "p_type"))


def order_suppliers(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _grouped(table(spark, sf_dir, "lineitem"), ["l_orderkey"], F.col("l_suppkey").cast("string"))


def customer_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey")
    rows = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey").join(orders, "l_orderkey")
    return _grouped(rows, ["o_custkey"], F.col("l_partkey").cast("string"))


def user_days(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _grouped(table(spark, sf_dir, "events").withColumn("day", F.to_date("ts")), ["user_id", "day"], F.col("event_type"))


def user_sessions(spark: SparkSession, sf_dir: str, gap_minutes: int = 30) -> DataFrame:
    """Event types of each run of a user's events that no longer gap breaks."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    rows = table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    far = F.coalesce((F.unix_micros("ts") - F.unix_micros(F.lag("ts").over(w)) > gap_minutes * 60_000_000).cast("int"), F.lit(1))
    rows = rows.withColumn("far", far).withColumn("session", F.sum("far").over(w))
    return _grouped(rows, ["user_id", "session"], F.col("event_type"))


def turns(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "conversations").select("conv_id", "turn", canonical(tokens(F.col("text"))).alias("items"))
    return with_seq(rows.where(F.size("items") > 0), ["conv_id", "turn"]).select("seq", F.concat_ws(":", "conv_id", "turn").alias("tid"), "items")


def page_tags(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Opening tags of each page; pages share most of them, so a largest length is needed in mining."""
    tags = F.regexp_extract_all(F.lower("html"), F.lit("<([a-z][a-z0-9]*)"), 1)
    rows = table(spark, sf_dir, "pages").select("page_id", canonical(tags).alias("items")).where(F.size("items") > 0)
    return with_seq(rows, ["page_id"]).select("seq", F.col("page_id").cast("string").alias("tid"), "items")


def active_dims(spark: SparkSession, sf_dir: str, above: float = 0.1) -> DataFrame:
    """Dimensions of each vector whose value is above a constant."""
    hot = F.filter(F.transform("embedding", lambda x, i: F.when(x > F.lit(above).cast("float"), F.concat(F.lit("d"), i))), lambda x: x.isNotNull())
    rows = table(spark, sf_dir, "embeddings").select("vec_id", canonical(hot).alias("items")).where(F.size("items") > 0)
    return with_seq(rows, ["vec_id"]).select("seq", F.col("vec_id").cast("string").alias("tid"), "items")


def fold_domain(baskets: DataFrame, m: int) -> DataFrame:
    """The same baskets over m items: each item becomes its hash modulo m."""
    items = F.transform("items", lambda x: F.concat(F.lit("i"), F.pmod(uint32(x, "domain"), F.lit(m))))
    return baskets.withColumn("items", canonical(items))


def replicated(baskets: DataFrame, times: int, total: int | None = None) -> DataFrame:
    """The stream so many times in a row."""
    n = baskets.count() if total is None else total
    copies = baskets.withColumn("_c", F.explode(F.sequence(F.lit(0), F.lit(times - 1))))
    return copies.withColumn("seq", (F.col("seq") + F.col("_c") * n).cast("long")).drop("_c")


def labelled_sentences(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sentences of documents that are labelled good and not toxic."""
    good = table(spark, sf_dir, "labels").where((F.col("quality") == 1) & (F.col("toxic") == 0)).select("doc_id")
    return sentences(spark, sf_dir, table(spark, sf_dir, "documents").join(good, "doc_id", "left_semi"))
