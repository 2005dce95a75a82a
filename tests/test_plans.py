"""The plans are those that hold at a thousand times the data."""

import re

from pyspark.sql import functions as F

from tallystream.functions.bounds import min_count
from tallystream.operators import chernoff_items, exact, itemsets, lossy_items
from tallystream.sources import streams


def plan(df):
    return df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))


def stream(spark):
    return spark.range(1, 10_001).select(F.col("id").alias("seq"), (F.col("id") % 97).cast("string").alias("item"))


def test_no_miner_gathers_all_rows_in_one_task(spark):
    s = stream(spark)
    for df in (
        chernoff_items.chernoff_items(s, 0.01, total=10_000),
        chernoff_items.chernoff_items(s, 0.01, mode="scheduled", total=10_000),
        chernoff_items.chernoff_items(s, 0.01, mode="sharded", total=10_000),
        lossy_items.lossy_items(s, 0.01, 0.001, 10_000),
        lossy_items.sticky_items(s, 0.01, 0.001, total=10_000),
        exact.exact_items(s, 0.01, 10_000),
    ):
        text = plan(df)
        assert "SinglePartition" not in text and "Cartesian" not in text and "NestedLoop" not in text


def test_scans_read_what_is_mined(spark, tmp_path):
    spark.range(100).select(F.col("id").alias("doc_id"), F.lit("some words").alias("text"), F.lit("x" * 50).alias("other")).write.parquet(str(tmp_path / "documents.parquet"))
    docs = spark.read.parquet(str(tmp_path / "documents.parquet"))
    text = plan(docs.select(F.explode(streams.tokens(F.col("text"))).alias("item")).groupBy("item").count())
    assert re.findall(r"ReadSchema: (.*)", text) == ["struct<text:string>"]


def test_floors_stand_before_the_merge_shuffle(spark):
    pools = chernoff_items.segment_pools(stream(spark), 0.05, 0.1, total=10_000)
    text = plan(pools.groupBy("item").agg(F.sum("cnt").alias("cnt")))
    tree = text.split("\n\n")[0]
    # From the top: final sum, exchange, partial sum, and below them the filter by the floor.
    assert tree.index("Exchange") < tree.index("Filter") and tree.count("Exchange") == 2
    assert min_count(0.05, 10_000) == 500


def test_segments_in_one_task_are_dealt_by_segment(spark):
    b = stream(spark).select("seq", F.array("item").alias("items"))
    text = plan(itemsets.segment_itemsets(b, 0.05, 0.1, local="arrow", total=10_000))
    assert "hashpartitioning(seg" in text and "FlatMapGroupsInArrow" in text
