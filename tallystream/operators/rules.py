"""What is derived from frequent itemsets: association rules, closed and maximal sets, look-ups."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def association_rules(itemsets: DataFrame, n: int, min_conf: float) -> DataFrame:
    """(lhs, rhs, cnt, confidence, lift): a set of two or more less one item points to that item."""
    sets = itemsets.where(F.size("items") > 1).select("items", "cnt", F.explode("items").alias("rhs"))
    sets = sets.withColumn("lhs", F.array_remove("items", F.col("rhs")))
    left = itemsets.select(F.col("items").alias("lhs"), F.col("cnt").alias("n_lhs"))
    right = itemsets.where(F.size("items") == 1).select(F.get("items", F.lit(0)).alias("rhs"), F.col("cnt").alias("n_rhs"))
    both = sets.join(left, "lhs").join(right, "rhs")
    conf = F.col("cnt") / F.col("n_lhs")
    return both.where(conf >= min_conf).select("lhs", "rhs", "cnt", conf.alias("confidence"), (conf * n / F.col("n_rhs")).alias("lift"))


def _shorter(itemsets: DataFrame) -> DataFrame:
    """(items, cnt): every set of one item less than a given one, with that one's count."""
    rows = itemsets.where(F.size("items") > 1).select("items", "cnt", F.explode("items").alias("x"))
    return rows.select(F.array_remove("items", F.col("x")).alias("items"), "cnt")


def closed_itemsets(itemsets: DataFrame) -> DataFrame:
    """Sets that no larger set equals in count. Input must be complete: all subsets are in it."""
    return itemsets.join(_shorter(itemsets).distinct(), ["items", "cnt"], "left_anti")


def maximal_itemsets(itemsets: DataFrame) -> DataFrame:
    """Sets that no larger set holds."""
    return itemsets.join(_shorter(itemsets).select("items").distinct(), "items", "left_anti")


def itemset_lookup(baskets: DataFrame, wanted: DataFrame) -> DataFrame:
    """(qid, cnt): baskets that hold all items of ``wanted(qid, items)``; each item is found by a join,
    and a basket counts if it matched all of them. Baskets smaller than a set are not tried for it."""
    asked = wanted.select("qid", F.size("items").alias("least"), F.explode("items").alias("item"))
    need = wanted.select("qid", F.size("items").alias("need"))
    rows = baskets.select("seq", F.size("items").alias("size"), F.explode("items").alias("item")).join(asked, "item").where("size >= least")
    full = rows.groupBy("qid", "seq").agg(F.count(F.lit(1)).alias("got")).join(need, "qid").where(F.col("got") == F.col("need"))
    return need.select("qid").join(full.groupBy("qid").agg(F.count(F.lit(1)).alias("cnt")), "qid", "left").select("qid", F.coalesce("cnt", F.lit(0)).alias("cnt"))
