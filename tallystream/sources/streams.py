"""The item streams that the experiments mine, from the given tables, and generated ones."""

from __future__ import annotations

import bisect

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.hashing import TWO32, uint32, uint32_sql
from .arrivals import EVENT_ORDER, LINEITEM_ORDER, item_stream, with_seq
from .tables import table

#: Fixed value: a word is a run of letters.
WORD = r"\p{L}+"
ZIPF_RANKS = 20_000


def tokens(text: Column) -> Column:
    return F.regexp_extract_all(F.lower(text), F.lit(f"({WORD})"), 1)


def words(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every word of ``documents`` in order of document and place.

    Places are summed by document, so only one row a document is sorted, not one a word.
    """
    docs = table(spark, sf_dir, "documents").select("doc_id", tokens(F.col("text")).alias("w")).where(F.size("w") > 0)
    sizes = with_seq(docs.select("doc_id", F.size("w").cast("long").alias("n")), ["doc_id"])
    block = F.floor((F.col("seq") - 1) / 4096)
    sums = sizes.groupBy(block.alias("b")).agg(F.sum("n").alias("n"))
    before = F.coalesce(F.sum("n").over(Window.orderBy("b").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    first = sums.select("b", before.alias("first"))  # a row for each 4,096 documents
    inner = F.coalesce(F.sum("n").over(Window.partitionBy("b").orderBy("seq").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    base = sizes.withColumn("b", block).withColumn("inner", inner).join(first, "b").select("doc_id", (F.col("first") + F.col("inner")).alias("base"))
    rows = docs.join(base, "doc_id").select("base", F.posexplode("w").alias("pos", "item"))
    return rows.select((F.col("base") + F.col("pos") + 1).cast("long").alias("seq"), "item")


def parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return item_stream(table(spark, sf_dir, "lineitem"), F.col("l_partkey"), LINEITEM_ORDER)


def customers(spark: SparkSession, sf_dir: str) -> DataFrame:
    return item_stream(table(spark, sf_dir, "orders"), F.col("o_custkey"), ["o_orderdate", "o_orderkey"])


def users(spark: SparkSession, sf_dir: str) -> DataFrame:
    return item_stream(table(spark, sf_dir, "events"), F.col("user_id"), EVENT_ORDER)


def event_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    return item_stream(table(spark, sf_dir, "events"), F.col("event_type"), EVENT_ORDER)


def zipf_edges(z: float, ranks: int = ZIPF_RANKS) -> list[int]:
    """Upper edges of the ranks on a scale of 32 bits, as whole numbers."""
    total = sum(1 / r**z for r in range(1, ranks + 1))
    out, acc = [], 0.0
    for r in range(1, ranks + 1):
        acc += 1 / r**z
        out.append(round(acc / total * TWO32))
    out[-1] = TWO32
    return out


def _rank(edges: list[int]):
    bounds = np.array(edges, np.int64)

    @F.pandas_udf("long")
    def rank(u: pd.Series) -> pd.Series:
        return pd.Series(np.searchsorted(bounds, u.to_numpy(), "right") + 1)

    return rank


def zipf_items(n_rows: DataFrame, z: float, ranks: int = ZIPF_RANKS, seed: str = "zipf") -> DataFrame:
    """(seq, item): each ``seq`` of the rows gets a rank of a Zipf law by the hash of its number."""
    return n_rows.select("seq", _rank(zipf_edges(z, ranks))(uint32(F.col("seq"), seed)).cast("string").alias("item"))


def zipf(spark: SparkSession, sf_dir: str, z: float) -> DataFrame:
    """A Zipf stream as long as ``lineitem``; the numbers of its rows are all that it takes from it."""
    n = table(spark, sf_dir, "lineitem").count()
    return zipf_stream(spark, n, z)


def zipf_stream(spark: SparkSession, n: int, z: float, ranks: int = ZIPF_RANKS, seed: str = "zipf") -> DataFrame:
    return zipf_items(spark.range(1, n + 1).withColumnRenamed("id", "seq"), z, ranks, seed)


def zipf_sql(z: float, ranks: int = ZIPF_RANKS, seed: str = "zipf") -> str:
    """The same stream in DuckDB, as (seq, item)."""
    edges = ", ".join(map(str, zipf_edges(z, ranks)))
    return f"""
      SELECT r.seq, CAST(e.rnk AS VARCHAR) AS item
      FROM (SELECT seq, {uint32_sql('seq', seed)} AS u FROM (SELECT unnest(range(1, (SELECT count(*) FROM lineitem) + 1)) AS seq)) r
      ASOF JOIN (SELECT row_number() OVER () AS rnk, lo FROM (SELECT unnest(list_value(0, {edges})) AS lo) WHERE lo < {TWO32}) e
      ON r.u >= e.lo"""


def pattern_baskets(spark: SparkSession, n: int, avg_len: float, avg_pattern: float, n_items: int = 10_000, n_patterns: int = 2000, seed: int = 7) -> DataFrame:
    """(seq, tid, items): baskets of the published generator of market-basket data.

    Patterns have Poisson lengths, share items with the one before, an exponential weight and a
    corruption level; a basket of Poisson length takes weighted patterns until it is full.
    """
    rng = np.random.default_rng(seed)
    patterns: list[np.ndarray] = []
    for _ in range(n_patterns):
        size = max(1, rng.poisson(avg_pattern))
        old = patterns[-1] if patterns else np.empty(0, np.int64)
        share = min(len(old), size, int(round(size * min(1.0, rng.exponential(0.5)))))
        own = rng.choice(old, share, replace=False) if share else np.empty(0, np.int64)
        patterns.append(np.unique(np.concatenate([own, rng.integers(0, n_items, size - share)])))
    weight = np.cumsum(rng.exponential(1, n_patterns))
    weight /= weight[-1]
    corrupt = np.clip(rng.normal(0.5, 0.1**0.5, n_patterns), 0, 1)
    edges = weight.tolist()

    def make(batches):
        for pdf in batches:
            rows = []
            for seq in pdf["seq"]:
                r = np.random.default_rng([seed, int(seq)])
                size, basket = max(1, r.poisson(avg_len)), set()
                for _ in range(50):
                    k = min(bisect.bisect_right(edges, r.random()), n_patterns - 1)
                    p = patterns[k].tolist()
                    r.shuffle(p)
                    while p and r.random() < corrupt[k]:
                        p.pop()
                    if len(basket) + len(p) > size and basket and r.random() < 0.5:
                        break
                    basket.update(p)
                    if len(basket) >= size:
                        break
                rows.append(sorted(map(str, basket or {int(r.integers(n_items))})))
            yield pd.DataFrame({"seq": pdf["seq"], "tid": pdf["seq"].astype(str), "items": rows})

    return spark.range(1, n + 1).withColumnRenamed("id", "seq").mapInPandas(make, "seq long, tid string, items array<string>")
