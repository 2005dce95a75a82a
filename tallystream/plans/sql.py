"""SQL surface: views over the tables, and table functions for mining inside a query."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf

from ..operators.chernoff_items import Pool
from ..schemas import TABLES
from ..sources.tables import table


def _frequent_items():
    from ..functions.bounds import min_count

    @udtf(returnType="item string, cnt long")
    class FrequentItems:
        """Mines each partition of TABLE(t) PARTITION BY g ORDER BY seq, with columns item, s, delta."""

        def __init__(self):
            self.pool = None

        def eval(self, row):
            if self.pool is None:
                self.pool = Pool(float(row["s"]), float(row["delta"]))
            if row["item"] is not None:
                self.pool.add(row["item"])

        def terminate(self):
            if self.pool is not None:
                least = min_count(self.pool.s, self.pool.n)
                for item, cnt in self.pool.count.items():
                    if cnt >= least:
                        yield item, cnt

    return FrequentItems


def _subsets():
    @udtf(returnType="subset array<string>")
    class Subsets:
        """All k-item subsets of an array."""

        def eval(self, items, k):
            for x in combinations(sorted(set(items or [])), k):
                yield (list(x),)

    return Subsets


def register(spark: SparkSession, sf_dir: str | None = None) -> None:
    """Table functions frequent_items and subsets, and a view for each table if a folder is given."""
    spark.udtf.register("frequent_items", _frequent_items())
    spark.udtf.register("subsets", _subsets())
    for name in [*TABLES, "part", "orders", "lineitem"] if sf_dir else ():
        table(spark, sf_dir, name).createOrReplaceTempView(name)


def mine_by_group(spark: SparkSession, view: str, group: str, item: str, order: str, s: float, delta: float = 0.1) -> DataFrame:
    """Frequent items of each group of a view, by the table function."""
    register(spark)
    return spark.sql(
        f"""
        WITH t AS (SELECT CAST({item} AS STRING) AS item, {group} AS grp, {order} AS seq, :s AS s, :delta AS delta FROM {view})
        SELECT f.item, f.cnt FROM frequent_items(TABLE(t) PARTITION BY grp ORDER BY seq) AS f
        """,
        args={"s": s, "delta": delta},
    )
