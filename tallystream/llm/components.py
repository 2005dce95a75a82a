"""Connected components by alternating stars, all of it joins and aggregates."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut


def _mark(e: DataFrame) -> tuple:
    r = e.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64("a", "b"))).first()
    return r[0], r[1]


def connected_components(edges: DataFrame, u: str = "u", v: str = "v", rounds: int = 60) -> DataFrame:
    """(node, root) of every node that an edge touches; root is the smallest node reachable.

    Each round links the larger neighbours of a node to its smallest neighbour, then the smaller
    ones among themselves; hubs are handled by a join with their minimum, never by gathering their
    neighbours. Rounds grow with the logarithm of the longest path. Null ends and loops are ignored.
    """
    a, b = F.col(u), F.col(v)
    e = edges.where(a.isNotNull() & b.isNotNull() & (a != b))
    e = cut(e.select(F.greatest(a, b).alias("a"), F.least(a, b).alias("b")).distinct())
    last = _mark(e)
    for _ in range(rounds if last[0] else 0):
        both = e.unionByName(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = both.join(low, "a").where(F.col("b") > F.col("a"))
        large = large.select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        least = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(least, "a").where(F.col("b") != F.col("m"))
        small = small.select(F.col("b").alias("a"), F.col("m").alias("b"))
        e = cut(least.select("a", F.col("m").alias("b")).unionByName(small).distinct())
        now = _mark(e)
        if now == last:
            break
        last = now
    else:
        if last[0]:
            raise RuntimeError(f"components did not settle in {rounds} rounds")
    roots = e.select(F.col("a").alias("node"), F.col("b").alias("root"))
    return roots.unionByName(e.select(F.col("b").alias("node"), F.col("b").alias("root"))).distinct()
