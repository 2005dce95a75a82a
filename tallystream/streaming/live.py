"""Structured Streaming forms: a live pool, a fold over micro-batches, and event-time operators."""

from __future__ import annotations

import pickle
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.query import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions.bounds import min_count, pool_bound, pool_size, prune_floor
from ..functions.hashing import uint32
from ..operators.chernoff_items import Pool
from ..operators.exact import _none, levels, stacked
from ..operators.itemsets import BUDGET


def stream_items(df: DataFrame, s: float, delta: float = 0.1, shards: int = 8) -> DataFrame:
    """(shard, item, cnt, n) of a stream with ``seq`` and ``item``: the entries of each shard's pool
    after every micro-batch that reached it, n being the last arrival that it saw.

    The state of a shard is its part of the pool; it is bounded by the pool size over the shards.
    """
    size = pool_bound(s, delta) / shards
    every = pool_size(s, delta)

    def run(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        pool = Pool(s, delta, size)
        last = 0
        if state.exists:
            blob, n, last = state.get
            pool.count, pool.n = pickle.loads(blob), n
        rows = pd.concat(list(batches)).sort_values("seq")
        for seq, item in zip(rows["seq"], rows["item"], strict=True):
            if shards > 1 and (seq - 1) // every > last:
                last = int((seq - 1) // every)
                pool.prune(last * every)
            pool.add(item, int(seq) - 1)
        state.update((pickle.dumps(pool.count), int(pool.n), int(last)))
        yield pd.DataFrame({"shard": key[0], "item": list(pool.count), "cnt": list(pool.count.values()), "n": pool.n})

    rows = df.select(F.pmod(uint32(F.col("item"), "shard"), F.lit(shards)).cast("int").alias("shard"), "seq", "item")
    return rows.groupBy("shard").applyInPandasWithState(run, "shard int, item string, cnt long, n long", "pool binary, n long, last long", "update", GroupStateTimeout.NoTimeout)


class SegmentFold:
    """Itemsets over micro-batches: each batch is a segment, mined by itself and folded into a pool.

    The pool is a Parquet table with a version for each batch. A batch that is replayed after a
    failure finds the version before it and writes its own anew, so nothing is counted twice.
    """

    def __init__(self, spark: SparkSession, folder: str, s: float, delta: float = 0.1, max_len: int | None = None, most: float | None = None):
        self.spark, self.folder = spark, folder
        self.s, self.delta, self.max_len, self.most = s, delta, max_len, most

    def _path(self, version: int) -> str:
        return f"{self.folder}/version={version}"

    def _read(self, version: int) -> DataFrame | None:
        path = self.spark._jvm.org.apache.hadoop.fs.Path(self._path(version))
        fs = path.getFileSystem(self.spark._jsc.hadoopConfiguration())
        return self.spark.read.parquet(self._path(version)) if fs.exists(path) else None

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        """For ``foreachBatch``; the batch holds baskets in ``items``."""
        rows = batch.select(F.monotonically_increasing_id().alias("seq"), "items").persist()
        n = rows.count()
        before = self._read(batch_id - 1) if batch_id else None
        seen = (before.first().n if before is not None and before.head(1) else 0) + n
        pools = self._mine(rows, n)
        pool = pools if before is None else pools.unionByName(before.where(F.size("items") > 0).select("items", "cnt"))
        pool = pool.groupBy("items").agg(F.sum("cnt").alias("cnt"))
        if self.most is not None and pool.count() > self.most:
            pool = pool.where(F.col("cnt") >= prune_floor(seen, self.s, self.delta))
        # A row without items carries the number of baskets, whatever the pool holds.
        empty = self.spark.createDataFrame([([], 0)], "items array<string>, cnt long")
        out = pool.unionByName(empty).withColumn("n", F.lit(seen).cast("long"))
        out.write.mode("overwrite").parquet(self._path(batch_id))
        rows.unpersist()

    def _mine(self, rows: DataFrame, n: int) -> DataFrame:
        floor = max(2, prune_floor(n, self.s, self.delta))
        found = levels(rows, lambda _, c: c.where(F.col("cnt") >= floor), self.max_len, (), BUDGET)
        return stacked(found, _none(rows)).select("items", "cnt")

    def result(self, batch_id: int) -> DataFrame:
        """(items, k, cnt) that are frequent for certain after a batch."""
        pool = self._read(batch_id)
        n = pool.first().n
        return pool.where((F.size("items") > 0) & (F.col("cnt") >= min_count(self.s, n))).select("items", F.size("items").alias("k"), "cnt")


def timed_events(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """Events with a time that windows take, and a bound on how late they may be."""
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)


def tumbling(events: DataFrame, width: str = "1 day") -> DataFrame:
    w = F.window("ts", width)
    return events.groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("cnt")).select(F.col("w.start").alias("start"), "event_type", "cnt")


def sliding(events: DataFrame, width: str = "1 day", step: str = "12 hours") -> DataFrame:
    w = F.window("ts", width, step)
    return events.groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("cnt")).select(F.col("w.start").alias("start"), "event_type", "cnt")


def sessions(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    w = F.session_window("ts", gap)
    return events.groupBy(w.alias("w"), "user_id").agg(F.count(F.lit(1)).alias("cnt")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "cnt")


def deduplicated(events: DataFrame) -> DataFrame:
    """Each event once, as long as its copy comes before the watermark passes."""
    return events.dropDuplicatesWithinWatermark(["event_id"])


def replayed(df: DataFrame, name: str, checkpoint: str, mode: str = "append") -> StreamingQuery:
    """Runs a stream over what there is now, into the table ``name``; the query has its progress."""
    q = df.writeStream.outputMode(mode).format("memory").queryName(name).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return q


def replay(df: DataFrame, name: str, checkpoint: str, mode: str = "append") -> DataFrame:
    """Runs a stream over what there is now and returns its output."""
    replayed(df, name, checkpoint, mode)
    return df.sparkSession.table(name)


def late_rows(query: StreamingQuery) -> int:
    """Rows that a finished query dropped as later than its watermark, counted by its operators.

    An operator behind a partial aggregate counts groups: put ``deduplicated`` first to count rows.
    Spark keeps the progress of a limited number of batches; a longer run is an error.
    """
    most = int(SparkSession.active().conf.get("spark.sql.streaming.numRecentProgressUpdates"))
    seen = query.recentProgress
    if len(seen) >= most:
        raise RuntimeError("more batches than Spark keeps the progress of: raise spark.sql.streaming.numRecentProgressUpdates")
    return sum(op["numRowsDroppedByWatermark"] for p in seen for op in p["stateOperators"])
