"""Arrival order: dense sequence numbers without a single-partition window, segments, reorderings."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.bounds import min_count
from ..functions.hashing import ordering, uint32

#: What orders the rows of a table; rows that still tie are equal in what is mined.
LINEITEM_ORDER = ["l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice", "l_quantity"]
EVENT_ORDER = ["ts", "event_id"]
_BITS = 33


def checkpoint_folder(spark: SparkSession) -> str:
    """The shared folder that the cluster names in spark.checkpoint.dir; one of its own where none
    is named and all runs in one process, for executors elsewhere would not see it."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        named = sc.getConf().get("spark.checkpoint.dir", None)
        if not named and sc.master.partition("[")[0] != "local":
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="checkpoint-"))
    return sc.getCheckpointDir()


def cut(df: DataFrame) -> DataFrame:
    """Writes ``df`` once to the shared folder; what follows starts from there.

    A table of columns takes a fraction of the disk that a checkpoint's rows do.
    """
    path = f"{checkpoint_folder(df.sparkSession)}/cut-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def with_seq(df: DataFrame, order: list[Column | str]) -> DataFrame:
    """Adds ``seq``, the dense place of each row from 1 in the given order.

    Rows are dealt by range and sorted where they land; each partition's count, one number a
    partition, gives the others their offsets. The dealt rows are written once, for they are read
    twice.
    """
    spark = df.sparkSession
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    dealt = df.repartitionByRange(n, *order).sortWithinPartitions(*order)
    rows = cut(dealt.withColumn("_at", F.monotonically_increasing_id()))
    part = F.shiftright("_at", _BITS)
    counts = sorted((r[0], r[1]) for r in rows.groupBy(part).count().collect())
    base, offsets = 0, []
    for p, c in counts:
        offsets += [F.lit(p), F.lit(base)]
        base += c
    first = F.create_map(*offsets)[part] if offsets else F.lit(0)
    return rows.withColumn("seq", (F.col("_at").bitwiseAND((1 << _BITS) - 1) + first + 1).cast("long")).drop("_at")


def item_stream(df: DataFrame, item: Column, order: list[Column | str]) -> DataFrame:
    """(seq, item) of the rows with an item, in the given order."""
    keys = [(F.col(c) if isinstance(c, str) else c).alias(f"_o{k}") for k, c in enumerate(order)]
    rows = df.select(*keys, item.cast("string").alias("item")).where(F.col("item").isNotNull())
    return with_seq(rows, [f"_o{k}" for k in range(len(keys))]).select("seq", "item")


def with_segments(df: DataFrame, size: int, tail: str = "own", total: int | None = None) -> DataFrame:
    """Adds ``seg`` and ``n_seg``, the arrivals of the segment.

    ``tail`` says what becomes of a last segment that is not full: ``own`` keeps it with its own
    length, ``merge`` adds it to the one before, ``drop`` leaves it out.
    """
    if tail not in ("own", "merge", "drop"):
        raise ValueError(f"no such tail rule: {tail}")
    n = df.count() if total is None else total
    full, rest = divmod(n, size)
    seg = F.floor((F.col("seq") - 1) / size).cast("long")
    if tail == "drop" and full:
        df = df.where(F.col("seq") <= full * size)
    if tail == "merge" and full:
        seg = F.least(seg, F.lit(full - 1))
        last = size + rest
        length = F.when(seg == full - 1, last).otherwise(size)
    else:
        length = F.when(seg == full, rest).otherwise(size)
    return df.withColumn("seg", seg.cast("long")).withColumn("n_seg", length.cast("long"))


ORDERS = ("OO", "rO", "RO", "SO", "FF", "FM", "FL")


def reorder(df: DataFrame, kind: str, s: float = 0.001, seed: str = "order", block: int = 1000) -> DataFrame:
    """The same arrivals in another order, as (seq, ...) again.

    OO as they are, rO reversed, RO random, SO random blocks of 1,000 arrivals, FF, FM and FL with the
    arrivals of frequent items first, in the middle and last. Frequency needs a column ``item`` or
    ``items``; a basket counts as frequent if it holds two frequent items.
    """
    if kind not in ORDERS:
        raise ValueError(f"no such order: {kind}")
    if kind == "OO":
        return df
    seq = F.col("seq")
    if kind == "rO":
        key = [-seq]
    elif kind == "RO":
        key = [ordering(seq, seed), seq]
    elif kind == "SO":
        key = [ordering(F.floor((seq - 1) / block), seed), seq]
    else:
        n = df.count()
        item = F.explode("items") if "items" in df.columns else F.col("item")
        often = df.select(item.alias("item")).groupBy("item").count().where(F.col("count") >= min_count(s, n)).select("item")
        if "items" in df.columns:  # few, for each is in s of all baskets; they are looked up where the baskets lie
            names = [r[0] for r in often.where(F.col("item").isNotNull()).collect()]
            held = F.filter("items", lambda x: x.isin(names)) if names else F.array()
            marked = df.withColumn("often", F.when(F.size(held) >= 2, 1))
        else:
            long = df.select("seq", "item").join(often, "item", "left_semi").groupBy("seq").count()
            marked = df.join(long.select("seq", F.lit(1).alias("often")), "seq", "left")
        often_ = F.coalesce("often", F.lit(0))
        if kind == "FM":  # half of the rare arrivals before, half after
            half = F.when(uint32(seq, seed) % 2 == 0, 0).otherwise(2)
            group = F.when(often_ == 1, 1).otherwise(half)
        else:
            group = F.when(often_ == 1, 0 if kind == "FF" else 1).otherwise(1 if kind == "FF" else 0)
        df, key = marked.withColumn("_g", group), ["_g", "seq"]
    keep = [c for c in df.columns if c not in ("seq", "often", "_g")]
    return with_seq(df, key).select("seq", *keep)


def shift_into_region(df: DataFrame, s: float, eps: float, m: int, seed: str = "shift") -> DataFrame:
    """Thins the m weakest frequent items of (seq, item) into the region from s - eps to s.

    What is taken from them comes back as fresh items of one arrival each, so the length stays.
    """
    n = df.count()
    low, high = min_count(s - eps, n), min_count(s, n) - 1
    counts = df.groupBy("item").count().where(F.col("count") >= min_count(s, n))
    weakest = counts.orderBy("count", "item").limit(m)
    span = max(1, high - low + 1)
    want = weakest.select("item", (F.lit(low) + F.pmod(uint32(F.col("item"), seed), F.lit(span))).alias("want"))
    moved = df.join(F.broadcast(want), "item", "left")
    rank = F.row_number().over(Window.partitionBy("item").orderBy(ordering(F.col("seq"), seed)))
    thin = moved.where(F.col("want").isNotNull()).withColumn("rank", rank)
    thin = thin.select("seq", F.when(F.col("rank") <= F.col("want"), F.col("item")).otherwise(F.concat(F.lit("fresh-"), F.col("seq"))).alias("item"))
    return moved.where(F.col("want").isNull()).select("seq", "item").unionByName(thin)


def reservoir(df: DataFrame, n: int, seed: str = "reservoir") -> DataFrame:
    """n rows without replacement in random order, with ``seq`` anew.

    The keys' first digits are counted, so only rows that can be among the n are sorted, and no task
    holds n rows.
    """
    keyed, digits = df.withColumn("_key", ordering(F.col("seq"), seed)), F.substring("_key", 1, 3)
    held, last = 0, ""
    for first, c in sorted((r[0], r[1]) for r in keyed.groupBy(digits).count().collect()):
        if held >= n:
            break
        held, last = held + c, first
    keep = [c for c in df.columns if c != "seq"]
    return with_seq(keyed.where(digits <= last), ["_key", "seq"]).where(F.col("seq") <= n).select("seq", *keep)
