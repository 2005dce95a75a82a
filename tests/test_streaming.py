import random

from pyspark.sql import functions as F

from tallystream.functions.bounds import min_count
from tallystream.operators import chernoff_items, exact
from tallystream.streaming import live


def test_live_pool_is_the_batch_pool(spark, tmp_path):
    rng = random.Random(3)
    items = [f"i{int(200 * rng.random() ** 3)}" for _ in range(4000)]
    df = spark.createDataFrame(list(enumerate(items, 1)), "seq long, item string")
    for k in range(4):  # files in order of arrival
        df.where((F.col("seq") > 1000 * k) & (F.col("seq") <= 1000 * (k + 1))).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    rows = spark.readStream.schema("seq long, item string").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    for shards in (1, 3):
        out = live.replay(live.stream_items(rows, 0.02, 0.1, shards), f"pool{shards}", str(tmp_path / f"state{shards}"), "update")
        best = {}
        for r in out.collect():
            if r.n >= best.get(r.shard, (0, {}))[0]:
                n, pool = best.get(r.shard, (0, {}))
                pool = pool if n == r.n else {}
                pool[r["item"]] = r.cnt
                best[r.shard] = (r.n, pool)
        got = {x: c for _, pool in best.values() for x, c in pool.items()}
        want = {r["item"]: r.cnt for r in chernoff_items.sharded(df, 0.02, 0.1, shards).collect()}
        assert got == want


def test_segment_fold_survives_a_replay(spark, tmp_path):
    rng = random.Random(4)
    rows = [sorted({rng.choice("abcdef") for _ in range(4)} | ({"x", "y"} if rng.random() < 0.5 else set())) for _ in range(900)]
    fold = live.SegmentFold(spark, str(tmp_path / "fold"), 0.1, 0.1, max_len=2)
    parts = [spark.createDataFrame([(x,) for x in rows[k : k + 300]], "items array<string>") for k in (0, 300, 600)]
    fold(parts[0], 0)
    fold(parts[1], 1)
    fold(parts[1], 1)  # a batch that is delivered twice
    fold(parts[2], 2)
    fold(parts[0].limit(0), 3)
    whole = spark.createDataFrame([(i, x) for i, x in enumerate(rows)], "seq long, items array<string>")
    truth = {tuple(r["items"]): r.cnt for r in exact.exact_itemsets(whole, 0.1, 2).collect()}
    got = {tuple(r["items"]): r.cnt for r in fold.result(3).collect()}
    assert set(got) <= set(truth) and all(v <= truth[x] for x, v in got.items()) and ("x", "y") in got
    assert all(v >= min_count(0.1, 900) for v in got.values()) and len(got) >= 0.8 * len(truth)


def test_segment_fold_mines_every_length(spark, tmp_path):
    fold = live.SegmentFold(spark, str(tmp_path / "fold"), 0.1)
    fold(spark.createDataFrame([(list("abcde"),)] * 300, "items array<string>"), 0)
    assert {len(r["items"]) for r in fold.result(0).collect()} == {1, 2, 3, 4, 5}


def test_late_rows_do_not_open_closed_windows(spark, tmp_path):
    kinds = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"
    row = lambda i, ts: spark.createDataFrame([(i, ts, 1, "click", 1.0, "{}")], "event_id long, ts string, user_id long, event_type string, value double, props string").withColumn("ts", F.col("ts").cast("timestamp_ntz"))
    path = str(tmp_path / "in")
    # The bound for late rows is that of the batch before, so a second batch must pass first.
    for i, ts in enumerate(("2024-01-01 10:00:00", "2024-01-03 10:00:00", "2024-01-03 12:00:00", "2024-01-01 11:00:00", "2024-01-05 10:00:00", "2024-01-06 10:00:00")):
        row(i, ts).coalesce(1).write.mode("append").parquet(path)
    events = live.timed_events(spark.readStream.schema(kinds).option("maxFilesPerTrigger", 1).parquet(path), "1 hour")
    out = live.replay(live.tumbling(events), "late", str(tmp_path / "state"))
    assert {str(r.start)[:10]: r.cnt for r in out.collect()}["2024-01-01"] == 1
    twice = live.timed_events(spark.readStream.schema(kinds).parquet(path), "10 days")
    assert live.replay(live.deduplicated(twice.unionByName(twice)), "dup", str(tmp_path / "state2")).count() == 6


def test_late_rows_are_counted(spark, tmp_path):
    path = str(tmp_path / "in")
    batches = [["2024-01-01 10:00:00"], ["2024-01-03 10:00:00"], ["2024-01-03 12:00:00"], ["2024-01-01 11:00:00"] * 3, ["2024-01-05 10:00:00"]]
    k = 0
    for ts in batches:
        rows = [(k + i, t) for i, t in enumerate(ts)]
        k += len(ts)
        spark.createDataFrame(rows, "event_id long, ts string").withColumn("ts", F.to_timestamp("ts")).coalesce(1).write.mode("append").parquet(path)
    df = spark.readStream.schema("event_id long, ts timestamp").option("maxFilesPerTrigger", 1).parquet(path)
    q = live.replayed(live.deduplicated(live.timed_events(df)), "late_counted", str(tmp_path / "state"))
    kept = spark.table("late_counted").count()
    assert live.late_rows(q) == 3 and kept == k - 3
