import math
import random
from collections import Counter

import pytest
from pyspark.sql import functions as F

from tallystream.functions import bounds as b
from tallystream.operators import chernoff_items as c
from tallystream.operators import exact, lossy_items, sketches
from tallystream.sources import arrivals, streams


def stream(spark, items):
    rows = [(i + 1, x) for i, x in enumerate(items)]
    random.Random(1).shuffle(rows)
    return spark.createDataFrame(rows, "seq long, item string").repartition(3).cache()


def pairs(df):
    return {r["item"]: r["cnt"] for r in df.collect()}


def skewed(n, seed=1, domain=300):
    rng = random.Random(seed)
    return [f"i{int(domain * rng.random() ** 3)}" for _ in range(n)]


def test_micro_cases(spark):
    f1 = stream(spark, "aabcabdaeaabfabc")
    assert pairs(lossy_items.lossy_entries(f1, 0.25)) == pairs(lossy_items.lossy_sequential(f1, 0.25)) == {"a": 7}
    f2 = stream(spark, "abacadaeafaghaiajaakaa")
    got = c.sequential(f2, 0.5, 0.9).collect()
    assert {r["item"]: r.cnt for r in got} == {"a": 12, "i": 1, "j": 1, "k": 1}
    assert (got[0].max_counters, got[0].prunes) == (8, 1)
    assert pairs(c.chernoff_items(f2, 0.5, 0.9, "sequential")) == {"a": 12}
    got = c.sequential(f2, 0.4, 0.9).collect()
    assert {r["item"]: r.cnt for r in got} == {"a": 12, "j": 1, "k": 1} and got[0].max_counters == 9


def naive_scheduled(items, s, d, step):
    pool = Counter()
    for i, x in enumerate(items, 1):
        pool[x] += 1
        if i % step == 0:
            f = b.prune_floor(i, s, d)
            pool = Counter({k: v for k, v in pool.items() if v >= f})
    return dict(pool)


@pytest.mark.parametrize("s,step", [(0.02, 100), (0.01, 333), (0.05, 57)])
def test_scheduled_fold_is_the_scheduled_pass(spark, s, step):
    items = skewed(3000, seed=step)
    assert pairs(c.scheduled(stream(spark, items), s, 0.5, step)) == naive_scheduled(items, s, 0.5, step)


def test_every_mode_reports_only_frequent_items(spark):
    items = skewed(6000)
    df = stream(spark, items)
    for s in (0.004, 0.01):
        truth = pairs(exact.exact_items(df, s))
        for mode, opts in (("sequential", {}), ("sequential", {"eager_every": 50}), ("sequential", {"strict": False}), ("scheduled", {}), ("sharded", {"shards": 4}), ("segmented", {}), ("segmented", {"k": 2, "reserve": 100}), ("segmented", {"tail": "merge"})):
            got = pairs(c.chernoff_items(df, s, 0.1, mode, **opts))
            assert set(got) <= set(truth) and all(v <= truth[x] for x, v in got.items())
            assert len(got) >= 0.9 * len(truth), (mode, opts)


def test_pool_is_bounded_and_one_shard_is_the_sequential_pass(spark):
    df = stream(spark, [f"x{i % 997}" if i % 3 else "hot" for i in range(8000)])
    one = c.sequential(df, 0.02, 0.1)
    assert one.first().max_counters <= b.pool_size(0.02, 0.1) + 1
    assert pairs(c.sharded(df, 0.02, 0.1, 1)) == pairs(one)
    late = c.sequential(df, 0.02, 0.1, snapshots=(4000, 8000))
    assert {r.at_n for r in late.collect()} == {4000, 8000}
    assert pairs(late.where("at_n = 8000")) == pairs(one)


def test_pool_that_never_fills_is_exact(spark):
    df = stream(spark, [f"u{i % 7}" for i in range(2000)])
    truth = pairs(exact.item_counts(df))
    for mode in c.MODES:
        assert pairs(c.chernoff_items(df, 0.05, 0.1, mode)) == truth


def test_presample_and_errors(spark):
    df = stream(spark, sorted(skewed(4000)))
    got = pairs(c.chernoff_items(df, 0.02, 0.1, "scheduled", presample=2000))
    assert got and set(got) <= {x for x, v in Counter(skewed(4000)).items() if v >= 0.01 * 4000}
    for bad in ({"mode": "none"}, {"output": "none"}):
        with pytest.raises(ValueError):
            c.chernoff_items(df, 0.1, **bad)


@pytest.mark.parametrize("eps", [0.3, 0.1, 0.017, 0.004])
def test_lossy_windows_are_the_pass(spark, eps):
    for seed in range(4):
        items = skewed(random.Random(seed).randrange(1, 900), seed, domain=40)
        df = stream(spark, items)
        a = {r["item"]: (r.cnt, r.delta) for r in lossy_items.lossy_entries(df, eps).collect()}
        z = {r["item"]: (r.cnt, r.delta) for r in lossy_items.lossy_sequential(df, eps).collect()}
        assert a == z


def test_error_bounded_miners_lose_nothing(spark):
    items = skewed(6000)
    df, s = stream(spark, items), 0.01
    truth = pairs(exact.exact_items(df, s))
    allowed = pairs(exact.exact_items(df, 0.9 * s))
    for got in (pairs(lossy_items.lossy_items(df, s, s / 10)), pairs(lossy_items.sticky_items(df, s, s / 10))):
        assert set(truth) <= set(got) <= set(allowed)
        assert all(0 <= allowed[x] - v <= s / 10 * 6000 for x, v in got.items())


def test_sticky_with_many_epochs(spark):
    items = skewed(20_000)
    df = stream(spark, items)
    assert lossy_items.sticky_epochs(20_000, lossy_items.sticky_span(0.1, 0.02, 0.1)) == 7
    entries = pairs(lossy_items.sticky_entries(df, 0.1, 0.02, 0.1))
    assert len(entries) < len(set(items))
    got = pairs(lossy_items.sticky_items(df, 0.1, 0.02))
    assert set(pairs(exact.exact_items(df, 0.1))) <= set(got)


def test_sketches(spark):
    rng = random.Random(4)
    items = [str(x) for x in [7] * 500 + [300] * 400 + [rng.randrange(4096) for _ in range(1500)]]
    df = stream(spark, items)
    top = [r["item"] for r in sketches.count_sketch_items(df, 2).collect()]
    assert top == ["7", "300"]
    got = {r["item"] for r in sketches.group_test_items(df, 0.1, 12, 256).collect()}
    assert got == {"7", "300"}
    assert {"7", "300"} <= {r["item"] for r in sketches.builtin_freq_items(df, 0.1).collect()}
    assert {r["item"] for r in sketches.approx_top(df, 2).collect()} == {"7", "300"}
    d = sketches.domain_size(df).first()
    assert d.exact == len(set(items)) and abs(d.approx / d.exact - 1) < 0.1
    best = pairs(c.inplace_topk_items(df, 200, 600))
    assert max(best, key=best.get) == "7"


def test_dense_numbers_and_orders(spark):
    df = spark.range(1000).select((F.col("id") * 7919 % 1000).alias("k"), F.lit("x").alias("item"))
    got = arrivals.with_seq(df, ["k"]).collect()
    assert sorted((r.seq, r.k) for r in got) == [(i + 1, i) for i in range(1000)]
    items = skewed(2500)
    df = stream(spark, items)
    for kind in arrivals.ORDERS:
        rows = sorted((r.seq, r["item"]) for r in arrivals.reorder(df, kind, 0.01).collect())
        assert [q for q, _ in rows] == list(range(1, 2501)) and Counter(x for _, x in rows) == Counter(items)
        if kind == "rO":
            assert [x for _, x in rows] == items[::-1]
    often = set(pairs(exact.exact_items(df, 0.01)))
    first = sorted((r.seq, r["item"] in often) for r in arrivals.reorder(df, "FF", 0.01).collect())
    assert [f for _, f in first] == sorted((f for _, f in first), reverse=True)


def test_segments_and_tails(spark):
    df = stream(spark, ["x"] * 25)
    for tail, want in (("own", {0: 10, 1: 10, 2: 5}), ("merge", {0: 10, 1: 15}), ("drop", {0: 10, 1: 10})):
        got = arrivals.with_segments(df, 10, tail).groupBy("seg", "n_seg").count().collect()
        assert {r.seg: r["count"] for r in got} == want == {r.seg: r.n_seg for r in got}


def test_shift_keeps_the_length(spark):
    df = streams.zipf_stream(spark, 20_000, 1.2).cache()
    s, eps = 0.002, 0.0004
    before, after = exact.exact_items(df, s).count(), arrivals.shift_into_region(df, s, eps, 10).cache()
    assert after.count() == 20_000
    assert exact.exact_items(after, s).count() == before - 10
    region = exact.item_counts(after).where((F.col("cnt") >= math.ceil((s - eps) * 20_000)) & (F.col("cnt") < s * 20_000)).count()
    assert region >= 10


@pytest.mark.parametrize("strict", [True, False])
@pytest.mark.parametrize("eager", [None, 37])
def test_many_arrivals_at_once_are_the_arrivals_one_by_one(strict, eager):
    for size in (None, 12.0, 12.5):
        one, many = (c.Pool(0.05, 0.1, size, strict, eager) for _ in range(2))
        items, rng, at = skewed(9000, 3, 900), random.Random(8), 0
        for x in items:
            one.add(x)
        while at < len(items):
            many.extend(items[at : at + (step := rng.randrange(1, 700))])
            at += step
        assert dict(many.count) == dict(one.count)
        assert (many.n, many.largest, many.prunes) == (one.n, one.largest, one.prunes) and one.prunes


def test_the_ordered_pass_takes_streams_of_any_length_and_order(spark):
    n = 21_000_000  # more than it refused before
    df = spark.range(1, n + 1).select(F.col("id").alias("seq"), (F.col("id") % 13).cast("string").alias("item"))
    got = c.sequential(df, 0.05, 0.1).collect()
    assert {r["item"]: r.cnt for r in got} == {str(k): n // 13 + (0 < k <= n % 13) for k in range(13)} and got[0].at_n == n
    items = skewed(9000, 4, 900)
    pool = c.Pool(0.02, 0.1)
    for x in items:
        pool.add(x)
    for df in (stream(spark, items), stream(spark, items).orderBy("seq"), stream(spark, items).repartition(7, "item")):
        got = c.sequential(df, 0.02, 0.1).collect()
        assert {r["item"]: r.cnt for r in got} == dict(pool.count) and got[0].prunes == pool.prunes > 0


def test_counters_of_runs_take_one_plan_for_any_number_of_runs(spark):
    items = skewed(5000, 6, 900)
    best, m = {}, 20
    for r in range(0, 5000, 10):
        new = {}
        for x in items[r : r + 10]:
            if x in best or x in new or len(new) < (m // 2 if r else m):
                held = best if x in best else new
                held[x] = held.get(x, 0) + 1
        best = dict(sorted((best | new).items(), key=lambda x: (-x[1], x[0]))[: m // 2])
    df = stream(spark, items)
    before = spark.sparkContext._jsc.sc().dagScheduler().nextJobId()
    assert pairs(c.inplace_topk_items(df, m, 10)) == best
    assert spark.sparkContext._jsc.sc().dagScheduler().nextJobId() - before < 20  # there are 500 runs


def test_a_reservoir_is_sorted_and_no_task_holds_all_of_it(spark, monkeypatch):
    import hashlib

    df = spark.range(1, 5001).select(F.col("id").alias("seq"), F.concat(F.lit("i"), "id").alias("item"))
    monkeypatch.setattr(type(df), "limit", lambda *_: pytest.fail("a limit keeps its rows in the heap of a task"))
    want = sorted(range(1, 5001), key=lambda x: hashlib.md5(f"reservoir:{x}".encode()).hexdigest())
    for n in (0, 1, 700, 5000, 9000):
        got = sorted(map(tuple, arrivals.reservoir(df, n).collect()))
        assert got == [(k + 1, f"i{x}") for k, x in enumerate(want[:n])], n


@pytest.mark.parametrize("z, eps, pack", [(1.5, 0.013, 700), (0.5, 0.002, 1 << 20), (3.0, 0.2, 100)])
def test_packed_counts_give_the_entries_and_how_many_are_held(spark, monkeypatch, z, eps, pack):
    monkeypatch.setattr(lossy_items, "PACK", pack)
    df = streams.zipf_stream(spark, 5003, z, 500).repartition(3)
    history = lossy_items.lossy_history(df, eps).collect()
    want = {(r["item"], r.cnt, r.delta) for r in lossy_items.lossy_sequential(df, eps).collect()}
    assert {(r["item"], r.cnt, r.delta) for r in history if r.cnt is not None} == want
    # Entries at the ends of buckets, counted by a pass over each of the shorter streams.
    w, held, most = lossy_items.width(eps), 0, {}
    for r in history:
        if r.cnt is None:
            most[r.epoch] = most.get(r.epoch, 0) + r.d
    for e in range(5003 // w + 1):
        held += most.get(e, 0)
        if e in (1, 2, 5003 // w):
            assert held == lossy_items.lossy_sequential(df.where(F.col("seq") <= e * w), eps).count()


def test_a_stream_packed_or_counted_once_serves_many_runs(spark):
    df = streams.zipf_stream(spark, 5000, 1.0, 500)
    packed, counted = c.packed(df).cache(), c.segment_counts(df, 0.02, 0.1, total=5000)
    assert sorted(c.sequential(packed, 0.02, 0.1).collect()) == sorted(c.sequential(df, 0.02, 0.1).collect())
    assert sorted(c.chernoff_items(counted, 0.02, total=5000).collect()) == sorted(c.chernoff_items(df, 0.02).collect())
