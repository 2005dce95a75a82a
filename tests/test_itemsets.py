import itertools
import random
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from tallystream.functions import bounds as b
from tallystream.operators import exact, itemsets as m, rules
from tallystream.sources import streams

F4 = ["abc", "ab", "acd", "abc", "bd", "abc", "ab", "cd", "abce", "ad", "ab", "bc"]


def baskets(spark, rows):
    return spark.createDataFrame([(i + 1, str(i), sorted(set(x))) for i, x in enumerate(rows)], "seq long, tid string, items array<string>").cache()


def sets(df):
    return {"".join(r["items"]): r.cnt for r in df.collect()}


def brute(rows, least, max_len=9):
    c = Counter()
    for x in rows:
        for k in range(1, min(max_len, len(set(x))) + 1):
            c.update("".join(p) for p in itertools.combinations(sorted(set(x)), k))
    return {k: v for k, v in c.items() if v >= least}


def random_rows(n, seed, domain="abcdefghij"):
    rng = random.Random(seed)
    return ["".join(rng.sample(domain, rng.randint(1, 5))) if rng.random() < 0.6 else "abcd"[: rng.randint(1, 4)] for _ in range(n)]


def test_exact_itemsets(spark):
    df = baskets(spark, F4)
    want = {"a": 9, "b": 9, "c": 7, "ab": 7, "ac": 5, "bc": 5}
    assert sets(exact.exact_itemsets(df, 5 / 12)) == want
    rows = random_rows(300, 1)
    df = baskets(spark, rows)
    for s in (0.02, 0.1):
        truth = brute(rows, b.min_count(s, 300))
        assert sets(exact.exact_itemsets(df, s, max_len=9)) == truth == sets(exact.fp_growth_itemsets(df, s))
    assert sets(exact.exact_itemsets(df, 0.02, max_len=2)) == brute(rows, 6, 2)
    assert sets(exact.naive_itemsets(df)) == brute(rows, 1)
    with pytest.raises(RuntimeError):
        exact.exact_itemsets(df, 0.02, budget=3)
    assert exact.exact_itemsets(df.limit(0), 0.1).count() == 0


def test_segment_fold_can_miss_but_is_never_wrong(spark, monkeypatch):
    df = baskets(spark, F4)
    monkeypatch.setattr(m, "prune_floor", lambda n, s, d: 3)
    monkeypatch.setattr(m, "floor_column", lambda n, s, d: F.lit(3))
    pools = m.segment_itemsets(df, 5 / 12, 0.1, segment_size=6)
    assert sets(pools.groupBy("items").agg(F.sum("cnt").alias("cnt"))) == {"a": 9, "b": 9, "c": 7, "ab": 7, "ac": 4, "bc": 3, "abc": 3}
    assert sets(m.chernoff_itemsets(df, 5 / 12, segment_size=6)) == {"a": 9, "b": 9, "c": 7, "ab": 7}


def test_local_miners_agree_and_folds_are_sound(spark):
    rows = random_rows(3000, 2)
    df = baskets(spark, rows)
    s, d = 0.05, 0.5
    a = m.segment_itemsets(df, s, d, 3, local="levelwise")
    z = m.segment_itemsets(df, s, d, 3, local="arrow")
    key = lambda x: sorted((r.seg, "".join(r["items"]), r.cnt) for r in x.collect())
    assert key(a) == key(z)
    truth = brute(rows, b.min_count(s, 3000), 5)
    for opts in ({}, {"fold": "eager"}, {"fold": "sequential"}, {"fold": "sequential", "c_max": 1e-9}, {"reserve": 400}, {"tail": "own"}, {"tail": "drop"}, {"k": 8}):
        got = sets(m.chernoff_itemsets(df, s, d, **{"k": 3, "local": "arrow", **opts}))
        if opts.get("tail") != "drop":
            assert set(got) <= set(truth) and all(v <= truth[x] for x, v in got.items()), opts
        assert len(got) >= 0.9 * len(truth), opts
        assert all(x[:-1] in got for x in got if len(x) > 1)  # closed under subsets
    trace = m.pool_trace(a).orderBy("seg").collect()
    assert [r.f_size for r in trace] == sorted(r.f_size for r in trace) and all(r.p_size <= r.f_size for r in trace)
    with pytest.raises(ValueError):
        m.chernoff_itemsets(df, s, d, k=0.5)


def naive_batch_lossy(rows, eps, beta, max_len):
    w = m.width(eps)
    size, entries = beta * w, {}
    for g in range(0, len(rows), size):
        part = rows[g : g + size]
        c = Counter(brute(part, 1, max_len))
        end, whole = (g // size + 1) * beta, len(part) == size
        for x in list(entries):
            entries[x][0] += c.get(x, 0)
            if whole and sum(entries[x]) <= end:
                del entries[x]
                c.pop(x, None)
        for x, v in c.items():
            if x not in entries and v >= beta:
                entries[x] = [v, end - beta]
    return {x: tuple(v) for x, v in entries.items()}


@pytest.mark.parametrize("eps,beta", [(0.02, 4), (0.05, 6)])
def test_batch_lossy_matches_a_pass(spark, eps, beta):
    rows = random_rows(1130, 5)
    df = baskets(spark, rows)
    for local in m.LOCAL:
        got = {"".join(r["items"]): (r.cnt, r.delta) for r in m.batch_lossy_entries(df, 0.2, eps, beta, 3, local=local).collect()}
        assert got == naive_batch_lossy(rows, eps, beta, 3)


def test_batch_lossy_reports_all_and_some_more(spark):
    rows = random_rows(2000, 6)
    df = baskets(spark, rows)
    s, eps = 0.05, 0.01
    truth, allowed = brute(rows, b.min_count(s, 2000), 4), brute(rows, b.min_count(s - eps, 2000), 4)
    got = sets(m.batch_lossy_itemsets(df, s, eps, 500, 4))
    assert set(truth) <= set(got) <= set(allowed) and all(allowed[x] - v <= eps * 2000 for x, v in got.items())
    strict = sets(m.batch_lossy_itemsets(df, s, eps, 500, 4, "strict"))
    deficient = sets(m.batch_lossy_itemsets(df, s, eps, 500, 4, "deficient"))
    assert set(strict) <= set(deficient) <= set(truth)


def test_two_scans_count_exactly(spark):
    rows = random_rows(1500, 7)
    df = baskets(spark, rows)
    truth = brute(rows, b.min_count(0.05, 1500), 3)
    got = m.two_scan_sample(df, 0.05, 0.02, sample=400)
    found = sets(got)
    assert set(found) <= set(truth) and all(truth[x] == v for x, v in found.items()) and len(found) > 0.8 * len(truth)
    assert sets(m.two_scan_sample(df, 0.05, 0.02, sample=1500)) == truth


def test_rules_closed_and_maximal(spark):
    rows = random_rows(400, 8)
    df = baskets(spark, rows)
    found = exact.exact_itemsets(df, 0.02, max_len=9).cache()
    truth = sets(found)
    up = lambda x: [y for y in truth if set(x) < set(y)]
    assert sets(rules.closed_itemsets(found)) == {x: v for x, v in truth.items() if all(truth[y] < v for y in up(x))}
    assert sets(rules.maximal_itemsets(found)) == {x: v for x, v in truth.items() if not up(x)}
    for r in rules.association_rules(found, 400, 0.6).collect():
        whole = "".join(sorted([*r.lhs, r.rhs]))
        assert r.cnt == truth[whole] and abs(r.confidence - truth[whole] / truth["".join(r.lhs)]) < 1e-9 and r.confidence >= 0.6
    want = spark.createDataFrame([(1, ["a", "b"]), (2, ["zz"])], "qid int, items array<string>")
    assert {r.qid: r.cnt for r in rules.itemset_lookup(df, want).collect()} == {1: truth["ab"], 2: 0}


def test_generated_baskets(spark):
    df = streams.pattern_baskets(spark, 2000, 10, 4, n_items=500, n_patterns=50).cache()
    r = df.agg(F.avg(F.size("items")).alias("m"), F.count_distinct("seq").alias("n")).first()
    assert r.n == 2000 and 7 < r.m < 13
    again = streams.pattern_baskets(spark, 2000, 10, 4, n_items=500, n_patterns=50)
    assert df.exceptAll(again).count() == 0
    assert exact.exact_itemsets(df, 0.05, 3).where("k > 1").count() > 0


def test_running_prune_inside_a_segment(spark):
    rows = ["ab"] * 5 + ["cd"] * 40 + ["ab"] * 25
    steps = [(20, 6), (40, 8), (70, 15)]
    got = {"".join(x): c for x, c in m.mine_segment([sorted(r) for r in rows], 15, 3, steps)}
    assert got == {"a": 25, "b": 25, "ab": 25, "c": 40, "d": 40, "cd": 40}
    assert {"".join(x): c for x, c in m.mine_segment([sorted(r) for r in rows], 15, 3)}["ab"] == 30
    df = baskets(spark, random_rows(3000, 2))
    end = sets(m.segment_itemsets(df, 0.05, 0.5, 6, local="arrow", tail="own").groupBy("items").agg(F.sum("cnt").alias("cnt")))
    run = sets(m.segment_itemsets(df, 0.05, 0.5, 6, local="arrow", tail="own", inner_prune="running").groupBy("items").agg(F.sum("cnt").alias("cnt")))
    assert set(run) <= set(end) and all(v <= end[x] for x, v in run.items()) and len(run) > 0.8 * len(end)
    with pytest.raises(ValueError):
        m.segment_itemsets(df, 0.05, 0.5, 6, inner_prune="running")


def test_sets_of_every_length_are_mined(spark):
    rows = ["abcdefg", "abcdefg", "abcdefg", "ab", "fgh"] * 200
    df = baskets(spark, rows)
    truth = brute(rows, b.min_count(0.3, 1000))
    assert max(map(len, truth)) == 7
    assert sets(exact.exact_itemsets(df, 0.3)) == truth
    for local in m.LOCAL:
        assert sets(m.chernoff_itemsets(df, 0.3, 0.1, local=local)) == truth
        assert sets(m.batch_lossy_itemsets(df, 0.3, 0.03, 200, local=local)).keys() == truth.keys()
    assert sets(m.two_scan_sample(df, 0.3, 0.05, max_len=None, sample=1000)) == truth
    with pytest.raises(Exception, match="over the budget of 20"):
        m.segment_itemsets(df, 0.3, 0.1, local="arrow", budget=20).count()


def test_queries_and_runs_do_not_stop_at_a_length(spark, tmp_path):
    from tallystream.plans import queries, workloads

    line = "five words of one line"
    spark.createDataFrame([(i, f"{line}\nx{i}") for i in range(400)], "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([(i, 1, "user", line) for i in range(20)], "conv_id long, turn int, role string, text string").write.parquet(str(tmp_path / "conversations.parquet"))
    for name in ("exact_itemsets_turns", "exact_itemsets_pairs"):
        assert "five|line|of|one|words" in {r.itemset for r in queries.QUERIES[name](spark, str(tmp_path)).collect()}, name
    source = spark.createDataFrame([(i + 1, line.split()) for i in range(2000)], "seq long, items array<string>").withColumn("items", F.array_sort("items"))
    for r in workloads.itemset_runs(spark, "whole", source, (0.1,), ("chernoff",)):
        assert r[6] == r[7] == r[8] == 31


def test_benchmark_support_asks_for_all_words(spark, tmp_path):
    from tallystream.plans import queries

    lines = ["alpha beta", "alpha beta gamma delta", "delta x gamma beta alpha", "beta gamma delta"]
    spark.createDataFrame([(i, t) for i, t in enumerate(lines)], "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([(1, "Delta gamma, beta alpha."), (2, "beta"), (3, "alpha beta omega")], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    assert {r.qid: r.cnt for r in queries.QUERIES["benchmark_support"](spark, str(tmp_path)).collect()} == {1: 2, 2: 4, 3: 0}


def test_parts_give_the_exact_sets_and_lives_the_most_entries(spark):
    import random

    from tallystream.functions.bounds import min_count
    from tallystream.operators import exact
    from tallystream.plans import workloads

    rng = random.Random(5)
    rows = [(i + 1, sorted({rng.choice("aabbccdefgh") for _ in range(rng.randrange(1, 6))})) for i in range(400)]
    df = spark.createDataFrame(rows, "seq long, items array<string>")
    assert sets(m.partitioned_itemsets(df, 0.1, part=90)) == sets(exact.exact_itemsets(df, 0.1))
    assert min_count(0.1, 400) == 40 and m.partitioned_itemsets(df.limit(0), 0.1).count() == 0
    eps, beta = 0.1, 5
    pool, most = {}, 0
    for b in range(8):  # 400 baskets are 8 buffers of 50
        part = [set(x) for q, x in rows if (q - 1) // 50 == b]
        seen = {}
        for x in part:
            for z in (frozenset(c) for k in range(1, len(x) + 1) for c in __import__("itertools").combinations(sorted(x), k)):
                seen[z] = seen.get(z, 0) + 1
        for z in pool:
            pool[z][0] += seen.get(z, 0)
        new = {z: [c, b * beta] for z, c in seen.items() if c >= beta and z not in pool}
        pool = {z: v for z, v in pool.items() if sum(v) > (b + 1) * beta} | new
        most = max(most, len(pool))
    assert workloads.batch_counters(m.batch_lossy_history(df, 0.2, eps, beta)) == most


def test_copies_of_a_long_basket_are_no_explosion(spark):
    rows = [(i + 1, sorted(f"w{k:02}" for k in range(40)) if i < 30 else ["a", "b"] if i % 2 else ["a"]) for i in range(4000)]
    df = spark.createDataFrame(rows, "seq long, items array<string>")
    for how in (None, "strict", "deficient"):
        # 30 copies are more than the 20 buckets of a buffer, so each of their 2**40 sets would enter.
        assert set(sets(m.batch_lossy_itemsets(df, 0.2, 0.02, 1000, raise_threshold=how))) == {"a", "b", "ab"}
    assert set(sets(m.chernoff_itemsets(df, 0.1, 0.9, segment_size=60, tail="own"))) == {"a", "b", "ab"}


def test_a_short_last_part_is_none(spark):
    rows = [(i + 1, ["a", "b"] if i < 180 else sorted(f"w{k:02}" for k in range(30))) for i in range(185)]
    df = spark.createDataFrame(rows, "seq long, items array<string>")
    assert sets(m.partitioned_itemsets(df, 0.02, part=90, max_len=1)).keys() == {"a", "b", *[f"w{k:02}" for k in range(30)]}
    assert sets(m.partitioned_itemsets(df, 0.1, part=90)) == {"a": 180, "b": 180, "ab": 180}


def test_baskets_are_kept_in_less_room_than_their_words(spark, tmp_path):
    import os

    from tallystream.sources import arrivals, baskets as sources

    words = ["word" + chr(97 + k // 26) + chr(97 + k % 26) for k in range(300)]
    text = " ".join(words) + "."
    spark.createDataFrame([(i, text) for i in range(2000)], "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    folder = arrivals.checkpoint_folder(spark).removeprefix("file:")
    size = lambda: sum(os.path.getsize(os.path.join(p, f)) for p, _, fs in os.walk(folder) for f in fs)
    before = size()
    found = exact.exact_itemsets(sources.sentences(spark, str(tmp_path)), 0.5, 1)
    assert found.count() == 300 and size() - before < 2000 * len(text)


def test_pools_of_copied_lines_are_counted_without_naming_their_sets(spark):
    from tallystream.plans import workloads

    df = baskets(spark, random_rows(3000, 2))
    s, d = 0.05, 0.5
    want = m.pool_trace(m.segment_itemsets(df, s, d, 3, local="arrow")).orderBy("seg").collect()
    assert [tuple(r) for r in m.pool_sizes(df, s, d, 3).orderBy("seg").collect()] == [tuple(r) for r in want]
    line, other = [f"w{k:02}" for k in range(40)], [f"w{k:02}" for k in range(30, 50)]
    rows = [(i + 1, line if i % 800 < 60 else other if i < 800 and i % 800 < 120 else [f"x{i}"]) for i in range(1600)]
    df = spark.createDataFrame(rows, "seq long, items array<string>")
    both = 2**40 + 2**20 - 2**10 - 1
    assert [tuple(r) for r in m.pool_sizes(df, 0.05, 0.1).orderBy("seg").collect()] == [(0, both, both), (1, 2**40 - 1, both)]
    (r,) = workloads.itemset_runs(spark, "copies", df, (0.2,), ("chernoff",))
    assert r[6] == r[7] == 0 and r[11] >= 2**40 - 1


@pytest.mark.parametrize(("beta", "n"), [(2, 400), (3, 400), (4, 430), (5, 37), (12, 430)])
def test_entries_are_counted_as_they_are_listed(spark, beta, n):
    from tallystream.plans import workloads

    rows = random_rows(n, 3)
    # Bursts of copies, some of exactly beta in buffers that follow one another.
    for q in range(0, n - 60, 60):
        for k in range(beta + q // 60 % 3):
            rows[q + 2 * k] = "defghij"[: 4 + q // 60 % 4]
    df = baskets(spark, rows)
    listed = m.batch_lossy_history(df, 0.2, 0.1, beta)
    assert m.batch_lossy_most(df, 0.1, beta) == workloads.batch_counters(listed)


def test_a_larger_entry_outlives_a_smaller_one_of_exactly_beta():
    # ab enters with exactly beta in the first buffer and goes with exactly beta in the second, where abc enters.
    buffers = [0] * 3 + [1] * 3 + [2] * 2
    places = [np.arange(8), np.array([0, 1, 3, 4, 5])]
    # a and b are in all baskets: a and ab enter and go; ac and abc enter in the second buffer.
    assert m.entries_held(np.array(buffers), places, 3, 9, 8) == {0: 2, 1: 2}


def test_an_entry_outlives_its_last_basket():
    # Nine of each in the first buffer of three buckets: held after the second one too, and not after the third.
    assert m.entries_held(np.zeros(9, int), [np.arange(9)], 3, 9, 8) == {0: 2, 1: 2}


def test_most_entries_of_copies_of_a_long_basket_are_counted(spark):
    from tallystream.plans import workloads

    rows = [(i + 1, sorted(f"w{k:02}" for k in range(40)) if i < 30 else ["a", "b"] if i % 2 else ["a"]) for i in range(4000)]
    df = spark.createDataFrame(rows, "seq long, items array<string>")
    # All subsets of the copies enter in the first buffer of 1,000; a, b and ab are entries too.
    assert m.batch_lossy_most(df, 0.02, 20) == 2**40 - 1 + 3
    got = {r[1]: (r[7], r[8], r[11]) for r in workloads.itemset_runs(spark, "copies", df, (0.2,), ("batch_lossy",), buffer=1000)}
    assert got == {"batch_lossy": (3, 3, 2**40 - 1 + 3)}


def test_sets_of_a_column_are_counted_by_their_rarest_items():
    import pyarrow as pa

    rng = random.Random(5)
    rows = [sorted(rng.sample("abcdefghijklm", rng.randint(1, 7))) for _ in range(300)]
    column = pa.table({"items": pa.array([["z"], *rows])}).slice(1)["items"]
    names, found = m.maximal_sets(column, 18)
    of = [frozenset(names[k] for k in m.places(x)) for x in found]
    mined = [frozenset(x) for x, _ in m.mine_segment(column, 18)]
    assert set(of) == {x for x in mined if not any(x < y for y in mined)} and len(of) > 20
    assert m.family_size(found) == len(mined) == len(set(mined))
    assert m.family_size([2**60 - 1, 2**62 - 4]) == 2 * (2**60 - 1) - (2**58 - 1)
    assert m.family_size([]) == 0 and m.maximal_sets(column, 301) == ([], [])


def test_what_a_segment_adds_is_counted_item_by_item():
    import pyarrow as pa

    t = pa.table({"x": pa.array([0] * 4, pa.int32()), "rest": pa.array([[1, 2], [], [2, 3], [1, 2, 3]], pa.list_(pa.int32())), "seg": [3, 3, 4, 9]})
    # The item alone, with 1, 2 and both; then 3 and 23; then 13 and 123.
    assert m._new_with_item(t).to_pydict() == {"seg": [3, 4, 9], "new": [4, 2, 2]}


def test_items_of_many_buffers_are_followed_together():
    import pyarrow as pa

    rng = np.random.default_rng(3)
    counts = rng.integers(0, 6, (1500, 200)) * (rng.random((1500, 200)) < 0.1)
    lists = [[{"b": b, "cnt": int(row[b])} for b in np.flatnonzero(row)] for row in counts]
    t = pa.record_batch([pa.array([f"i{k:04}" for k in range(1500)]), pa.array(lists, pa.list_(pa.struct([("b", pa.int64()), ("cnt", pa.int64())])))], ["item", "by"])
    import time

    began = time.process_time()
    (got,) = m._may_live(4, 200, 199)(iter([t]))
    assert time.process_time() - began < 2
    want = [(f"i{k:04}", int(row.sum()), a, z) for k, row in enumerate(counts) for a, z in m._spans(m._alive(row[None, :], 4, 0, 200)[1][0])]
    assert list(zip(*(c.to_pylist() for c in got.columns), strict=True)) == want


def test_what_is_dealt_by_item_is_a_row_of_each_item_and_batch():
    import pyarrow as pa

    t = pa.record_batch([pa.array([0, 0, 1], pa.int64()), pa.array([["a", "b", "c"], ["b", "c", "z"], ["a", "c"]])], ["b", "items"])
    (got,) = m._dealt_by_item(["c", "b", "a"], [(0, 0, 2), (1, 0, 2), (2, 0, 1)], 1)(iter([t]))
    assert got.to_pylist() == [{"x": 0, "b": [0, 0, 1], "size": [2, 1, 0], "rest": [1, 2, 1]}, {"x": 1, "b": [0, 0], "size": [1, 0], "rest": [2]}, {"x": 2, "b": [0], "size": [0], "rest": []}]


def test_baskets_of_frequent_items_come_last_without_a_join(spark, monkeypatch):
    from tallystream.sources import arrivals

    df = baskets(spark, ["ab", "xa", "abc", "c", "ab", "y"])
    monkeypatch.delattr(type(df), "join")
    got = [r.tid for r in arrivals.reorder(df, "FL", 0.5).orderBy("seq").collect()]
    assert got == ["1", "3", "5", "0", "2", "4"]
    assert [r.tid for r in arrivals.reorder(df, "FF", 0.9).orderBy("seq").collect()] == [str(k) for k in range(6)]
