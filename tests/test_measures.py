from tallystream.operators import measures as m
from tallystream.plans import workloads as w
from tallystream.sources import streams


def counts(spark, **kw):
    return spark.createDataFrame(list(kw.items()), "item string, cnt long")


def test_accuracy_and_region(spark):
    truth, mined = counts(spark, a=10, b=8, c=5), counts(spark, a=10, b=7, x=4)
    r = m.accuracy(truth, mined).first()
    assert (r.true_size, r.mined_size, r.hits, r.recall, r.precision) == (3, 3, 2, 0.666667, 0.666667)
    assert m.accuracy(truth.limit(0), mined).first().recall is None and m.recall(truth, truth) == m.precision(truth, truth) == 1
    assert m.exact_count_rate(truth, mined.where("item <> 'x'")).first()[0] == 0.5
    assert m.max_undercount(truth, mined, 100).first()[0] == 0.01
    r = m.critical_region(counts(spark, a=100, b=95, c=90, d=80), 1000, 0.1, 0.01).first()
    assert (r.in_region, r.above) == (2, 1)
    r = m.region_errors(counts(spark, a=104, b=95, c=90), counts(spark, b=95), 1000, 0.1, 0.01).first()
    assert (r.false_pos_near, r.false_neg_near) == (1, 1)
    for above, region, want in ((247, 25, 0.91), (200, 73, 0.73), (150, 123, 0.55), (100, 173, 0.37), (50, 223, 0.18)):
        assert round(m.predicted_precision(above, region), 2) == want
    lives = spark.createDataFrame([(1, 3), (2, 2), (2, 5), (7, 7)], "start long, end long")
    assert m.max_counters(lives).first()[0] == 3


def test_levels(spark):
    t = spark.createDataFrame([(["a"], 5), (["b"], 5), (["a", "b"], 3)], "items array<string>, cnt long")
    got = {r.k: (r.true_size, r.mined_size, r.hits) for r in m.by_level(t, t.where("size(items) = 1")).collect()}
    assert got == {1: (2, 2, 2), 2: (1, 0, 0), None: (3, 2, 2)}


def test_false_negative_miners_are_precise_where_others_are_not(spark):
    stream = streams.zipf_stream(spark, 60_000, 1.0)
    rows = w._report(spark, w.item_runs(spark, "z", stream, (0.001,))).collect()
    by = {r.method: r for r in rows}
    assert by["chernoff"].precision == 1 and by["chernoff"].recall >= 0.98
    assert by["lossy"].recall == by["sticky"].recall == 1 and by["lossy"].precision < 0.95


def test_lossy_counters_are_those_of_the_pass(spark):
    from tallystream.operators import lossy_items

    stream = streams.zipf_stream(spark, 5000, 1.1).cache()
    w_ = lossy_items.width(0.01)
    entries, best = {}, 0
    for r in sorted(stream.collect()):
        b = -(-r.seq // w_)
        entries.setdefault(r["item"], [0, b - 1])[0] += 1
        if r.seq % w_ == 0:
            entries = {k: v for k, v in entries.items() if sum(v) > b}
            best = max(best, len(entries))
    assert w.lossy_counters(stream, 0.01, 5000) == best
