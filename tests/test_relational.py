import random

from pyspark.sql import functions as F

from tallystream.operators import relational as r
from tallystream.plans import sql
from tallystream.sources import baskets, tables


def test_joins_match_brute_force(spark):
    rng = random.Random(1)
    left = [(rng.randrange(5), rng.randrange(100), i) for i in range(80)]
    right = [(rng.randrange(5), rng.randrange(100), f"v{i}") for i in range(60)]
    df = r.asof_join(spark.createDataFrame(left, "k int, t int, i int"), spark.createDataFrame(right, "k int, u int, v string"), "k", "t", "u", "v")
    for row in df.collect():
        before = [u for k, u, _ in right if k == row.k and u <= row.t]
        assert (row.v is None) == (not before)
        assert not before or row.v in {v for k, u, v in right if k == row.k and u == max(before)}
    points = spark.createDataFrame([(x,) for x in range(50)], "x int")
    ranges = spark.createDataFrame([("a", 0, 7), ("b", 5, 31), ("c", 40, 41)], "n string, lo int, hi int")
    got = {(row.x, row.n) for row in r.range_join(points, ranges, "x", "lo", "hi", 6).collect()}
    assert got == {(x, n) for x in range(50) for n, lo, hi in (("a", 0, 7), ("b", 5, 31), ("c", 40, 41)) if lo <= x < hi}


def test_dictionary_and_sets(spark):
    s = spark.createDataFrame([(i, x) for i, x in enumerate("aabcca")], "seq long, item string")
    coded, book = r.encode_items(s)
    assert {x["item"]: x.iid for x in book.collect()} == {"a": 1, "c": 2, "b": 3}
    assert sorted((x.seq, x.iid) for x in coded.collect()) == [(0, 1), (1, 1), (2, 3), (3, 2), (4, 2), (5, 1)]
    t, m = (spark.createDataFrame([(x,) for x in y], "item string") for y in ("abc", "bcd"))
    assert {(x["item"], x.kind) for x in r.diff_sets(t, m, "item").collect()} == {("b", "hit"), ("c", "hit"), ("d", "false-positive"), ("a", "missed")}
    assert r.sampled(s, 0.5).count() <= 6 and r.sampled(s, 1.0, "item").count() == 6


def test_formats_and_baskets(spark, tmp_path):
    df = spark.createDataFrame([(1, 'x "quoted", text'), (2, "line")], "id long, text string")
    for fmt in ("parquet", "orc", "json", "csv"):
        tables.save(df, str(tmp_path / fmt), fmt)
        assert tables.load(spark, str(tmp_path / fmt), fmt, df.schema).exceptAll(df).count() == 0
    (tmp_path / "b.txt").write_text("b a a\n\n c\n")
    rows = tables.read_basket_text(spark, str(tmp_path / "b.txt"))
    assert sorted(x["items"] for x in rows.collect()) == [["a", "b"], ["c"]]
    b = spark.createDataFrame([(1, "1", ["a", "b"]), (2, "2", ["c"]), (3, "3", ["a", "b"])], "seq long, tid string, items array<string>")
    assert sorted((x.seq, x["items"]) for x in baskets.dedupe_baskets(b).collect()) == [(1, ["a", "b"]), (2, ["c"])]
    assert baskets.to_baskets(baskets.to_long(b)).exceptAll(b.select("seq", "items")).count() == 0
    assert {x.seq for x in baskets.replicated(b, 3).collect()} == set(range(1, 10))
    assert baskets.fold_domain(b, 1).select("items").distinct().count() == 1


def test_table_functions(spark):
    spark.createDataFrame([(i, "hot" if i % 2 else f"c{i}", i % 3) for i in range(300)], "n long, x string, g long").createOrReplaceTempView("udtf_in")
    got = sql.mine_by_group(spark, "udtf_in", "g", "x", "n", 0.4).collect()
    assert [x["item"] for x in got] == ["hot"] * 3 and {x.cnt for x in got} == {50}
    rows = spark.sql("SELECT subset FROM subsets(array('c', 'a', 'b'), 2)").collect()
    assert sorted(x.subset for x in rows) == [["a", "b"], ["a", "c"], ["b", "c"]]


def test_cubes_and_ranks(spark):
    df = spark.createDataFrame([("x", "p"), ("x", "q"), ("y", "p")], "a string, b string")
    cube = {(x.a, x.b): x.cnt for x in r.support_cube(df, ["a", "b"]).collect()}
    assert cube[None, None] == 3 and cube["x", None] == 2 and cube[None, "p"] == 2 and len(cube) == 8
    c = df.groupBy("a", F.col("b").alias("item")).agg(F.count(F.lit(1)).alias("cnt"))
    assert r.top_per_group(c, ["a"], 1).count() == 2 and r.rank_items(c, ["a"]).count() == 3


def test_a_share_holds_in_all_strata(spark):
    df = spark.range(6000).selectExpr("id", "nullif(id % 3000, 0) AS g")
    assert r.sampled(df, 1.0, "g").count() == 6000
    assert 2700 < r.sampled(df, 0.5, "g").count() < 3300
    some = r.sampled(df, {1: 1.0, 2: 0.0, None: 1.0}, "g").groupBy("g").count().collect()
    assert {x.g: x["count"] for x in some} == {1: 2, None: 2}
    assert r.sampled(df, {None: 1.0}, "g").count() == 2
