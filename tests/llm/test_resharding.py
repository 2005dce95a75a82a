import itertools
import random
import zlib

from pyspark.sql import functions as F

from tallystream.llm import resharding as r


def total_cost(flow, cost):
    return sum(f * cost[i][j] for i, out in enumerate(flow) for j, f in out.items())


def brute_cost(supply, room, cost):
    units = [i for i, s in enumerate(supply) for _ in range(s)]
    slots = [j for j, s in enumerate(room) for _ in range(s)]
    return min(sum(cost[u][s] for u, s in zip(units, p)) for p in set(itertools.permutations(slots, len(units))))


def test_flow_costs_the_least():
    rng = random.Random(4)
    for _ in range(60):
        n, m = rng.randint(1, 3), rng.randint(1, 3)
        supply = [rng.randint(0, 2) for _ in range(n)]
        room = [rng.randint(0, 3) for _ in range(m)]
        if not sum(supply) <= sum(room) <= 7:
            continue
        cost = [[rng.randint(0, 5) for _ in range(m)] for _ in range(n)]
        flow = r.min_cost_flow(supply, room, cost)
        assert [sum(x.values()) for x in flow] == supply
        assert all(sum(x.get(j, 0) for x in flow) <= room[j] for j in range(m))
        assert total_cost(flow, cost) == brute_cost(supply, room, cost)


def test_plan_moves_only_what_is_over():
    blocks = [r.Block(0, i, 10, 1) for i in range(30)] + [r.Block(1, i, 10, 1) for i in range(10)]
    to = r.plan(blocks, 4)
    sizes = [sum(b.size for b in blocks if to[b.old, b.block] == j) for j in range(4)]
    assert sizes == [100] * 4
    assert sum(b.size for b in blocks if to[b.old, b.block] != b.old) == 200


def test_rows_get_gapless_slots(spark, tmp_path):
    rng = random.Random(6)
    docs = [(i, "x" * rng.randrange(2000), "s%d" % (i % 3)) for i in range(800)]
    docs += [(None, "é", "s0"), (5, None, "s1"), (5, None, "s1"), (900, "y" * 20000, None)]
    df = spark.createDataFrame(docs, "doc_id long, text string, source string")
    rows = r.sized(df, F.pmod(F.xxhash64("source"), F.lit(3)), 64).cache()
    got = r.reshard(rows, 5).collect()
    assert len(got) == len(docs)
    by = {}
    for x in got:
        by.setdefault(x.shard, []).append(x)
    for rows_ in by.values():
        assert sorted(x.slot for x in rows_) == list(range(len(rows_)))
    sizes = [sum(x["size"] for x in v) for v in by.values()]
    assert len(sizes) == 5 and max(sizes) < 1.02 * min(sizes)
    want = sorted((len((t or "").encode()) + 16, zlib.crc32((t or "").encode())) for _, t, _ in docs)
    assert sorted((x["size"], x.text_crc32) for x in got) == want
    one = df.where("doc_id is not null").dropDuplicates(["doc_id"])
    placed = r.reshard(r.sized(one, F.pmod(F.col("doc_id"), F.lit(4)), 64).cache(), 5)
    report = r.rewrite(one, placed, str(tmp_path / "out"))
    back = spark.read.parquet(str(tmp_path / "out")).groupBy("shard").count().collect()
    assert sorted((x.shard, x.n_rows) for x in report.collect()) == sorted((x.shard, x["count"]) for x in back)
    assert r.reshard(r.sized(df.limit(0), F.lit(0)), 5).count() == 0


def test_rewritten_shards_keep_null_and_repeated_ids(spark, tmp_path):
    docs = [(i, "x" * (i % 90), i % 4, "a") for i in range(300)]
    docs += [(None, "é", 0, "b"), (None, "é", 1, "c"), (None, None, None, "d"), (7, "x" * 7, 3, "e"), (7, "x" * 7, 3, "e"), (7, "other", 3, "f"), (8, "", None, "g")]
    df = spark.createDataFrame(docs, "doc_id long, text string, was int, Slot string")
    placed = r.reshard(r.sized(df, F.col("was"), 64).cache(), 6).cache()
    assert placed.count() == len(docs)
    report = {x.shard: (x.n_rows, x.n_bytes) for x in r.rewrite(df, placed, str(tmp_path / "out"), F.col("was")).collect()}
    back = spark.read.parquet(str(tmp_path / "out")).collect()
    assert set(report) == set(range(6))  # two shards are new, and each old one loses rows
    key = lambda i, t, w, s: (str(i), str(t), str(w), s)
    assert sorted(key(x.doc_id, x.text, x.was, x.Slot) for x in back) == sorted(key(*d) for d in docs)
    where = sorted((x.shard, x._slot, str(x.doc_id), len((x.text or "").encode()) + 16) for x in back)
    assert where == sorted((x.shard, x.slot, str(x.doc_id), x["size"]) for x in placed.collect())
    assert {j: (n, sum(w[3] for w in where if w[0] == j)) for j, n in ((j, sum(w[0] == j for w in where)) for j in range(6))} == report


def test_resharded_rows_are_read_back_from_their_files(spark, tmp_path):
    docs = [(i, "x" * (i % 90), i % 4, "a") for i in range(300)]
    docs += [(None, "é", 0, "b"), (None, None, None, "d"), (7, "x" * 7, 3, "e"), (7, "x" * 7, 3, "e"), (9, "long " * 9000, 1, "g")]
    df = spark.createDataFrame(docs, "doc_id long, text string, was int, Slot string")
    want = r.reshard(r.sized(df, F.col("was"), 64), 6).collect()
    got = r.resharded(df, F.col("was"), 6, str(tmp_path / "a"), 64)
    assert got.columns == [*df.columns, "shard", "_slot"]
    got = got.collect()
    size = lambda t: len((t or "").encode()) + 16
    assert sorted((x.shard, x._slot, str(x.doc_id), size(x.text)) for x in got) == sorted((x.shard, x.slot, str(x.doc_id), x["size"]) for x in want)
    assert sorted(map(str, ((x.doc_id, x.text, x.was, x.Slot) for x in got))) == sorted(map(str, docs))
    assert r.resharded(df.limit(0), F.col("was"), 6, str(tmp_path / "b")).count() == 0


def test_shards_that_keep_their_rows_are_not_written(spark, tmp_path):
    # Shards 0 and 1 share out what is over in the first; shard 2 has its capacity already.
    docs = [(i, "x" * 84, 0) for i in range(40)] + [(100 + i, "x" * 84, 2) for i in range(20)]
    df = spark.createDataFrame(docs, "doc_id long, text string, was int")
    got = r.resharded(df, F.col("was"), 3, str(tmp_path / "a"), 4096).collect()
    assert sorted({p.name for p in (tmp_path / "a").iterdir() if p.is_dir()}) == ["shard=0", "shard=1"]
    assert sorted(x.doc_id for x in got if x.shard == 2) == list(range(100, 120))
    for j in range(3):
        assert sorted(x.slot for x in got if x.shard == j) == list(range(20))
