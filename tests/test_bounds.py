import math

import pytest

from tallystream.functions import bounds as b


def test_worked_numbers():
    assert round(b.observations_for(0.1, 0.01, 0.1)) == 5991
    assert b.pool_size(0.001, 0.1) == 7991
    for n, want in ((7992, 0.000866), (100_000, 0.000245), (1_000_000, 0.000077)):
        assert round(b.running_error(n, 0.001, 0.1), 6) == want
    assert abs(b.delta_for_same_memory(0.1) - 0.00005) < 1e-5
    assert abs(b.delta_for_same_memory(0.01) / 3.7e-44 - 1) < 0.01
    assert [b.pool_size(s, 0.1) for s in (0.002, 0.004, 0.006, 0.008, 0.01)] == [3996, 1998, 1332, 999, 799]
    assert [b.pool_size(0.001, d) for d in (0.01, 0.001, 0.0001)] == [12597, 17202, 21807]


def test_empirical_pool_constants():
    for s, f, c, factor in ((0.001, 59385, 0.00006, 7.43), (0.001, 454092, 0.00045, 56.82), (0.01, 102, 0.0001, 0.13)):
        assert round(f * s**3, 5) == c
        assert abs(f / b.pool_bound(s, 0.1) - factor) < 0.02
    c, e = b.fit_c_max([(0.001, 454092), (0.002, 19690)])
    assert e == 3 and round(c, 5) == 0.00045
    c, e = b.fit_c_max([(s, round(7 * s**-2)) for s in (0.01, 0.02, 0.05)], "regression")
    assert abs(e - 2) < 0.01 and abs(c - 7) < 0.1


def test_formulas_agree_with_one_another():
    s, d = 0.001, 0.1
    root = b.pool_fixed_point(s, d)
    assert abs(root - 1 / (s - b.running_error(root, s, d))) < 1e-6 and round(root) == 7864 < b.pool_bound(s, d)
    assert b.post_prune_bound(b.pool_bound(0.1, d), 0.1, d) < b.pool_bound(0.1, d)
    assert math.isclose(b.support_tail(b.observations_for(s, s / 10, d), s, s / 10), d)
    assert [round(b.segment_floor(k, d), 2) for k in (1, 2, 5, 10)] == [1.07, 6.2, 24.48, 58.03]
    floors = [b.prune_floor(n, s, d) for n in range(1, 60_000, 97)]
    assert floors[0] == 0 and [f for f in floors if f] == sorted(f for f in floors if f)
    assert b.prune_floor(int(b.eager_start(s, d)) - 1, s, d) == 0
    assert b.min_count(0.01, 100) == 1 and b.min_count(0.01, 101) == 2
    assert b.naive_counters(10) == 1023


def test_memory_bounds(spark):
    got = {r.method: r.entries for r in b.memory_bounds(spark, 0.001, 0.0001, 0.1, 10**6, 100, 10**4).collect()}
    assert (got["lossy"], got["sticky"], got["chernoff"]) == (46052, 92103, 7991)


def test_parameters_are_checked():
    for bad in ((0, 0.1, 0), (1, 0.1, 0), (0.1, 0, 0), (0.1, 1, 0), (0.1, 0.1, 0.1), (0.1, 0.1, -1)):
        with pytest.raises(ValueError):
            b.MiningParams(*bad)


def test_queries_of_bounds_read_the_given_streams(spark, tmp_path):
    from tallystream.plans import queries, workloads

    with pytest.raises(Exception, match="lineitem"):
        workloads.segment_floors(spark, str(tmp_path))
    spark.range(20_000).selectExpr("id % 50 AS l_partkey").write.parquet(str(tmp_path / "lineitem.parquet"))
    run = lambda name: [tuple(r) for r in queries.QUERIES[name](spark, str(tmp_path)).collect()]
    assert [(k, n) for k, _, _, n in run("segment_floors")] == [(1, 2), (2, 1), (5, 0), (10, 0), (20, 0)]
    assert dict(run("bounds_examples"))["prune_floor n=parts"] == b.prune_floor(20_000, 0.001, 0.1)
    assert {x[0]: x[2] for x in run("memory_bounds")}["lossy"] == round(math.log(2) / 0.0001)


def test_runs_of_the_published_streams_are_on_given_baskets(spark, tmp_path):
    from tallystream.plans import workloads

    spark.range(40_000).selectExpr("id div 4 AS l_orderkey", "id % 4 AS l_partkey").write.parquet(str(tmp_path / "lineitem.parquet"))
    spark.range(4).selectExpr("id AS p_partkey", "concat('b', id) AS p_brand", "'t' AS p_type").write.parquet(str(tmp_path / "part.parquet"))
    for kind in workloads.GIVEN:
        for r in workloads.given_baskets(spark, str(tmp_path), kind, (0.1,)).collect():
            assert (r.n, r.true_size, r.mined_size, r.hits) == (10_000, 15, 15, 15)
