"""Skeletons of any size, and the SQL surface."""

import numpy as np

from rankweave.functions import scoring as S
from rankweave.functions.sql import register
from rankweave.operators import topk
from rankweave.plans import bounds
from rankweave.sources.skeletons import SkeletonDataSource, SkeletonSource, permute


def test_permutation_and_inverse():
    for n in (1, 2, 7, 1000, 4097):
        y = permute(np.arange(n), n, 5, 2)
        assert sorted(y.tolist()) == list(range(n))
        assert permute(y, n, 5, 2, inverse=True).tolist() == list(range(n))
    assert permute(np.arange(1000), 1000, 5, 2).tolist() != permute(np.arange(1000), 1000, 6, 2).tolist()
    big = permute(np.arange(10), 10**12, 1, 1)
    assert permute(big, 10**12, 1, 1, inverse=True).tolist() == list(range(10)) and big.max() < 10**12


def test_general_method_over_a_billion_objects(spark):
    n = 10**9
    lists = [SkeletonSource(spark, n, 3, i) for i in (1, 2)]
    run = topk.match_depth(lists, S.MIN, 10)
    assert run.answer.count() == 10 and 1 < run.ledger.normalised < 8
    assert run.ledger.total_cost < 10 * bounds.norm(n, 2, 10)


def test_early_stop_doesnt_grow(spark):
    ends = [topk.one_sided(SkeletonSource(spark, n, 3, 2, 0.9), SkeletonSource(spark, n, 3, 1), 1).ledger.t for n in (10**4, 10**10)]
    assert max(ends) < 100


def test_source(spark):
    spark.dataSource.register(SkeletonDataSource)
    rows = spark.read.format("graded_skeleton").option("n", 1000).option("m", 2).option("depth", 50).load()
    assert rows.count() == 100 and rows.where("rank <= 50").select("list_id").distinct().count() == 2
    one = SkeletonSource(spark, 1000, 0, 1).prefix(50).select("rank", "obj_id").collect()
    assert sorted(map(tuple, one)) == sorted(map(tuple, rows.where("list_id = 1").select("rank", "obj_id").collect()))


def test_sql(spark):
    register(spark)
    row = spark.sql("SELECT graded_and(0.2D, 0.5D) a, graded_or(0.2D, graded_not(0.5D)) b, graded_near(930D, 950D, 50D) c, graded_bounded(0.7D, 0.6D) d").first()
    assert [round(x, 9) for x in row] == [0.2, 0.5, 0.6, 0.3]
    trace = spark.sql("SELECT * FROM match_trace(array(1, 2, 3), array(3, 2, 1))").collect()
    assert [tuple(r) for r in trace] == [(1, 2, 0), (2, 3, 1), (3, 3, 3)]
