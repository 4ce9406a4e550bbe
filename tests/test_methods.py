"""The methods against a walker that reads one access at a time, on random databases full of ties."""

import random

import pytest
from pyspark.sql import functions as F

from rankweave.functions import scoring as S
from rankweave.model import ScoringDb
from rankweave.operators import topk, verify
from rankweave.operators.access import SortedCursor, TableSource


def make(spark, rows, m):
    return ScoringDb(spark.createDataFrame([(i, *map(float, r)) for i, r in enumerate(rows)], "obj_id long, " + ", ".join(f"g{i} double" for i in range(1, m + 1))).persist(), tuple(f"g{i}" for i in range(1, m + 1)))


def random_rows(seed, n, m, levels):
    r = random.Random(seed)
    return [[r.randint(0, levels) / levels for _ in range(m)] for _ in range(n)]


def walk(rows, k, stop):
    """Lockstep, one object of each list at a time: (depths, objects seen)."""
    m = len(rows[0])
    lists = [sorted(range(len(rows)), key=lambda x, i=i: (-rows[x][i], x)) for i in range(m)]
    seen, depths = [set() for _ in range(m)], [0] * m
    for d in range(len(rows)):
        for i in range(m):
            seen[i].add(lists[i][d])
            depths[i] += 1
            if stop == "round_robin" and len(set.intersection(*seen)) >= k:
                return depths, seen
        if len(set.intersection(*seen)) >= k:
            return depths, seen
    raise AssertionError


def pairs(answer):
    return [(r["obj_id"], r["grade"]) for r in answer.orderBy("pos").collect()]


def best_grades(rows, value, k):
    return sorted((value(r) for r in rows), reverse=True)[:k]


@pytest.mark.parametrize("seed,n,m,k,levels", [(1, 30, 2, 3, 5), (2, 25, 3, 2, 4), (3, 40, 2, 1, 100), (4, 12, 2, 12, 3)])
def test_match_depth_as_walked(spark, seed, n, m, k, levels):
    rows = random_rows(seed, n, m, levels)
    db = make(spark, rows, m)
    for trim in ("none", "round_robin"):
        depths, seen = walk(rows, k, trim)
        run = topk.match_depth(topk.sources(db), S.MIN, k, trim=trim)
        union = set.union(*seen)
        assert run.ledger.sorted_cost == sum(depths) and run.ledger.seen == len(union)
        assert run.ledger.random_cost == sum(len(union - s) for s in seen)
    for t in (S.MIN, S.PRODUCT, S.MEAN, S.BOUNDED, S.weighted_mean([0.7] + [0.3 / (m - 1)] * (m - 1))):
        for trim in ("none", "per_list", "round_robin"):
            run = topk.match_depth(topk.sources(db), t, k, trim=trim)
            assert verify.is_topk(run.answer, db, t, k, 1e-12)


@pytest.mark.parametrize("seed,n,m,k,levels", [(5, 30, 2, 4, 6), (6, 20, 3, 2, 5)])
def test_identities_and_other_methods(spark, seed, n, m, k, levels):
    rows = random_rows(seed, n, m, levels)
    db = make(spark, rows, m)
    x = topk.match_depth(topk.sources(db), S.MIN, k).ledger
    assert x.total_cost == m * x.seen and x.random_cost == m * (x.seen - x.t) and k <= x.matches <= k + m - 1
    assert x.t <= x.seen <= m * x.t - (m - 1) * x.matches
    for reuse in (True, False):
        run = topk.pivot_list(topk.sources(db), k, reuse_known=reuse)
        assert verify.is_topk(run.answer, db, S.MIN, k)
        assert run.ledger.candidates <= run.ledger.t
        assert reuse or run.ledger.random_cost == (m - 1) * run.ledger.candidates
    run = topk.union_of_tops(topk.sources(db), k)
    assert verify.is_topk(run.answer, db, S.MAX, k) and run.ledger.total_cost == m * k
    run = topk.match_depth(topk.sources(db), S.MIN, k, batch=7)
    assert run.ledger.t % 7 == 0 or run.ledger.t == n
    assert verify.is_topk(run.answer, db, S.MIN, k)


def test_one_sided(spark):
    rows = [[g1, 0.8 * g2] for g1, g2 in random_rows(7, 60, 2, 1000)]
    db = make(spark, rows, 2)
    probed, driver = topk.sources(db)
    for k in (1, 3, 60):
        ends = {}
        for stop in ("count", "frontier"):
            run = topk.one_sided(driver, probed, k, stop=stop)
            assert [g for _, g in pairs(run.answer)] == best_grades(rows, min, k)
            ends[stop] = run.ledger.t
        assert ends["frontier"] <= ends["count"]
    assert topk.choose_driver(probed, driver)[0].grade == "g2"


def test_crisp_first(spark):
    rows = [[float(i % 7 == 0), i / 40] for i in range(40)]
    db = make(spark, rows, 2)
    run = topk.crisp_first(db, ["g1"], S.MIN, 3)
    assert verify.is_topk(run.answer, db, S.MIN, 3) and run.ledger.total_cost == 12
    assert topk.crisp_first(db, ["g1"], S.MIN, 3, charge_end=True).ledger.total_cost == 13
    assert topk.crisp_first(db, ["g1"], S.MIN, 10).answer.count() == 10
    assert topk.crisp_first(db, ["g1"], S.MIN, 10, fill=False).answer.count() == 6
    with pytest.raises(ValueError):
        topk.crisp_first(db, ["g1"], S.MEAN, 3)


def test_hard_query(spark):
    for n in (20, 21):
        rows = [[i / 50, 1 - i / 50] for i in random.Random(n).sample(range(51), n)]
        db = make(spark, rows, 2)
        one = TableSource(db.wide, "g1")
        x = topk.match_depth([one, one.reversed()], S.MIN, 1).ledger
        assert x.total_cost == 2 * n and x.t == -(-(n + 1) // 2)
        for seek in (False, True):
            assert [round(g, 9) for _, g in pairs(topk.contradiction(db, 3, seek).answer)] == [round(g, 9) for g in best_grades(rows, min, 3)]


def test_pages_concatenate(spark):
    rows = random_rows(8, 50, 2, 1000)
    session = topk.TopKSession(topk.sources(make(spark, rows, 2)), S.MIN, 4)
    found = [g for _ in range(3) for _, g in pairs(session.next().answer)]
    assert found == best_grades(rows, min, 12)
    assert min(session.increments()) >= 0


def test_edges(spark):
    flat = make(spark, [[0.5, 0.5]] * 6, 2)
    assert [i for i, _ in pairs(topk.match_depth(topk.sources(flat), S.MIN, 3).answer)] == [0, 1, 2]
    assert pairs(topk.any_k(flat.wide, 0.3, 2).answer) == [(0, 0.3), (1, 0.3)]
    one = make(spark, [[0.2]], 1)
    assert pairs(topk.match_depth(topk.sources(one), S.MIN, 1).answer) == [(0, 0.2)]
    for run in (lambda: topk.match_depth(topk.sources(flat), S.MIN, 7), lambda: topk.full_scan(flat, S.MIN, 0), lambda: topk.match_depth(topk.sources(flat), S.custom("falling", lambda xs: 1 - xs[0], lambda xs: 1 - xs[0], monotone=False), 1)):
        with pytest.raises(ValueError):
            run()
    for bad in ([[None, 0.1]], [[float("nan"), 0.1]], [[-0.1, 0.1]], [[1.1, 0.1]]):
        rows = spark.createDataFrame([(i, *r) for i, r in enumerate(bad)], "obj_id long, g1 double, g2 double")
        with pytest.raises(ValueError):
            ScoringDb(rows, ("g1", "g2")).checked()
    with pytest.raises(ValueError):
        ScoringDb(flat.wide.union(flat.wide), ("g1", "g2")).checked()
    assert flat.checked() is flat


def test_cursor_resumes(spark):
    source = topk.sources(make(spark, random_rows(9, 30, 2, 9), 2))[0]
    cursor = SortedCursor(source)
    first = [r["rank"] for r in cursor.next(10).orderBy("rank").collect()]
    later = [r["rank"] for r in SortedCursor.resume(source, cursor.state()).next(5).orderBy("rank").collect()]
    assert first + later == list(range(1, 16))


def test_missing_grades(spark):
    universe = spark.range(4).withColumnRenamed("id", "obj_id")
    db = ScoringDb(spark.createDataFrame([(0, 0.5), (2, 1.0)], "obj_id long, g1 double"), ("g1",))
    assert sorted(r["g1"] for r in db.completed(universe).wide.collect()) == [0.0, 0.0, 0.5, 1.0]
    assert db.completed(universe, "inner").wide.count() == 2
    with pytest.raises(ValueError):
        db.completed(universe, "error")


def test_plan_takes_few_rows(spark):
    """A prefix is a bounded top-n of each task, not a sort of the whole list."""
    db = make(spark, random_rows(10, 30, 2, 9), 2)
    plan = db.wide.orderBy(F.desc("g1"), "obj_id").limit(5)._jdf.queryExecution().executedPlan().toString()
    assert "TakeOrderedAndProject" in plan
