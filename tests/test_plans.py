"""Scoring properties, query trees, the planner, bounds, layout and streams."""

import itertools

import pytest
from pyspark.sql import functions as F

from rankweave.functions import atoms
from rankweave.functions import scoring as S
from rankweave.model import ScoringDb
from rankweave.operators import topk, verify
from rankweave.operators.access import StoredSource
from rankweave.operators.ranking import rank_lists
from rankweave.plans import bounds, planner
from rankweave.plans.query import And, Is, Not, Or, Scored, literals, nnf, normal, tree_score
from rankweave.sources.layout import write_layout
from rankweave.sources.tables import answer_sink, read_list, write_answer
from rankweave.streaming import events as stream

from .conftest import DATA

A, B, C = Is("a"), Is("b"), Is("c")
EVERY = [*S.NAMED.values(), S.constant(0.5), S.weighted_mean([0.6, 0.4]), S.weighted_geometric([0.6, 0.4]), S.weighted(S.MIN, [0.6, 0.4])]


@pytest.mark.parametrize("fn", EVERY, ids=lambda f: f.name)
def test_flags_and_columns(spark, fn):
    grid = [i / 4 for i in range(5)]
    points = list(itertools.product(grid, repeat=2))
    rows = spark.createDataFrame([(i, *p) for i, p in enumerate(points)], "i int, x double, y double")
    got = {r["i"]: r["v"] for r in rows.select("i", fn.column([F.col("x"), F.col("y")]).alias("v")).collect()}
    for i, p in enumerate(points):
        assert got[i] == pytest.approx(fn.value(p), abs=1e-12) and 0 <= got[i] <= 1 + 1e-12
    assert all(fn.value(p) <= fn.value(q) + 1e-12 for p in points for q in points if p[0] <= q[0] and p[1] <= q[1])
    assert fn.strict == all((abs(fn.value(p) - 1) < 1e-12) == (p == (1.0, 1.0)) for p in points)
    if fn.annihilates:
        assert all(fn.value(p) == 0 for p in points if 0 in p)


def test_negative_cases(spark):
    assert verify.not_monotone(spark, S.custom("falling", lambda xs: 1 - xs[0], lambda xs: 1 - xs[0]), 2, 3) > 0
    assert verify.not_strict(spark, S.MAX, 2, 3) > 0
    assert verify.broken_laws(spark, S.PRODUCT, S.PROBABILISTIC)["idempotent_and"] > 0
    assert not any(verify.broken_laws(spark, S.MIN, S.MAX).values())
    with pytest.raises(ValueError):
        S.weighted_mean([0.5, 0.6])


def test_weights(spark):
    x = [0.9, 0.2, 0.6]
    assert S.weighted(S.MIN, [1 / 3] * 3).value(x) == pytest.approx(min(x))
    assert S.weighted(S.MIN, [0.5, 0.0, 0.5]).value(x) == pytest.approx(min(0.9, 0.6))


def test_rewriting():
    assert nnf(Not(And(A, Not(Or(B, C))))) == Or(Not(A), Or(B, C))
    assert normal(And(A, A)) == A and normal(And(A, Or(A, B))) == A and normal(Or(A, And(A, B))) == A
    assert normal(And(Or(A, B), Or(A, C))) == Or(A, And(B, C))
    assert normal(And(A, And(B, C))) == And(A, B, C)
    assert literals(normal(Not(And(A, Not(B))))) == [Not(A), B]
    t = tree_score(Or(A, And(B, C)))
    assert t.value([0.2, 0.9, 0.5]) == 0.5 and t.monotone and not t.strict and tree_score(And(A, B)).strict


def test_choices():
    f = lambda **x: planner.Facts(1_000_000, 10, **x)
    pick = lambda q, **x: planner.choose(normal(q), f(**x)).method
    assert pick(Or(A, B)) == "union_of_tops" and pick(And(A, B)) == "pivot_list" and pick(And(A, Not(A))) == "full_scan"
    assert pick(And(A, B), crisp_hits=100) == "crisp_first" and pick(And(A, B), tops=(0.9, 1.0)) == "one_sided"
    assert pick(Scored(S.MEAN, (A, B))) == "match_depth" and pick(Scored(S.constant(1), (A,))) == "any_k"
    assert planner.choose(And(A, B), planner.Facts(10, 10)).method == "full_scan"
    rule = planner.register(lambda q, facts: planner.Choice("mine", "always", 1))
    assert pick(And(A, B)) == "mine"
    planner.REGISTERED.remove(rule)


def test_answers_by_plan(spark):
    rows = spark.range(200).select(F.col("id").alias("obj_id"), (F.pmod(F.col("id") * 37, F.lit(101)) / 100).alias("x"), (F.pmod(F.col("id") * 53, F.lit(97)) / 96).alias("y"), (F.col("id") % 20 == 0).cast("double").alias("z"))
    db = ScoringDb(rows.persist(), ("x", "y", "z"))
    names = {"a": "x", "b": "y", "c": "z"}
    for q in (And(A, B), Or(A, B), And(A, C), And(A, Not(A)), And(A, Or(B, C)), Scored(S.MEAN, (A, Not(B))), A, Not(A)):
        got, _ = planner.answer(q, db, names, 5, ("c",))
        from rankweave.plans.query import grade

        true = ScoringDb(rows.select("obj_id", grade(normal(q), {n: F.col(c) for n, c in names.items()}).alias("q")), ("q",))
        assert verify.is_topk(got.answer, true, S.MIN, 5, 1e-12)


def test_lower_bound_on_every_skeleton(spark):
    for n, m in ((3, 2), (4, 2), (3, 3)):
        for k in (1, 2):
            found = bounds.costs(bounds.every_skeleton(spark, n, m), m, k)
            assert not bounds.lower_tail(found, m, k, [0.2, 0.5, 0.8, 1.0]).where("share > bound + 1e-12").count()


def test_growth(spark):
    found = None
    for n in (200, 800):
        part = bounds.costs(bounds.sample_skeletons(spark, n, 2, 20, first=n), 2, 5)
        found = part if found is None else found.union(part)
    found = found.persist()
    assert 0.3 < bounds.exponent(found) < 0.7
    low, high = bounds.certificate(found, 2, 5)
    assert 1 < low < high < 8
    assert bounds.exceedance(found, 2, 5, 10.0) == 0
    means = {r["rho"]: bounds.costs(bounds.correlated_skeletons(spark, 300, 10, r["rho"]), 2, 5).agg(F.avg("total")).first()[0] for r in [{"rho": -1.0}, {"rho": 0.0}, {"rho": 1.0}]}
    assert means[1.0] < means[0.0] < means[-1.0]
    assert bounds.intersection(1000, 100, 500) == (50, pytest.approx(0.00674, abs=1e-4))
    assert bounds.one_sided_walk(0.9) == pytest.approx(10)


def test_ranking_modes_agree(spark):
    long = spark.range(500).select((F.col("id") % 3).cast("int").alias("list_id"), F.col("id").alias("obj_id"), (F.pmod(F.col("id") * 7, F.lit(11)) / 10).alias("grade"))
    a, b = (sorted(map(tuple, rank_lists(long, mode=m).collect())) for m in ("range", "window"))
    assert a == b


def test_layout(spark, tmp_path):
    rows = spark.range(300).select(F.col("id").alias("obj_id"), (F.pmod(F.col("id") * 37, F.lit(101)) / 100).alias("g1"), (F.pmod(F.col("id") * 53, F.lit(97)) / 96).alias("g2"))
    db = ScoringDb(rows, ("g1", "g2"))
    write_layout(db, str(tmp_path / "lists"), covering=True)
    lists = [StoredSource(spark, str(tmp_path / "lists"), i) for i in (1, 2)]
    a, b = topk.match_depth(lists, S.MIN, 5), topk.match_depth(topk.sources(db), S.MIN, 5)
    assert a.answer.collect() == b.answer.collect() and a.ledger.total_cost == b.ledger.total_cost
    plan = lists[0].prefix(20)._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters" in plan and "block" in plan.split("PartitionFilters")[1][:200]
    write_answer(a.answer, str(tmp_path / "answer"))
    assert read_list(spark, str(tmp_path / "answer")).count() == 5


def test_streams(spark, tmp_path):
    days = stream.run_to_end(stream.windowed_activity(stream.read_events(spark, f"{DATA}/sf0.001"), "1 day"), "t_days", "complete")
    events = spark.read.parquet(f"{DATA}/sf0.001/events.parquet")
    assert days.agg(F.sum("clicks")).first()[0] == events.where("event_type = 'click'").count()
    assert stream.run_to_end(stream.once(stream.read_events(spark, f"{DATA}/sf0.001")), "t_once").count() == events.select("event_id").distinct().count()
    assert stream.run_to_end(stream.sessions(stream.read_events(spark, f"{DATA}/sf0.001")), "t_sessions", "append").count() > 0
    pairs = stream.run_to_end(stream.clicks_before_purchases(stream.read_events(spark, f"{DATA}/sf0.001"), "1 day", "2 days"), "t_pairs")
    assert {"user_id", "purchase_id", "click_id"} == set(pairs.columns)
    keep = stream.max_keeper(str(tmp_path / "best"), 1)
    for epoch, grade in enumerate((0.2, 0.9, 0.4)):
        keep(spark.createDataFrame([(1, grade)], "obj_id long, grade double"), epoch)
    assert spark.read.parquet(str(tmp_path / "best/version=2")).first()["grade"] == 0.9
    answer_sink(str(tmp_path / "sink"))(events.limit(1), 0)


def test_atoms(spark):
    row = spark.createDataFrame([(930.0, None, [1.0, 0.0], "The license of the")], "p double, q double, v array<float>, t string")
    got = row.select(
        atoms.near("n", F.col("p"), 950.0, 50.0).grade,
        atoms.near("n", F.col("q"), 950.0, 50.0).grade,
        atoms.cosine("c", F.col("v"), [0.0, 2.0]).grade,
        atoms.term_density("t", F.col("t"), ["the"]).grade,
        atoms.negated(atoms.crisp("x", F.col("q") > 1)).grade,
        atoms.scaled("s", F.col("p"), 0, 100).grade,
    ).first()
    assert list(got) == pytest.approx([0.6, 0.0, 0.5, 2 / 3, 1.0, 1.0])
