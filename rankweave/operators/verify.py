"""Tests of answers and of scoring functions. Violations come back as rows or as their number."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.scoring import Scoring
from ..model import ScoringDb


def is_topk(answer: DataFrame, db: ScoringDb, t: Scoring, k: int, tolerance: float = 0.0) -> bool:
    """k different objects with their right grades, and nothing outside grades higher. Ties may fall either way."""
    scored = db.wide.select("obj_id", t.column([F.col(g) for g in db.grades]).alias("true"))
    own = answer.select("obj_id", "grade")
    checked = scored.join(F.broadcast(own), "obj_id", "left")
    row = checked.agg(
        F.count("grade").alias("n"),
        F.count_if(F.abs(F.col("grade") - F.col("true")) > tolerance).alias("wrong"),
        F.min(F.when(F.col("grade").isNotNull(), F.col("true"))).alias("inside"),
        F.max(F.when(F.col("grade").isNull(), F.col("true"))).alias("outside"),
    ).first()
    return own.count() == k == row["n"] and not row["wrong"] and (row["outside"] is None or row["outside"] <= row["inside"] + tolerance)


def upward_closed(prefix: DataFrame, source: DataFrame) -> bool:
    """Whether nothing outside a prefix grades higher than something inside."""
    inside = prefix.agg(F.min("grade")).first()[0]
    outside = source.join(prefix, "obj_id", "left_anti").agg(F.max("grade")).first()[0]
    return inside is None or outside is None or outside <= inside


def outside_union(db: ScoringDb, t: Scoring, depth: int, lists) -> int:
    """Objects better than one that all prefixes show, but in no prefix: 0 for monotone scoring."""
    shown = [s.prefix(depth).select("obj_id") for s in lists]
    common, union = reduce(DataFrame.intersect, shown), reduce(DataFrame.union, shown).distinct()
    scored = db.wide.select("obj_id", t.column([F.col(g) for g in db.grades]).alias("q"))
    level = scored.join(common, "obj_id", "left_semi").agg(F.min("q")).first()[0]
    return 0 if level is None else scored.join(union, "obj_id", "left_anti").where(F.col("q") > level).count()


def union_claim(db: ScoringDb, t: Scoring, depth: int, lists) -> tuple[int, int, int]:
    """(objects that all prefixes show, objects better than the worst of these, those of them that no prefix shows). The last is 0 for monotone scoring; fails if nothing is shared, as then nothing is claimed."""
    shown = [s.prefix(depth).select("obj_id") for s in lists]
    common, union = reduce(DataFrame.intersect, shown), reduce(DataFrame.union, shown).distinct()
    scored = db.wide.select("obj_id", t.column([F.col(g) for g in db.grades]).alias("q"))
    inside = scored.join(common, "obj_id", "left_semi").agg(F.count("*").alias("n"), F.min("q").alias("level")).first()
    if not inside["n"]:
        raise ValueError("the prefixes share nothing")
    better = scored.where(F.col("q") > inside["level"])
    return inside["n"], better.count(), better.join(union, "obj_id", "left_anti").count()


def pivot_claim(db: ScoringDb, depth: int, lists) -> tuple[int, int, int]:
    """The same for min and the part of one prefix that the pivot leaves: what the list in which the worst shared object has its grade shows at that grade or better."""
    grades = [F.col(g) for g in db.grades]
    scored = db.wide.select("obj_id", *grades, F.least(*grades).alias("q"))
    common = scored.join(reduce(DataFrame.intersect, [s.prefix(depth).select("obj_id") for s in lists]), "obj_id", "left_semi")
    worst = common.orderBy("q", "obj_id").first()
    if worst is None:
        raise ValueError("the prefixes share nothing")
    side = next(i for i, g in enumerate(db.grades) if worst[g] == worst["q"])
    left = lists[side].prefix(depth).where(F.col("grade") >= worst["q"]).select("obj_id")
    better = scored.where(F.col("q") > worst["q"])
    return common.count(), better.count(), better.join(left, "obj_id", "left_anti").count()


def grid(spark: SparkSession, m: int, steps: int, prefix: str = "x") -> DataFrame:
    """All vectors of m grades in steps of 1 / steps."""
    axis = [spark.range(steps + 1).select((F.col("id") / steps).alias(f"{prefix}{i}")) for i in range(m)]
    return reduce(DataFrame.crossJoin, axis)


def _cols(m: int, prefix: str) -> list[Column]:
    return [F.col(f"{prefix}{i}") for i in range(m)]


def not_monotone(spark: SparkSession, t: Scoring, m: int = 2, steps: int = 5) -> int:
    """Pairs of grid points, one nowhere above the other, where the lower scores more. A theta join of two small grids."""
    a, b = grid(spark, m, steps, "x"), grid(spark, m, steps, "y")
    below = reduce(Column.__and__, [x <= y for x, y in zip(_cols(m, "x"), _cols(m, "y"), strict=True)])
    return a.join(b, below).where(t.column(_cols(m, "x")) > t.column(_cols(m, "y")) + 1e-12).count()


def not_strict(spark: SparkSession, t: Scoring, m: int = 2, steps: int = 5) -> int:
    """Grid points that score 1 though some grade is below 1, or the other way round."""
    ones = reduce(Column.__and__, [x == 1 for x in _cols(m, "x")])
    return grid(spark, m, steps).where((F.abs(t.column(_cols(m, "x")) - 1) < 1e-12) != ones).count()


def law_faults(conj: Scoring, disj: Scoring, a: Column, b: Column, c: Column) -> dict[str, Column]:
    """By law of logical equivalence, whether it fails for three grades."""
    n = lambda x, y: conj.column([x, y])
    u = lambda x, y: disj.column([x, y])
    sides = {
        "idempotent_and": (n(a, a), a),
        "idempotent_or": (u(a, a), a),
        "commutative": (n(a, b), n(b, a)),
        "associative": (n(a, n(b, c)), n(n(a, b), c)),
        "absorption": (n(a, u(a, b)), a),
        "distributive": (n(a, u(b, c)), u(n(a, b), n(a, c))),
    }
    return {k: F.abs(x - y) > 1e-9 for k, (x, y) in sides.items()}


def broken_laws(spark: SparkSession, conj: Scoring, disj: Scoring, steps: int = 4) -> dict[str, int]:
    """Grid points at which each law of logical equivalence fails; none does for min with max, and for no other monotone pair."""
    row = grid(spark, 3, steps).agg(*(F.count_if(x).alias(k) for k, x in law_faults(conj, disj, *_cols(3, "x")).items())).first()
    return row.asDict()


def broken_tnorm(spark: SparkSession, t: Scoring, steps: int = 4) -> int:
    """Grid points at which an axiom of triangular norms fails: 1 neutral, commutative, associative."""
    a, b, c = _cols(3, "x")
    f = lambda x, y: t.column([x, y])
    wrong = [F.abs(f(a, F.lit(1.0)) - a), F.abs(f(a, b) - f(b, a)), F.abs(f(a, f(b, c)) - f(f(a, b), c))]
    return grid(spark, 3, steps).where(F.greatest(*wrong) > 1e-9).count()


def not_boolean(conj: Scoring, disj: Scoring, a: Column, b: Column) -> Column:
    """Whether the rules differ from Boolean logic for two grades of 0 and 1."""
    p, q = a == 1, b == 1
    return (conj.column([a, b]) != (p & q).cast("double")) | (disj.column([a, b]) != (p | q).cast("double")) | ((1 - a) != (~p).cast("double"))
