"""Scoring functions: m grades to one, as a Column for plans and on floats for checks, with the properties that planning needs."""

from __future__ import annotations

import math
from collections.abc import Callable, Sequence
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Scoring:
    """monotone: never falls when a grade rises. strict: 1 exactly when all grades are 1. annihilates: 0 as soon as one grade is 0."""

    name: str
    column: Callable[[Sequence[Column]], Column]
    value: Callable[[Sequence[float]], float]
    monotone: bool = True
    strict: bool = True
    annihilates: bool = True
    associative: bool = False


def _fold(f: Callable) -> Callable:
    return lambda xs: reduce(f, xs)


def _pair(name: str, on_columns: Callable, on_floats: Callable, **flags) -> Scoring:
    """An associative binary function, iterated from the left."""
    return Scoring(name, _fold(on_columns), _fold(on_floats), associative=True, **flags)


def _least(xs: Sequence[Column]) -> Column:
    return xs[0] if len(xs) == 1 else F.least(*xs)


def _greatest(xs: Sequence[Column]) -> Column:
    return xs[0] if len(xs) == 1 else F.greatest(*xs)


MIN = Scoring("min", _least, min, associative=True)
MAX = Scoring("max", _greatest, max, strict=False, annihilates=False, associative=True)
PRODUCT = _pair("product", lambda a, b: a * b, lambda a, b: a * b)
BOUNDED = _pair("bounded", lambda a, b: F.greatest(F.lit(0.0), a + b - 1), lambda a, b: max(0.0, a + b - 1))
DRASTIC = _pair("drastic", lambda a, b: F.when(a == 1, b).when(b == 1, a).otherwise(0.0), lambda a, b: b if a == 1 else a if b == 1 else 0.0)
HAMACHER = _pair("hamacher", lambda a, b: F.coalesce(F.try_divide(a * b, a + b - a * b), F.lit(0.0)), lambda a, b: a * b / s if (s := a + b - a * b) else 0.0)
EINSTEIN = _pair("einstein", lambda a, b: a * b / (2 - (a + b - a * b)), lambda a, b: a * b / (2 - (a + b - a * b)))
MEAN = Scoring("mean", lambda xs: _fold(lambda a, b: a + b)(xs) / len(xs), lambda xs: sum(xs) / len(xs), annihilates=False)
GEOMETRIC = Scoring("geometric", lambda xs: F.pow(_fold(lambda a, b: a * b)(xs), F.lit(1.0 / len(xs))), lambda xs: math.prod(xs) ** (1 / len(xs)))
PROBABILISTIC = _pair("probabilistic_sum", lambda a, b: a + b - a * b, lambda a, b: a + b - a * b, strict=False, annihilates=False)
BOUNDED_SUM = _pair("bounded_sum", lambda a, b: F.least(F.lit(1.0), a + b), lambda a, b: min(1.0, a + b), strict=False, annihilates=False)
TNORMS = (MIN, PRODUCT, BOUNDED, DRASTIC, HAMACHER, EINSTEIN)


def constant(c: float) -> Scoring:
    return Scoring(f"constant_{c:g}", lambda xs: F.lit(float(c)), lambda xs: float(c), strict=False, annihilates=c == 0)


def _checked(weights: Sequence[float]) -> list[float]:
    if min(weights) < 0 or not math.isclose(sum(weights), 1.0, abs_tol=1e-9):
        raise ValueError("weights have to be at least 0 and sum to 1")
    return list(map(float, weights))


def weighted_mean(weights: Sequence[float]) -> Scoring:
    w = _checked(weights)
    return Scoring("weighted_mean", lambda xs: _fold(lambda a, b: a + b)([x * v for x, v in zip(xs, w, strict=True)]), lambda xs: sum(x * v for x, v in zip(xs, w, strict=True)), strict=min(w) > 0, annihilates=False)


def weighted_geometric(weights: Sequence[float]) -> Scoring:
    w = _checked(weights)
    return Scoring("weighted_geometric", lambda xs: _fold(lambda a, b: a * b)([F.pow(x, F.lit(v)) for x, v in zip(xs, w, strict=True)]), lambda xs: math.prod(x**v for x, v in zip(xs, w, strict=True)), strict=min(w) > 0, annihilates=min(w) > 0)


def weighted(base: Scoring, weights: Sequence[float]) -> Scoring:
    """Grades in falling order of weight; the first i count together with i times the drop after the i-th weight. Equal weights give the base, weight 0 drops a grade."""
    w = _checked(weights)
    order = sorted(range(len(w)), key=lambda i: (-w[i], i))
    falls = [(n, n * (w[i] - (w[order[n]] if n < len(w) else 0.0))) for n, i in enumerate(order, 1)]
    kept = [(n, f) for n, f in falls if f]
    return Scoring(
        f"weighted_{base.name}",
        lambda xs: _fold(lambda a, b: a + b)([base.column([xs[i] for i in order[:n]]) * f for n, f in kept]),
        lambda xs: sum(base.value([xs[i] for i in order[:n]]) * f for n, f in kept),
        monotone=base.monotone,
        strict=base.strict and min(w) > 0,
        annihilates=False,
    )


def custom(name: str, column: Callable[[Sequence[Column]], Column], value: Callable[[Sequence[float]], float], **flags) -> Scoring:
    """A user's own function; its flags are taken at their word, and properties.py can test them on a grid."""
    return Scoring(name, column, value, **flags)


NAMED = {s.name: s for s in (*TNORMS, MAX, MEAN, GEOMETRIC, PROBABILISTIC, BOUNDED_SUM)}
