"""Atoms: what one subsystem grades. Each gives a grade in [0, 1] as a Column; a null input grades 0."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Atom:
    """crisp: only 0 and 1 occur. predicate: of a crisp atom, for filters that reach the scan."""

    name: str
    grade: Column
    crisp: bool = False
    predicate: Column | None = None


def _known(grade: Column) -> Column:
    return F.coalesce(F.nanvl(grade, F.lit(0.0)), F.lit(0.0))


def crisp(name: str, predicate: Column) -> Atom:
    return Atom(name, F.when(predicate, 1.0).otherwise(0.0), True, predicate)


def near(name: str, value: Column, target: float, scale: float) -> Atom:
    """1 at the target, falling to 0 at a distance of ``scale``."""
    return Atom(name, _known(F.greatest(F.lit(0.0), 1 - F.abs(value - target) / scale)))


def scaled(name: str, value: Column, low: float, high: float) -> Atom:
    return Atom(name, _known(F.least(F.lit(1.0), F.greatest(F.lit(0.0), (value - low) / (high - low)))))


def cosine(name: str, vector: Column, target: Sequence[float], first: int = 1, length: int | None = None) -> Atom:
    """(1 + cosine) / 2 over the chosen dimensions, folded from the left in double precision; zero vectors grade 0."""
    length = length or len(target)
    own = F.transform(F.slice(vector, first, length), lambda x: x.cast("double"))
    other = F.array(*(F.lit(float(x)) for x in target[first - 1 : first - 1 + length]))
    total = lambda a: F.aggregate(a, F.lit(0.0), lambda s, x: s + x)
    dot = total(F.zip_with(own, other, lambda a, b: a * b))
    norms = F.sqrt(total(F.transform(own, lambda x: x * x))) * F.sqrt(total(F.transform(other, lambda x: x * x)))
    return Atom(name, _known((1 + F.try_divide(dot, norms)) / 2))


def term_density(name: str, text: Column, terms: Sequence[str], half: float = 1.0) -> Atom:
    """n / (n + half) for n whole-word occurrences of any of the terms, in either case."""
    pattern = "(?i)\\b(?:" + "|".join("\\Q" + t + "\\E" for t in terms) + ")\\b"
    n = F.regexp_count(text, F.lit(pattern)).cast("double")
    return Atom(name, _known(n / (n + half)))


def negated(atom: Atom) -> Atom:
    """The same list, read from the other end."""
    return Atom(f"not_{atom.name}", 1 - atom.grade, atom.crisp, None if atom.predicate is None else ~F.coalesce(atom.predicate, F.lit(False)))
