"""Query trees over named atoms, and rewriting by laws that min, max and complement keep."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column

from ..functions.scoring import MAX, MIN, Scoring


@dataclass(frozen=True)
class Is:
    """An atom, by name."""

    name: str


@dataclass(frozen=True)
class Not:
    of: object


@dataclass(frozen=True)
class And:
    parts: tuple

    def __init__(self, *parts):
        object.__setattr__(self, "parts", parts)


@dataclass(frozen=True)
class Or:
    parts: tuple

    def __init__(self, *parts):
        object.__setattr__(self, "parts", parts)


@dataclass(frozen=True)
class Scored:
    """Any scoring function over any parts."""

    score: Scoring
    parts: tuple


def nnf(q):
    """Negation down to atoms, by De Morgan's laws, which hold exactly for min, max and 1 - g."""
    if isinstance(q, Not):
        inner = q.of
        if isinstance(inner, Not):
            return nnf(inner.of)
        if isinstance(inner, And):
            return Or(*(nnf(Not(p)) for p in inner.parts))
        if isinstance(inner, Or):
            return And(*(nnf(Not(p)) for p in inner.parts))
        return q
    if isinstance(q, And | Or):
        return type(q)(*map(nnf, q.parts))
    return q


def flatten(q):
    """Nested conjunctions and disjunctions of one kind become one."""
    if isinstance(q, And | Or):
        parts = []
        for p in map(flatten, q.parts):
            parts += p.parts if isinstance(p, type(q)) else (p,)
        return type(q)(*parts)
    return q


def simplify(q):
    """Idempotence and absorption, both exact for min and max: fewer lists to read. Expects a flat tree in negation normal form."""
    if not isinstance(q, And | Or):
        return q
    other = Or if isinstance(q, And) else And
    parts = list(dict.fromkeys(simplify(p) for p in q.parts))
    kept = [p for p in parts if not (isinstance(p, other) and any(x in p.parts for x in parts if x != p))]
    return kept[0] if len(kept) == 1 else type(q)(*kept)


def distribute(q):
    """(A or B) and (A or C) becomes A or (B and C), and the dual: common parts are read once."""
    if not isinstance(q, And | Or):
        return q
    other = Or if isinstance(q, And) else And
    parts = [distribute(p) for p in q.parts]
    if len(parts) > 1 and all(isinstance(p, other) for p in parts):
        common = [x for x in parts[0].parts if all(x in p.parts for p in parts[1:])]
        if common:
            rest = [[x for x in p.parts if x not in common] for p in parts]
            if any(not r for r in rest):
                return other(*common) if len(common) > 1 else common[0]
            inner = type(q)(*(other(*r) if len(r) > 1 else r[0] for r in rest))
            return other(*common, inner)
    return type(q)(*parts)


def normal(q):
    return simplify(flatten(distribute(flatten(nnf(q)))))


def literals(q) -> list:
    """Atoms and negated atoms, each once, in order of appearance."""
    if isinstance(q, And | Or | Scored):
        return list(dict.fromkeys(x for p in q.parts for x in literals(p)))
    return [q]


def grade(q, atoms: dict[str, Column]) -> Column:
    if isinstance(q, Is):
        return atoms[q.name]
    if isinstance(q, Not):
        return 1 - grade(q.of, atoms)
    score = MIN if isinstance(q, And) else MAX if isinstance(q, Or) else q.score
    return score.column([grade(p, atoms) for p in q.parts])


def tree_score(q) -> Scoring:
    """A tree over its literals as one scoring function of them; monotone, as negation stands at literals only. Strict if conjunctions alone occur."""
    own = literals(q)

    def over(xs: Sequence, pick):
        at = dict(zip(own, xs, strict=True))

        def go(p):
            return at[p] if p in at else pick(p)([go(x) for x in p.parts])

        return go(q)

    kind = lambda p: MIN if isinstance(p, And) else MAX if isinstance(p, Or) else p.score
    every = lambda p: [kind(p), *(s for x in p.parts for s in every(x))] if isinstance(p, And | Or | Scored) else []
    flags = {f: reduce(lambda a, b: a and b, (getattr(s, f) for s in every(q)), True) for f in ("monotone", "strict", "annihilates")}
    return Scoring("tree", lambda xs: over(xs, lambda p: kind(p).column), lambda xs: over(xs, lambda p: kind(p).value), **flags)
