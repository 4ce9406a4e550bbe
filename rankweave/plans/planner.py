"""Which method answers a query, by rules in order; others can be registered before them."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from ..functions.scoring import Scoring
from ..model import ScoringDb, TopK
from ..operators import topk
from ..operators.access import Access
from .query import And, Is, Not, Or, Scored, literals, normal, tree_score


@dataclass(frozen=True)
class Facts:
    """What planning knows: objects, lists, how many objects meet the crisp literals, the best grade of each list."""

    n: int
    k: int
    crisp_hits: int | None = None
    tops: tuple[float, ...] = ()
    independent: bool = True
    access: tuple[Access, ...] = ()

    def per_sorted(self) -> float:
        return max((a.per_sorted for a in self.access), default=1.0)

    def per_random(self) -> float:
        return max((a.per_random for a in self.access), default=1.0)


@dataclass(frozen=True)
class Choice:
    method: str
    rule: str
    estimate: float

    def explain(self) -> str:
        return f"{self.method}: {self.rule}; about {self.estimate:,.0f} accesses"


Rule = Callable[[object, Facts], Choice | None]
REGISTERED: list[Rule] = []


def register(rule: Rule) -> Rule:
    REGISTERED.append(rule)
    return rule


def choose(q, facts: Facts) -> Choice:
    """q in normal form. Estimates are accesses under independence, weighted by what the sources charge: m N^((m-1)/m) k^(1/m) sorted ones for the general method, and m - 1 times as many random ones. A list without sorted or random access rules methods out."""
    for rule in REGISTERED:
        if found := rule(q, facts):
            return found
    own = literals(q)
    m, n, k = len(own), facts.n, facts.k
    scan = Choice("full_scan", "always right", m * n * facts.per_sorted())
    if any(not a.sorted for a in facts.access):
        driver = next((i for i, a in enumerate(facts.access) if a.sorted), None)
        if driver is None:
            raise ValueError("some list has to allow sorted access")
        return Choice("full_scan", "a list allows no sorted access, so its grades are looked up for all objects of another", n * (facts.per_sorted() + (m - 1) * facts.per_random()))
    if any(not a.random for a in facts.access) and not (isinstance(q, Or) and all(isinstance(p, Is | Not) for p in q.parts)):
        return Choice("full_scan", "a list allows no random access", scan.estimate)
    if isinstance(q, Scored) and q.score.name.startswith("constant"):
        return Choice("any_k", "the score is constant", k)
    if k >= n:
        return Choice("full_scan", "all objects are wanted", m * n)
    flat = isinstance(q, And | Or) and all(isinstance(p, Is | Not) for p in q.parts)
    if isinstance(q, Or) and flat:
        return Choice("union_of_tops", "a disjunction of atoms", m * k)
    if any(isinstance(x, Not) and x.of in own for x in own):
        return Choice("full_scan", "an atom and its negation both occur, where nothing is cheaper", m * n)
    score = tree_score(q) if isinstance(q, And | Or | Scored) else None
    if score and not score.monotone:
        return Choice("full_scan", "the score isn't monotone", m * n)
    depth = n ** ((m - 1) / m) * k ** (1 / m)
    general = m * depth * facts.per_sorted() + m * (m - 1) * depth * facts.per_random()
    if score and score.annihilates and facts.crisp_hits is not None and m * facts.crisp_hits < general:
        return Choice("crisp_first", "few objects meet the crisp part", m * facts.crisp_hits)
    if isinstance(q, And) and flat and m == 2 and facts.independent and facts.tops and min(facts.tops) < 1 and 2 * k / (1 - min(facts.tops)) < general / 2:
        return Choice("one_sided", "a list's best grade is below 1", 2 * k / (1 - min(facts.tops)))
    if general >= scan.estimate:
        return scan
    if isinstance(q, And) and flat:
        return Choice("pivot_list", "a conjunction of atoms under min", general)
    return Choice("match_depth", "the score is monotone", general)


def answer(q, db: ScoringDb, names: dict[str, str], k: int, crisp: tuple[str, ...] = (), independent: bool = True) -> tuple[TopK, Choice]:
    """Plan and run a query over the lists of db; names: grade column by atom. crisp: atoms with grades 0 and 1 only."""
    q = normal(q)
    own = literals(q)
    n = db.wide.count()
    lists = [topk.TableSource(db.wide, names[x.name if isinstance(x, Is) else x.of.name], isinstance(x, Is)) for x in own]
    crisp_own = [x.name for x in own if isinstance(x, Is) and x.name in crisp]
    hits = db.wide.where(" AND ".join(f"{names[c]} = 1" for c in crisp_own)).count() if crisp_own and isinstance(q, And) else None
    tops = tuple(s.top_grade() for s in lists) if isinstance(q, And) and len(own) == 2 else ()
    choice = choose(q, Facts(n, k, hits, tops, independent))
    score: Scoring = tree_score(q) if isinstance(q, And | Or | Scored) else tree_score(And(q))
    plain = all(isinstance(x, Is) for x in own)
    if choice.method == "any_k":
        return topk.any_k(db.wide, q.score.value([]), k), choice
    if choice.method == "union_of_tops":
        return topk.union_of_tops(lists, k, n), choice
    if choice.method == "crisp_first" and plain:
        own_db = ScoringDb(db.wide, tuple(names[x.name] for x in own))
        return topk.crisp_first(own_db, [names[c] for c in crisp_own], score, k, n=n), choice
    if choice.method == "one_sided":
        driver, probed = topk.choose_driver(*lists)
        return topk.one_sided(driver, probed, k, stop="frontier", n=n), choice
    if choice.method == "pivot_list":
        return topk.pivot_list(lists, k, n=n), choice
    if choice.method == "match_depth" or (choice.method == "crisp_first" and not plain):
        return topk.match_depth(lists, score, k, n=n), choice
    from pyspark.sql import functions as F

    wide = db.wide.select("obj_id", *((F.col(s.grade) if s.descending else 1 - F.col(s.grade)).alias(f"l{i}") for i, s in enumerate(lists)))
    return topk.full_scan(ScoringDb(wide, tuple(f"l{i}" for i in range(len(lists)))), score, k, n), choice
