"""The top-k methods. Each returns the exact k best objects with grades, and a ledger of accesses.

Reading lists in lockstep until k objects have shown up in all of them is an order statistic: an object has shown up everywhere once the depth reaches
its worst rank, so the stopping depth is the k-th smallest worst rank. It comes out of any deep enough prefixes with one
aggregate, and prefixes are doubled until they are deep enough.
"""

from __future__ import annotations

import math
from collections.abc import Sequence
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.storagelevel import StorageLevel

from ..functions.scoring import MIN, Scoring
from ..model import Ledger, ScoringDb, TopK
from .access import DEEP, GradedSource, TableSource, small
from .ranking import summed


def best(scored: DataFrame, k: int) -> DataFrame:
    """(obj_id, grade, pos) of the k best (obj_id, grade); only k rows meet in one task, and beyond DEEP not even those."""
    if k > DEEP:
        ranked = summed(scored.select(F.lit(1).alias("list_id"), "obj_id", "grade"), ["list_id"], [F.desc("grade"), F.col("obj_id")], F.lit(1), "pos")
        return ranked.where(F.col("pos") <= k).select("obj_id", "grade", F.col("pos").cast("int").alias("pos"))
    top = scored.select("obj_id", "grade").orderBy(F.desc("grade"), "obj_id").limit(k)
    return top.withColumn("pos", F.row_number().over(Window.orderBy(F.desc("grade"), "obj_id")))


#: Rows of an answer that the driver may hold.
HELD = 10_000


def held(answer: DataFrame, k: int, *kept: DataFrame) -> DataFrame:
    """The answer, on its own if it is short, so that what it was made from can go."""
    if k > HELD:
        return answer
    answer = answer.sparkSession.createDataFrame(answer.collect(), answer.schema)
    for df in kept:
        df.unpersist()
    return answer


def sources(db: ScoringDb, tie: Column | None = None) -> list[TableSource]:
    return [TableSource(db.wide, g, True, tie) for g in db.grades]


def _enough(n: int, k: int) -> None:
    if k < 1:
        raise ValueError("k has to be at least 1")
    if n < k:
        raise ValueError(f"there are {n} objects, fewer than k = {k}")


def full_scan(db: ScoringDb, t: Scoring, k: int, n: int | None = None) -> TopK:
    """The baseline: every grade of every object; any scoring function."""
    n = db.wide.count() if n is None else n
    _enough(n, k)
    scored = db.wide.select("obj_id", t.column([F.col(g) for g in db.grades]).alias("grade"))
    return TopK(best(scored, k), Ledger("full_scan", n, db.m, k, n, n, n, n, db.m * n, 0))


def first_depth(n: int, m: int, k: int, doubt: float = 1e-3) -> int:
    """Depth that independent lists will hardly need to exceed; too small a guess only costs another round."""
    wanted = max(2 * k, 10 * math.log(1 / doubt))
    return min(n, max(k, math.ceil(n ** ((m - 1) / m) * wanted ** (1 / m))))


def _gathered(lists: Sequence[GradedSource], depth: int) -> DataFrame:
    """One row for each object in some prefix: rank r<i> and grade g<i> in every list where it shows, nulls elsewhere."""
    shown = reduce(DataFrame.unionByName, [s.prefix(depth).withColumn("i", F.lit(i)) for i, s in enumerate(lists)])
    cells = [f(F.when(F.col("i") == i, F.col(c))).alias(f"{a}{i}") for i in range(len(lists)) for a, c, f in (("r", "rank", F.max), ("g", "grade", F.max))]
    return shown.groupBy("obj_id").agg(*cells)


def _worst(m: int) -> Column:
    """The worst rank, null unless the object shows in every list."""
    ranks = [F.col(f"r{i}") for i in range(m)]
    return F.when(reduce(Column.__and__, [r.isNotNull() for r in ranks]), ranks[0] if m == 1 else F.greatest(*ranks))


def _turn(m: int) -> Column:
    """The turn, of lists read in turns, at which the object has shown in every list."""
    turns = [m * (F.col(f"r{i}") - 1) + i + 1 for i in range(m)]
    return F.when(_worst(m).isNotNull(), turns[0] if m == 1 else F.greatest(*turns))


@dataclass
class _Reach:
    """Prefixes that are deep enough: what they show, and how deep each list has to be read."""

    shown: DataFrame
    depths: list[int]
    t: int
    fetched: int
    rounds: int
    sorted_cost: int


def _reach(lists: Sequence[GradedSource], n: int, k: int, trim: str, batch: int, depth: int | None = None) -> _Reach:
    m, rounds = len(lists), 0
    depth = min(n, max(k, depth or first_depth(n, m, k)))
    while True:
        rounds += 1
        shown = _gathered(lists, depth).persist(StorageLevel.MEMORY_AND_DISK)
        stop = (_turn(m) if trim == "round_robin" else _worst(m)).alias("stop")
        nearest = shown.select(stop, *(f"r{i}" for i in range(m)), "obj_id").where("stop IS NOT NULL").orderBy("stop", "obj_id").limit(k)
        row = nearest.agg(F.count("*").alias("n"), F.max("stop").alias("stop"), *(F.max(f"r{i}").alias(f"t{i}") for i in range(m))).first()
        if row["n"] >= k:
            break
        shown.unpersist()
        if depth >= n:
            raise ValueError("the lists don't grade the same objects")
        depth = min(n, 2 * depth)
    if trim == "round_robin":
        depths = [max(0, (row["stop"] - i - 1) // m + 1) for i in range(m)]
        return _Reach(shown, depths, max(depths), depth, rounds, row["stop"])
    t = min(n, -(-row["stop"] // batch) * batch)
    if t > depth:  # a batch may end below what has been fetched
        shown.unpersist()
        return _reach(lists, n, k, trim, batch, t)
    depths = [row[f"t{i}"] for i in range(m)] if trim == "per_list" else [t] * m
    return _Reach(shown, depths, t, depth, rounds, m * t)


def _seen_in(depths: list[int]) -> list[Column]:
    return [F.coalesce(F.col(f"r{i}") <= d, F.lit(False)) for i, d in enumerate(depths)]


def _completed(rows: DataFrame, lists: Sequence[GradedSource], n: int) -> DataFrame:
    """The same rows with no grade missing: only objects that lack one are looked up, lists of one table in one join."""
    m = len(lists)
    lacking = reduce(Column.__or__, [F.col(f"g{i}").isNull() for i in range(m)])
    whole, part = rows.where(~lacking), small(rows.where(lacking), n)
    if all(isinstance(s, TableSource) and s.wide is lists[0].wide for s in lists):
        table = lists[0].wide.select("obj_id", *((F.col(s.grade) if s.descending else 1 - F.col(s.grade)).alias(f"p{i}") for i, s in enumerate(lists)))
        found = table.join(part, "obj_id").select("obj_id", *(F.col(f"p{i}").alias(f"g{i}") for i in range(m)))
    else:
        found = part
        for i, s in enumerate(lists):
            looked = s.probe(part.where(F.col(f"g{i}").isNull()).select("obj_id")).withColumnRenamed("grade", f"p{i}")
            found = found.join(looked, "obj_id", "left").withColumn(f"g{i}", F.coalesce(f"g{i}", f"p{i}")).drop(f"p{i}")
    keep = ["obj_id", *(f"g{i}" for i in range(m))]
    return whole.select(*keep).unionByName(found.select(*keep))


def _tallied(shown: DataFrame, depths: list[int]) -> tuple[Column, dict[str, int]]:
    known = _seen_in(depths)
    seen = reduce(Column.__or__, known)
    row = shown.agg(
        F.count_if(seen).alias("seen"),
        F.count_if(reduce(Column.__and__, known)).alias("matches"),
        reduce(Column.__add__, [F.count_if(seen & ~x) for x in known]).alias("lookups"),
    ).first()
    return seen, row.asDict()


def match_depth(lists: Sequence[GradedSource], t: Scoring, k: int, *, trim: str = "none", batch: int = 1, unsafe: bool = False, n: int | None = None, returned: DataFrame | None = None) -> TopK:
    """For monotone scoring: read until k objects show in every list, look up the missing grades of all objects seen, keep the k best.

    trim: ``per_list`` cuts every list back to the least depth that still holds k chosen matches, so fewer look-ups; ``round_robin`` stops within a round. batch: sorted access comes in batches.
    returned: objects of earlier pages, which don't come again; k then counts theirs too. unsafe: allow functions that aren't monotone, whose answer may be wrong.
    """
    if not t.monotone and not unsafe:
        raise ValueError(f"{t.name} isn't monotone, so the answer could be wrong")
    if trim not in ("none", "per_list", "round_robin"):
        raise ValueError("trim is none, per_list or round_robin")
    n = lists[0].size() if n is None else n
    _enough(n, k)
    reach = _reach(lists, n, k, trim, batch)
    seen, row = _tallied(reach.shown, reach.depths)
    rows = _completed(reach.shown.where(seen), lists, row["seen"])
    scored = rows.select("obj_id", t.column([F.col(f"g{i}") for i in range(len(lists))]).alias("grade"))
    wanted = k
    if returned is not None:
        scored, wanted = scored.join(returned.select("obj_id"), "obj_id", "left_anti"), k - returned.count()
    algo = "match_depth" + {"none": "", "per_list": "_trim", "round_robin": "_round_robin"}[trim] + (f"_batch{batch}" if batch > 1 else "")
    return TopK(held(best(scored, wanted), k, reach.shown), Ledger(algo, n, len(lists), k, reach.t, row["seen"], row["matches"], row["seen"], reach.sorted_cost, row["lookups"], reach.rounds, reach.fetched))


def pivot_list(lists: Sequence[GradedSource], k: int, *, reuse_known: bool = True, n: int | None = None) -> TopK:
    """For min. Of the matches take the worst; only what its worst list showed with at least that grade can be among the k best.

    reuse_known: grades that sorted access has delivered aren't looked up again; else every candidate is looked up in every other list.
    """
    n = lists[0].size() if n is None else n
    m = len(lists)
    _enough(n, k)
    reach = _reach(lists, n, k, "none", 1)
    grades = [F.col(f"g{i}") for i in range(m)]
    matched = reach.shown.where(_worst(m) <= reach.t)
    worst = matched.select(MIN.column(grades).alias("q"), "obj_id", *grades).orderBy("q", "obj_id").first()
    at = next(i for i in range(m) if worst[f"g{i}"] == worst["q"])
    chosen = (F.col(f"r{at}") <= reach.t) & (F.col(f"g{at}") >= worst["q"])
    known = _seen_in(reach.depths)
    _, row = _tallied(reach.shown, reach.depths)
    counted = reach.shown.where(chosen).agg(F.count("*").alias("n"), reduce(Column.__add__, [F.count_if(~x) for x in known]).alias("lookups")).first()
    rows = _completed(reach.shown.where(chosen), lists, counted["n"])
    lookups = counted["lookups"] if reuse_known else (m - 1) * counted["n"]
    ledger = Ledger("pivot_list", n, m, k, reach.t, row["seen"], row["matches"], counted["n"], reach.sorted_cost, lookups, reach.rounds, reach.fetched)
    return TopK(held(best(rows.select("obj_id", MIN.column(grades).alias("grade")), k), k, reach.shown), ledger)


def union_of_tops(lists: Sequence[GradedSource], k: int, n: int | None = None) -> TopK:
    """For max: the k best of every list, each with the best grade seen there. m k accesses, whatever the number of objects."""
    n = lists[0].size() if n is None else n
    _enough(n, k)
    shown = reduce(DataFrame.unionByName, [s.prefix(k) for s in lists])
    scored = shown.groupBy("obj_id").agg(F.max("grade").alias("grade"))
    seen = scored.count()
    return TopK(best(scored, k), Ledger("union_of_tops", n, len(lists), k, k, seen, 0, seen, len(lists) * k, 0))


def any_k(universe: DataFrame, c: float, k: int) -> TopK:
    """For constant scoring: any k objects will do; those with the least ids come."""
    n = universe.count()
    _enough(n, k)
    return TopK(best(universe.select("obj_id", F.lit(float(c)).alias("grade")), k), Ledger("any_k", n, 0, k, sorted_cost=k))


def crisp_first(db: ScoringDb, crisp: Sequence[str], t: Scoring, k: int, *, fill: bool = True, charge_end: bool = False, n: int | None = None) -> TopK:
    """Objects that meet all crisp conditions, then look-ups of their other grades. t has to give 0 as soon as a grade is 0.

    fill: if fewer than k objects meet the conditions, others follow with grade 0. charge_end: seeing that no more meet them costs an access.
    """
    if not t.annihilates:
        raise ValueError(f"{t.name} can be above 0 though a condition isn't met")
    n = db.wide.count() if n is None else n
    _enough(n, k)
    meets = reduce(Column.__and__, [F.col(c) == 1 for c in crisp])
    hits = db.wide.where(meets)
    size = hits.count()
    scored = hits.select("obj_id", t.column([F.col(g) for g in db.grades]).alias("grade"))
    answer = best(scored, k)
    if size < k and fill:
        rest = db.wide.where(~meets).select("obj_id", F.lit(0.0).alias("grade")).orderBy("obj_id").limit(k - size)
        answer = best(scored.unionByName(rest), k)
    others = db.m - len(crisp)
    return TopK(answer, Ledger("crisp_first", n, db.m, k, size, size, size, size, size * len(crisp) + charge_end, size * others))


def one_sided(driver: GradedSource, probed: GradedSource, k: int = 1, *, stop: str = "count", n: int | None = None) -> TopK:
    """For min over two lists: walk the driver, look every object up in the other list, stop once nothing further down can do better.

    stop ``count``: k walked objects had a probed grade of at least their driver grade. ``frontier``: k walked objects score at least the
    driver's current grade, which is never later.
    """
    n = driver.size() if n is None else n
    _enough(n, k)
    top = driver.prefix(1).first()["grade"]
    depth = n if top >= 1 else min(n, max(k, math.ceil(2 * k / (1 - top))))
    rounds = 0
    while True:
        rounds += 1
        walked = driver.prefix(depth).withColumnRenamed("grade", "g2")
        looked = probed.probe(small(walked, depth)).withColumnRenamed("grade", "g1")
        pairs = looked.join(small(walked, depth, 24), "obj_id").select("rank", "obj_id", F.least("g1", "g2").alias("grade"), "g1", "g2").persist(StorageLevel.MEMORY_AND_DISK)
        if stop == "count":
            ends = pairs.where("g1 >= g2").select(F.col("rank").alias("end"))
        elif stop == "frontier":
            marks = pairs.select("rank", F.col("g2").alias("v"), F.lit(1).alias("own")).unionByName(pairs.select("rank", F.col("grade").alias("v"), F.lit(0).alias("own")))
            order = [F.desc("v"), F.col("own")]
            if depth > DEEP:
                counted = summed(marks.withColumn("list_id", F.lit(1)), ["list_id"], order, F.col("own"), "above")
            else:
                counted = marks.withColumn("above", F.sum("own").over(Window.orderBy(*order).rowsBetween(Window.unboundedPreceding, Window.currentRow)))
            ends = counted.where("own = 0").select(F.greatest(F.col("rank"), F.col("above") + 1).alias("end")).where(F.col("end") <= depth)
        else:
            raise ValueError("stop is count or frontier")
        row = ends.orderBy("end").limit(k).agg(F.count("*").alias("n"), F.max("end").alias("end")).first()
        if row["n"] >= k or depth >= n:
            break
        pairs.unpersist()
        depth = min(n, 2 * depth)
    s = row["end"] if row["n"] >= k else n
    return TopK(held(best(pairs.where(F.col("rank") <= s), k), k, pairs), Ledger(f"one_sided_{stop}", n, 2, k, s, s, row["n"], s, s, s, rounds, depth))


def choose_driver(a: TableSource, b: TableSource) -> tuple[TableSource, TableSource]:
    """(driver, probed): the list whose best grade is lower ends the walk sooner. Two accesses."""
    return (a, b) if a.top_grade() < b.top_grade() else (b, a)


def contradiction(db: ScoringDb, k: int, seek: bool = False) -> TopK:
    """A and not A under min: best where the grade is nearest 1/2. No method with sorted and random access alone can avoid reading most of the list; ``seek`` uses the raw column instead."""
    g = F.col(db.grades[0])
    if seek:
        near = db.wide.select("obj_id", g.alias("g")).orderBy(F.abs(g - 0.5), "obj_id").limit(2 * k)
        return TopK(best(near.select("obj_id", F.least(F.col("g"), 1 - F.col("g")).alias("grade")), k), Ledger("contradiction_seek", 0, 1, k))
    n = db.wide.count()
    _enough(n, k)
    return TopK(best(db.wide.select("obj_id", F.least(g, 1 - g).alias("grade")), k), Ledger("contradiction", n, 2, k, n, n, n, n, 2 * n, 0))


@dataclass
class TopKSession:
    """Pages of k: the next ones go on from the depth reached, and objects returned don't come again."""

    lists: Sequence[GradedSource]
    t: Scoring
    k: int
    n: int | None = None
    pages: list[DataFrame] = field(default_factory=list)
    ledgers: list[Ledger] = field(default_factory=list)

    def next(self) -> TopK:
        returned = reduce(DataFrame.unionByName, [p.select("obj_id") for p in self.pages]) if self.pages else None
        page = match_depth(self.lists, self.t, self.k * (len(self.pages) + 1), n=self.n, returned=returned)
        self.pages.append(page.answer.persist(StorageLevel.MEMORY_AND_DISK))
        self.ledgers.append(page.ledger)
        return TopK(self.pages[-1], page.ledger)

    def increments(self) -> list[int]:
        """Accesses that each page added."""
        totals = [0, *(x.total_cost for x in self.ledgers)]
        return [b - a for a, b in zip(totals, totals[1:], strict=False)]
