"""Graded sets and scoring databases as DataFrames, and the ledger of accesses."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import asdict, dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions.atoms import Atom

GRADED = "obj_id long, grade double"
RANKED = "list_id int, rank long, obj_id long, grade double"


@dataclass(frozen=True)
class GradedSet:
    """(obj_id, grade) rows; objects that aren't there grade 0."""

    rows: DataFrame

    @staticmethod
    def of(objects: DataFrame, key: str, atom: Atom) -> GradedSet:
        return GradedSet(objects.select(F.col(key).cast("long").alias("obj_id"), atom.grade.alias("grade")))

    @staticmethod
    def from_set(ids: DataFrame) -> GradedSet:
        """A plain set: its members grade 1."""
        return GradedSet(ids.select("obj_id", F.lit(1.0).alias("grade")))

    def cut(self, alpha: float) -> DataFrame:
        return self.rows.where(F.col("grade") >= alpha).select("obj_id")

    def support(self) -> DataFrame:
        return self.rows.where(F.col("grade") > 0).select("obj_id")

    def _both(self, other: GradedSet, pick) -> GradedSet:
        a, b = self.rows.withColumnRenamed("grade", "_a"), other.rows.withColumnRenamed("grade", "_b")
        grades = [F.coalesce(c, F.lit(0.0)) for c in ("_a", "_b")]
        return GradedSet(a.join(b, "obj_id", "full").select("obj_id", pick(*grades).alias("grade")))

    def union(self, other: GradedSet) -> GradedSet:
        return self._both(other, F.greatest)

    def intersect(self, other: GradedSet) -> GradedSet:
        return self._both(other, F.least)

    def complement(self, universe: DataFrame) -> GradedSet:
        return GradedSet(universe.select("obj_id").join(self.rows, "obj_id", "left").select("obj_id", (1 - F.coalesce("grade", F.lit(0.0))).alias("grade")))


@dataclass(frozen=True)
class ScoringDb:
    """One row for each object: obj_id and a grade column for each list."""

    wide: DataFrame
    grades: tuple[str, ...]

    @staticmethod
    def of(objects: DataFrame, key: str, atoms: Sequence[Atom]) -> ScoringDb:
        names = tuple(f"g{i}" for i in range(1, len(atoms) + 1))
        return ScoringDb(objects.select(F.col(key).cast("long").alias("obj_id"), *(a.grade.cast("double").alias(n) for a, n in zip(atoms, names, strict=True))), names)

    @property
    def m(self) -> int:
        return len(self.grades)

    def long(self) -> DataFrame:
        """(list_id, obj_id, grade), list_id from 1."""
        entries = F.array(*(F.struct(F.lit(i).alias("list_id"), F.col(g).alias("grade")) for i, g in enumerate(self.grades, 1)))
        return self.wide.select("obj_id", F.explode(entries).alias("e")).select("e.list_id", "obj_id", "e.grade")

    def checked(self) -> ScoringDb:
        """Fails, naming the fault, on null or repeated objects and on grades that are null, NaN or outside [0, 1]. One aggregate and one small shuffle of keys."""
        bad = [F.count_if(F.col(g).isNull() | F.isnan(g) | ~F.col(g).between(0, 1)).alias(g) for g in self.grades]
        row = self.wide.agg(F.count_if(F.col("obj_id").isNull()).alias("null_ids"), F.count("obj_id").alias("n"), F.count_distinct("obj_id").alias("distinct"), *bad).first()
        if row["null_ids"] or row["n"] != row["distinct"]:
            raise ValueError("objects need an obj_id each, and only once")
        if wrong := [g for g in self.grades if row[g]]:
            raise ValueError(f"{', '.join(wrong)}: grades have to be in [0, 1]")
        return self

    def completed(self, universe: DataFrame, missing: str = "zero") -> ScoringDb:
        """Every list has to grade every object: ``zero`` fills in 0, ``inner`` leaves objects out that some list lacks, ``error`` fails on them."""
        joined = universe.select("obj_id").join(self.wide, "obj_id", "left")
        if missing == "inner":
            return ScoringDb(joined.dropna(subset=list(self.grades)), self.grades)
        if missing == "error" and joined.where(" OR ".join(f"{g} IS NULL" for g in self.grades)).limit(1).count():
            raise ValueError("some list doesn't grade every object")
        return ScoringDb(joined.fillna(0.0, subset=list(self.grades)), self.grades)


@dataclass
class Ledger:
    """What a run cost: objects delivered by sorted access and looked up by random access, apart from what Spark read."""

    algo: str
    n: int
    m: int
    k: int
    t: int = 0
    seen: int = 0
    matches: int = 0
    candidates: int = 0
    sorted_cost: int = 0
    random_cost: int = 0
    rounds: int = 0
    fetched: int = 0
    notes: list[str] = field(default_factory=list)

    @property
    def total_cost(self) -> int:
        return self.sorted_cost + self.random_cost

    def weighted(self, per_sorted: float, per_random: float) -> float:
        return per_sorted * self.sorted_cost + per_random * self.random_cost

    @property
    def normalised(self) -> float:
        """Cost over N^((m-1)/m) k^(1/m)."""
        return self.total_cost / (self.n ** ((self.m - 1) / self.m) * self.k ** (1 / self.m))

    @property
    def gain(self) -> float:
        """The naive m N over this cost."""
        return self.m * self.n / self.total_cost if self.total_cost else float("inf")

    def row(self, spark: SparkSession, workload: str) -> DataFrame:
        x = asdict(self) | {"workload": workload, "total_cost": self.total_cost}
        names = ["workload", "algo", "n", "m", "k", "t", "seen", "matches", "candidates", "sorted_cost", "random_cost", "total_cost"]
        kinds = ", ".join(f"{c} {'string' if c in ('workload', 'algo') else 'long'}" for c in names)
        return spark.createDataFrame([tuple(x[c] for c in names)], kinds)


@dataclass
class TopK:
    """answer: (obj_id, grade, pos), best first, ties by obj_id."""

    answer: DataFrame
    ledger: Ledger
