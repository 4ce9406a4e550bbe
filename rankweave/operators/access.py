"""Sorted and random access to one list, and cursors that pause and resume."""

from __future__ import annotations

import math
from dataclasses import dataclass
from typing import Protocol

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .ranking import summed

#: Bytes of looked-up ids up to which they are broadcast; a join by shuffle takes more.
BROADCAST_BYTES = 64 << 20


#: Depth up to which a prefix meets in one task.
DEEP = 100_000


def small(df: DataFrame, rows: int, width: int = 16) -> DataFrame:
    """With a broadcast hint if ``rows`` rows, which the caller has counted, are few enough."""
    return F.broadcast(df) if rows * width <= BROADCAST_BYTES else df


@dataclass(frozen=True)
class Access:
    """What a source allows and what an access to it costs, for the planner."""

    sorted: bool = True
    random: bool = True
    per_sorted: float = 1.0
    per_random: float = 1.0


class GradedSource(Protocol):
    """A list of graded objects behind its two ways in."""

    def size(self) -> int: ...

    def prefix(self, depth: int) -> DataFrame:
        """(rank, obj_id, grade) of the first ``depth`` objects; ties by obj_id."""

    def probe(self, ids: DataFrame) -> DataFrame:
        """(obj_id, grade) of the given objects."""


@dataclass(frozen=True)
class TableSource:
    """A list that is a column of a table: a prefix is one scan that keeps the best rows of each task, without a full sort; one deeper than DEEP is a sort by range, so that no task holds it whole."""

    wide: DataFrame
    grade: str
    descending: bool = True
    tie: Column | None = None

    def _order(self) -> list[Column]:
        return [F.desc(self.grade) if self.descending else F.asc(self.grade), self.tie if self.tie is not None else F.col("obj_id"), F.col("obj_id")]

    def size(self) -> int:
        return self.wide.count()

    def top_grade(self) -> float:
        return self.prefix(1).first()["grade"]

    def prefix(self, depth: int) -> DataFrame:
        if depth > DEEP:
            tie = self.tie if self.tie is not None else F.col("obj_id")
            own = self.wide.select(F.lit(1).alias("list_id"), "obj_id", (F.col(self.grade) if self.descending else 1 - F.col(self.grade)).alias("grade"), F.col(self.grade).alias("_raw"), tie.alias("_tie"))
            raw = F.desc("_raw") if self.descending else F.asc("_raw")
            return summed(own, ["list_id"], [raw, F.col("_tie"), F.col("obj_id")], F.lit(1), "rank").where(F.col("rank") <= depth).select("rank", "obj_id", "grade")
        best = self.wide.orderBy(*self._order()).limit(depth)
        grade = F.col(self.grade) if self.descending else 1 - F.col(self.grade)
        return best.select(F.row_number().over(Window.orderBy(*self._order())).cast("long").alias("rank"), "obj_id", grade.alias("grade"))

    def probe(self, ids: DataFrame) -> DataFrame:
        grade = F.col(self.grade) if self.descending else 1 - F.col(self.grade)
        return self.wide.select("obj_id", grade.alias("grade")).join(ids.select("obj_id"), "obj_id", "left_semi")

    def reversed(self) -> TableSource:
        """The negated list: grades 1 - g, read from the other end."""
        return TableSource(self.wide, self.grade, not self.descending, self.tie)


@dataclass(frozen=True)
class StoredSource:
    """A list in the sorted layout of sources/layout.py: a prefix opens only the blocks that hold it."""

    spark: SparkSession
    path: str
    list_id: int

    def _rows(self) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/ranked").where(F.col("list_id") == self.list_id)

    def size(self) -> int:
        return self.spark.read.parquet(f"{self.path}/sizes").where(F.col("list_id") == self.list_id).first()["n"]

    def top_grade(self) -> float:
        return self.prefix(1).first()["grade"]

    def prefix(self, depth: int) -> DataFrame:
        return self._rows().where((F.col("block") <= int(math.log2(max(1, depth)))) & (F.col("rank") <= depth)).select("rank", "obj_id", "grade")

    def probe(self, ids: DataFrame) -> DataFrame:
        keyed = self.spark.read.parquet(f"{self.path}/keyed").where(F.col("list_id") == self.list_id)
        return keyed.select("obj_id", "grade").join(ids.select("obj_id"), "obj_id", "left_semi")


@dataclass
class SortedCursor:
    """Sorted access in batches. Its state is one number, so that it can go on in another session."""

    source: GradedSource
    depth: int = 0

    def next(self, n: int) -> DataFrame:
        rows = self.source.prefix(self.depth + n).where(F.col("rank") > self.depth)
        self.depth += n
        return rows

    def state(self) -> int:
        return self.depth

    @staticmethod
    def resume(source: GradedSource, state: int) -> SortedCursor:
        return SortedCursor(source, state)
