"""The same in SQL: scoring functions by name, and table functions over lists."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

#: Two-place scoring functions as SQL over a and b; three places and more by nesting, except for means.
BODIES = {
    "graded_and": "least(a, b)",
    "graded_or": "greatest(a, b)",
    "graded_product": "a * b",
    "graded_bounded": "greatest(0D, a + b - 1)",
    "graded_hamacher": "coalesce(try_divide(a * b, a + b - a * b), 0D)",
    "graded_einstein": "a * b / (2 - (a + b - a * b))",
    "graded_mean": "(a + b) / 2",
}


@udtf(returnType="depth int, shown int, matches int")
class MatchTrace:
    """match_trace(a, b): from two arrays of object ids in order, what lockstep reading has shown at each depth, and in both. For looking at small lists."""

    def eval(self, a: list[int], b: list[int]) -> Iterator[tuple[int, int, int]]:
        x, y = set(), set()
        for depth, (i, j) in enumerate(zip(a, b, strict=False), 1):
            x.add(i)
            y.add(j)
            yield depth, len(x | y), len(x & y)


def register(spark: SparkSession) -> None:
    """For this session; Catalyst inlines the scalar functions."""
    for name, body in BODIES.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}(a DOUBLE, b DOUBLE) RETURNS DOUBLE RETURN {body}")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION graded_not(a DOUBLE) RETURNS DOUBLE RETURN 1 - a")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION graded_near(x DOUBLE, target DOUBLE, scale DOUBLE) RETURNS DOUBLE RETURN coalesce(greatest(0D, 1 - abs(x - target) / scale), 0D)")
    spark.udtf.register("match_trace", MatchTrace)
