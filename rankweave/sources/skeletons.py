"""Lists in random order that need no storage: rank and object are a keyed permutation and its inverse, of any number of objects.

Sorted access computes the objects of a range of ranks, random access the rank of an object, so the methods run over 10^12
objects at the cost of what they access. The permutation is a four-round Feistel network on the next power of four, walked until it falls
below the number of objects. Also a data source: ``spark.read.format("graded_skeleton").option("n", ...).load()``.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

BATCH = 1 << 16
#: Constants of the 64-bit finaliser by which the rounds mix.
MIX = (0xBF58476D1CE4E5B9, 0x94D049BB133111EB)


def _half_bits(n: int) -> int:
    return max(1, -(-(n - 1).bit_length() // 2))


def _mix(x: np.ndarray, key: int) -> np.ndarray:
    with np.errstate(over="ignore"):
        x = (x + np.uint64(key % (1 << 64))) * np.uint64(MIX[0])
        x = (x ^ (x >> np.uint64(29))) * np.uint64(MIX[1])
        return x ^ (x >> np.uint64(32))


def permute(x: np.ndarray, n: int, seed: int, list_id: int, inverse: bool = False) -> np.ndarray:
    """Places 0..n-1 to objects 0..n-1, or back."""
    half = _half_bits(n)
    low, shift = np.uint64((1 << half) - 1), np.uint64(half)
    keys = [(seed * 1_000_003 + list_id * 8191 + r + 1) * MIX[0] for r in range(4)]
    out, todo = np.array(x, np.uint64), np.arange(len(x))
    while len(todo):
        v = out[todo]
        a, b = v >> shift, v & low
        for key in reversed(keys) if inverse else keys:
            a, b = (b ^ (_mix(a, key) & low), a) if inverse else (b, a ^ (_mix(b, key) & low))
        out[todo] = (a << shift) | b
        todo = todo[out[todo] >= n]
    return out.astype(np.int64)


def _grades(rank: np.ndarray, n: int, top: float) -> np.ndarray:
    """Distinct, falling evenly from ``top``."""
    return top * (1 - (rank - 0.5) / n)


@dataclass(frozen=True)
class SkeletonSource:
    """One list of a skeleton, behind both ways in."""

    spark: SparkSession
    n: int
    seed: int
    list_id: int
    top: float = 1.0

    def size(self) -> int:
        return self.n

    def top_grade(self) -> float:
        return float(_grades(np.array([1.0]), self.n, self.top)[0])

    def _mapped(self, rows: DataFrame, inverse: bool) -> DataFrame:
        n, seed, list_id, top = self.n, self.seed, self.list_id, self.top

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                x = batch.column(0).to_numpy()
                y = permute(x, n, seed, list_id, inverse)
                rank, obj = (y, x) if inverse else (x, y)
                yield pa.RecordBatch.from_arrays([pa.array(rank + 1, pa.int64()), pa.array(obj, pa.int64()), pa.array(_grades(rank + 1, n, top))], ["rank", "obj_id", "grade"])

        return rows.mapInArrow(run, "rank long, obj_id long, grade double")

    def prefix(self, depth: int) -> DataFrame:
        return self._mapped(self.spark.range(min(depth, self.n)), False)

    def probe(self, ids: DataFrame) -> DataFrame:
        return self._mapped(ids.select("obj_id"), True).select("obj_id", F.col("grade"))


@dataclass
class _Range(InputPartition):
    list_id: int
    first: int
    stop: int


class SkeletonReader(DataSourceReader):
    def __init__(self, options: dict[str, str]):
        self.n, self.m, self.seed = int(options["n"]), int(options.get("m", 2)), int(options.get("seed", 0))
        self.depth, self.parts = min(self.n, int(options.get("depth", self.n))), int(options.get("parts", 8))

    def partitions(self) -> list[InputPartition]:
        step = max(1, -(-self.depth // self.parts))
        return [_Range(i, a, min(self.depth, a + step)) for i in range(1, self.m + 1) for a in range(0, self.depth, step)]

    def read(self, partition: _Range) -> Iterator[pa.RecordBatch]:
        for at in range(partition.first, partition.stop, BATCH):
            place = np.arange(at, min(partition.stop, at + BATCH))
            obj = permute(place, self.n, self.seed, partition.list_id)
            cols = [pa.array(np.full(len(place), partition.list_id, np.int32)), pa.array(place + 1), pa.array(obj), pa.array(_grades(place + 1, self.n, 1.0))]
            yield pa.RecordBatch.from_arrays(cols, ["list_id", "rank", "obj_id", "grade"])


class SkeletonDataSource(DataSource):
    """Options: n, m, seed, depth (ranks of each list), parts (tasks a list)."""

    @classmethod
    def name(cls) -> str:
        return "graded_skeleton"

    def schema(self) -> str:
        return "list_id int, rank long, obj_id long, grade double"

    def reader(self, schema) -> SkeletonReader:
        return SkeletonReader(self.options)
