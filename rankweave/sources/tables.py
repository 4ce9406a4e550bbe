"""The given tables, lists in common formats, and sinks for answers."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from ..model import GRADED


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_list(spark: SparkSession, path: str, kind: str = "parquet", schema: str = GRADED, **options: str) -> DataFrame:
    """(obj_id, grade) from parquet, orc, csv or json, by a given schema: nothing is inferred."""
    if kind not in ("parquet", "orc", "csv", "json"):
        raise ValueError("kind is parquet, orc, csv or json")
    return spark.read.schema(schema).options(**options).format(kind).load(path)


def jdbc_list(spark: SparkSession, url: str, query_table: str, key: str, low: int, high: int, parts: int, **properties: str) -> DataFrame:
    """A list kept by another database, read in ``parts`` ranges of its key; filters, limits and top-n reach that database."""
    return spark.read.jdbc(url, query_table, column=key, lowerBound=low, upperBound=high, numPartitions=parts, properties=properties)


def write_answer(answer: DataFrame, path: str, kind: str = "parquet", mode: str = "errorifexists") -> None:
    answer.write.mode(mode).format(kind).save(path)


def answer_sink(path: str) -> Callable[[DataFrame, int], None]:
    """For foreachBatch: every batch has a folder of its own, which a repeated batch overwrites, so that answers come once."""

    def write(batch: DataFrame, epoch: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/epoch={epoch}")

    return write
