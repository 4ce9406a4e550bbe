"""Ranks of every list: from 1, best first, ties by id or by a seeded hash."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def by_id() -> Column:
    return F.col("obj_id")


def by_hash(seed: int) -> Column:
    """Another order of equal grades for every seed."""
    return F.xxhash64("obj_id", F.lit(seed))


def rank_lists(long: DataFrame, tie: Column | None = None, mode: str = "range") -> DataFrame:
    """(list_id, rank, obj_id, grade) from (list_id, obj_id, grade).

    ``range`` sorts all lists at once by range partitions and adds what earlier partitions count, so that
    one long list spreads over the cluster; ``window`` gives each list to one task and suits short lists.
    """
    tie = by_id() if tie is None else tie
    order = [F.desc("grade"), tie, F.col("obj_id")]
    if mode == "window":
        return long.select("list_id", F.row_number().over(Window.partitionBy("list_id").orderBy(*order)).cast("long").alias("rank"), "obj_id", "grade")
    if mode != "range":
        raise ValueError("mode is range or window")
    keyed = long.withColumn("_tie", tie)
    return summed(keyed, ["list_id"], [F.desc("grade"), F.col("_tie"), F.col("obj_id")], F.lit(1), "rank").select("list_id", "rank", "obj_id", "grade")


def shared_path(spark: SparkSession, what: str) -> str:
    """A new path in the folder that driver and executors share; a local one only where the session names none and has no other machine."""
    sc = spark.sparkContext
    folder = sc.getConf().get("spark.checkpoint.dir") or sc.getCheckpointDir()
    if not folder:
        if not sc.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir has to name a folder that driver and executors share")
        folder = tempfile.mkdtemp(prefix="rankweave-")
        sc.setCheckpointDir(folder)
    return f"{folder.rstrip('/')}/{what}-{uuid.uuid4().hex}"


def fixed(df: DataFrame) -> DataFrame:
    """The same rows in the same tasks whenever they are read: range partitions are cut by samples, which a lost executor would draw anew."""
    if not df.sparkSession.sparkContext.getCheckpointDir():
        df.sparkSession.sparkContext.setCheckpointDir(shared_path(df.sparkSession, "checkpoints"))
    return df.checkpoint()


def summed(df: DataFrame, group: list[str], order: list[Column], value: Column, name: str) -> DataFrame:
    """The rows with the running sum of value over the order, within each group, as column ``name``. Sorted by range over the cluster: each task sums its own, and adds what earlier tasks sum up to."""
    dealt = fixed(df.withColumn("_v", value).repartitionByRange(*group, *order).withColumn("_task", F.spark_partition_id()))
    totals = dealt.groupBy(*group, "_task").agg(F.sum("_v").alias("_n"))
    before = totals.select(*group, "_task", (F.sum("_n").over(Window.partitionBy(*group).orderBy("_task")) - F.col("_n")).alias("_before"))
    local = F.sum("_v").over(Window.partitionBy(*group, "_task").orderBy(*order).rowsBetween(Window.unboundedPreceding, Window.currentRow))
    return dealt.withColumn("_local", local).join(F.broadcast(before), [*group, "_task"]).withColumn(name, F.col("_local") + F.col("_before")).drop("_v", "_local", "_before", "_task")


def tie_report(long: DataFrame) -> DataFrame:
    """How wide ties are: for each list the number of different grades and the most objects that share one."""
    return long.groupBy("list_id", "grade").agg(F.count("*").alias("n")).groupBy("list_id").agg(F.count("*").alias("levels"), F.max("n").alias("widest"))
