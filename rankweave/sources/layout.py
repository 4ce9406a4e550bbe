"""The sorted layout: lists on disk so that sorted access reads a prefix and random access few files.

``ranked`` is partitioned by list and block, block b holding ranks 2^b to 2^(b+1) - 1, so a prefix opens about log2(depth) folders. ``keyed``
is sorted by obj_id within files, with bloom filters, for look-ups. ``covering`` has each list's rows with the
other grades beside, which turns look-ups into payload. ``sizes`` has the length of every list.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import ScoringDb
from ..operators.ranking import rank_lists


def blocked(ranked: DataFrame) -> DataFrame:
    return ranked.withColumn("block", F.floor(F.log2(F.col("rank").cast("double"))).cast("int"))


def write_layout(db: ScoringDb, path: str, covering: bool = False, file_rows: int = 4_000_000) -> None:
    """Sorts every list once. file_rows: rows of a file at most, so that deep blocks are many files."""
    ranked = rank_lists(db.long())
    rows = blocked(ranked).repartitionByRange("list_id", "rank").sortWithinPartitions("list_id", "rank")
    rows.write.option("maxRecordsPerFile", file_rows).partitionBy("list_id", "block").parquet(f"{path}/ranked")
    keyed = db.long().repartitionByRange("list_id", "obj_id").sortWithinPartitions("list_id", "obj_id")
    keyed.write.option("maxRecordsPerFile", file_rows).option("parquet.bloom.filter.enabled#obj_id", "true").partitionBy("list_id").parquet(f"{path}/keyed")
    db.long().groupBy("list_id").agg(F.count("*").alias("n")).write.parquet(f"{path}/sizes")
    if covering:
        wide = db.wide.withColumnsRenamed({g: f"p_{g}" for g in db.grades})
        whole = blocked(ranked).join(wide, "obj_id").repartitionByRange("list_id", "rank").sortWithinPartitions("list_id", "rank")
        whole.write.option("maxRecordsPerFile", file_rows).partitionBy("list_id", "block").parquet(f"{path}/covering")


def write_bucketed(db: ScoringDb, name: str, buckets: int) -> None:
    """The grades as a table bucketed and sorted by obj_id: joins of such tables need no exchange."""
    db.wide.write.bucketBy(buckets, "obj_id").sortBy("obj_id").saveAsTable(name)
