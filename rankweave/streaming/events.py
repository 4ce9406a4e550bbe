"""Streams of events to grades: windows, sessions, de-duplication, and tables of grades that every batch updates."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators.ranking import shared_path

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def read_events(spark: SparkSession, sf_dir: str, files_per_trigger: int = 1000) -> DataFrame:
    """The events table as a stream of its files."""
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger).option("pathGlobFilter", "*.parquet").parquet(f"{sf_dir}/events.parquet*")


def windowed_activity(events: DataFrame, length: str = "1 hour", slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """(start, user_id, clicks, purchases, peak) by tumbling or sliding window; events later than the watermark are dropped."""
    frame = F.window("ts", length, slide) if slide else F.window("ts", length)
    rows = events.withWatermark("ts", late).groupBy(frame.alias("w"), "user_id").agg(F.count_if(F.col("event_type") == "click").alias("clicks"), F.count_if(F.col("event_type") == "purchase").alias("purchases"), F.max("value").alias("peak"))
    return rows.select(F.col("w.start").alias("start"), "user_id", "clicks", "purchases", "peak")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    """(user_id, start, n): a session ends after a gap without events."""
    rows = events.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n"))
    return rows.select("user_id", F.col("w.start").alias("start"), "n")


def once(events: DataFrame, late: str | None = "1 hour") -> DataFrame:
    """Each event_id once, within the watermark, later events dropped; without one (None) each ever, with state that grows."""
    if late is None:
        return events.dropDuplicates(["event_id"])
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def late_rows(events: DataFrame, late_s: int = 3600) -> DataFrame:
    """(user_id, total, behind) for a batch of events that arrived in the order of event_id: how many of a user's lie more than ``late_s`` seconds behind the newest before them, which a watermark of that length would drop."""
    arrived = events.select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))
    newest = F.max("us").over(Window.partitionBy("user_id").orderBy("event_id").rowsBetween(Window.unboundedPreceding, -1))
    return arrived.withColumn("newest", newest).groupBy("user_id").agg(F.count("*").alias("total"), F.count_if(F.col("us") < F.col("newest") - late_s * 1_000_000).alias("behind"))


def best_of_windows(windows: DataFrame, k: int) -> DataFrame:
    """The k users with most clicks in every window, as pos: over what windowed_activity has given, in a batch of foreachBatch or at a stream's end."""
    order = Window.partitionBy("start").orderBy(F.desc("clicks"), F.desc("peak"), "user_id")
    return windows.withColumn("pos", F.row_number().over(order)).where(F.col("pos") <= k)


def with_customers(events: DataFrame, customers: DataFrame) -> DataFrame:
    """Stream-static join: every event with its customer's nation, unknown users with null."""
    own = customers.select(F.col("c_custkey").alias("user_id"), "c_nationkey")
    return events.join(own, "user_id", "left")


def clicks_before_purchases(events: DataFrame, within: str = "1 hour", late: str = "2 hours") -> DataFrame:
    """Join of two streams: purchases and the same user's clicks at most ``within`` before."""
    clicks = events.where("event_type = 'click'").withWatermark("ts", late).select(F.col("user_id").alias("c_user"), F.col("ts").alias("c_ts"), F.col("event_id").alias("click_id"))
    bought = events.where("event_type = 'purchase'").withWatermark("ts", late).select("user_id", "ts", F.col("event_id").alias("purchase_id"))
    return bought.join(clicks, F.expr(f"c_user = user_id AND c_ts BETWEEN ts - INTERVAL {within} AND ts")).select("user_id", "purchase_id", "click_id")


def max_keeper(path: str, list_id: int) -> Callable[[DataFrame, int], None]:
    """For foreachBatch over (obj_id, grade): the best grade of each object so far, as a new version of the table for each batch.

    Grades that only rise can be kept this way for max from prefixes alone; min needs each object's whole vector, so all objects stay here.
    A repeated batch writes the same version again.
    """

    def keep(batch: DataFrame, epoch: int) -> None:
        spark = batch.sparkSession
        rows = batch.select("obj_id", "grade")
        if epoch:
            rows = rows.unionByName(spark.read.parquet(f"{path}/version={epoch - 1}").where(F.col("list_id") == list_id).select("obj_id", "grade"))
        rows.groupBy("obj_id").agg(F.max("grade").alias("grade")).withColumn("list_id", F.lit(list_id)).write.mode("overwrite").parquet(f"{path}/version={epoch}")

    return keep


def run_to_end(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """All that is there now. Appended rows go to a table in the shared folder; complete results, which are rewritten as a whole, to one in memory."""
    spark = stream.sparkSession
    writer = stream.writeStream.outputMode(mode).queryName(name).trigger(availableNow=True)
    if mode == "append":
        path = shared_path(spark, name)
        writer.format("parquet").option("path", f"{path}/rows").option("checkpointLocation", f"{path}/state").start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{path}/rows")
    writer.format("memory").start().awaitTermination()
    return spark.table(name)
