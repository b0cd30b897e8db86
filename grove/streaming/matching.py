"""Structured Streaming around the joins: documents arrive as files and are matched micro-batch by micro-batch."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from grove.model import ELEMENTS, Twig
from grove.operators.setjoin import set_twig_join


def match_stream(spark: SparkSession, folder: str, twig: Twig, out: str, checkpoint: str):
    """Matches of every new file of elements (whole documents per file), appended to ``out`` once per batch."""
    stream = spark.readStream.schema(ELEMENTS).parquet(folder)

    def each(batch: DataFrame, epoch: int) -> None:
        set_twig_join(batch, twig).write.mode("overwrite").parquet(f"{out}/batch={epoch}")

    return stream.writeStream.foreachBatch(each).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def windowed_counts(events: DataFrame, width: str = "1 hour", slide: str | None = None, late: str = "10 minutes") -> DataFrame:
    """Counts by event type and window; rows later than the watermark are dropped by a stream."""
    e = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)
    return e.groupBy(F.window("ts", width, slide or width), "event_type").agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "event_type", "n")


def session_counts(events: DataFrame, gap: str = "30 minutes", late: str = "10 minutes") -> DataFrame:
    e = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)
    return e.groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("session_window.start").alias("start"), "n")


def running_catalog(spark: SparkSession, folder: str) -> DataFrame:
    """Elements by tag of all files that have arrived: the catalog as a stateful aggregate."""
    return spark.readStream.schema(ELEMENTS).option("maxFilesPerTrigger", 1).parquet(folder).groupBy("tag").agg(F.count("*").alias("n"))


def deduplicated(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """Each event_id once; an id is remembered for as long as the watermark says."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def next_purchase(events: DataFrame, within: str = "1 hour") -> DataFrame:
    """Stream-stream join: a user's clicks with purchases in the hour after; state is dropped once the watermark has passed it."""
    click = events.where("event_type = 'click'").select(F.col("event_id").alias("click"), F.col("user_id").alias("cu"), F.col("ts").alias("ct")).withWatermark("ct", "10 minutes")
    buy = events.where("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), F.col("user_id").alias("pu"), F.col("ts").alias("pt")).withWatermark("pt", "10 minutes")
    return click.join(buy, F.expr(f"cu = pu AND pt BETWEEN ct AND ct + INTERVAL {within}")).select("click", "purchase")
