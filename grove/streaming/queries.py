"""Streaming queries: each feeds files to a stream, runs it until they are used up, and returns what its sink holds."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from grove.docs.builders import load, page_dom, reply_chains
from grove.model import parse_twig
from grove.sources.elements import shared_dir
from grove.streaming.matching import deduplicated, match_stream, next_purchase, running_catalog, session_counts, windowed_counts
from grove.workloads import label_free_sql

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def _folder(spark: SparkSession, tag: str) -> str:
    return f"{shared_dir(spark)}/stream-{tag}-{uuid.uuid4().hex}"


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events as a stream of four files, one written after the other in order of time, as a source of files would bring them."""
    path = _folder(spark, "events")
    events = load(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    for quarter in range(4):
        events.where(F.least(F.floor((F.dayofmonth("ts") - 1) / 8), F.lit(3)) == quarter).coalesce(1).write.mode("append").parquet(path)
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", 1).parquet(path)


def _drained(df: DataFrame, mode: str = "append") -> DataFrame:
    """What the stream has written when its input is used up. complete: the last state of the aggregate."""
    spark, out = df.sparkSession, _folder(df.sparkSession, "sink")

    def each(batch: DataFrame, epoch: int) -> None:
        batch.write.mode("overwrite").parquet(out if mode == "complete" else f"{out}/epoch={epoch}")

    df.writeStream.outputMode(mode).foreachBatch(each).option("checkpointLocation", _folder(spark, "log")).trigger(availableNow=True).start().awaitTermination()
    back = spark.read.schema(df.schema).parquet(out)
    return back.select(*df.columns)


def stream_match_docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages arrive as files of whole documents and are matched batch by batch."""
    source, out, twig = _folder(spark, "docs"), _folder(spark, "matches"), parse_twig("//b[br]/p")
    page_dom(spark, sf_dir).repartition(3, "doc_id").write.parquet(source)
    match_stream(spark, source, twig, out, _folder(spark, "log")).awaitTermination()
    return spark.read.parquet(out).groupBy("doc_id").agg(F.count("*").alias("matches"))


def stream_catalog(spark: SparkSession, sf_dir: str) -> DataFrame:
    source = _folder(spark, "chains")
    reply_chains(spark, sf_dir).repartition(3, "doc_id").write.parquet(source)
    return _drained(running_catalog(spark, source), "complete")


def stream_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each event arrives twice and is counted once."""
    e = _events(spark, sf_dir)
    return _drained(deduplicated(e.withColumn("copy", F.explode(F.array(F.lit(0), F.lit(1)))).drop("copy")).groupBy("event_type").agg(F.count("*").alias("n")), "complete")


def stream_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    done = _drained(windowed_counts(_events(spark, sf_dir)), "complete")
    return done.select("event_type", F.col("start").cast("timestamp_ntz").alias("hour"), "n")


def stream_sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    done = _drained(session_counts(_events(spark, sf_dir)), "complete")
    return done.select("user_id", F.col("start").cast("timestamp_ntz").alias("start"), "n")


def stream_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _drained(next_purchase(_events(spark, sf_dir)))


QUERIES = {f.__name__: f for f in (stream_match_docs, stream_catalog, stream_dedup, stream_windows, stream_sessions, stream_join)}
ORACLES = {
    "stream_match_docs": f"SELECT doc_id, sum(matches)::BIGINT AS matches FROM ({label_free_sql('Y3')}) GROUP BY 1",
    "stream_catalog": "SELECT role AS tag, count(*) AS n FROM conversations GROUP BY 1 UNION ALL SELECT 'conv', count(DISTINCT conv_id) FROM conversations",
    "stream_dedup": "SELECT event_type, count(*) AS n FROM events GROUP BY 1",
    "stream_windows": "SELECT event_type, date_trunc('hour', ts) AS hour, count(*) AS n FROM events GROUP BY 1, 2",
    "stream_sessions": "SELECT user_id, min(ts) AS start, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS sess FROM "
                       "(SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, sess",
    "stream_join": "SELECT c.event_id AS click, p.event_id AS purchase FROM events c JOIN events p ON c.user_id = p.user_id AND c.event_type = 'click' AND p.event_type = 'purchase' AND p.ts BETWEEN c.ts AND c.ts + INTERVAL 1 HOUR",
}
