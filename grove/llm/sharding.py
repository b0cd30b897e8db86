"""Sharding over fixed virtual slots, with DataFrame functions only.

Records are hashed into thousands of slots once; bytes are aggregated per slot, and only the
small versioned table slot -> shard decides where a record lives. Rebalancing edits that table.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .store import neutral

SLOTS = 8192
RECORD_OVERHEAD = 16


def sized(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", slots: int = SLOTS) -> DataFrame:
    """Adds size (UTF-8 bytes plus 16), text_crc32 and virtual_slot. Null text: no bytes; a null id is hashed with its text."""
    docs, _, (doc, body) = neutral(docs, id_col, text_col)
    text = F.coalesce(F.col(body), F.lit(""))
    key = F.when(F.col(doc).isNull(), F.xxhash64(text)).otherwise(F.xxhash64(F.col(doc)))
    return docs.select(
        F.col(doc).alias("doc_id"), (F.octet_length(text) + F.lit(RECORD_OVERHEAD)).cast("long").alias("size"),
        F.crc32(text.cast("binary")).alias("text_crc32"), F.pmod(key, F.lit(slots)).cast("int").alias("virtual_slot"))


def slot_bytes(rows: DataFrame) -> DataFrame:
    """Bytes and rows of each virtual slot (at most as many rows as there are slots)."""
    return rows.groupBy("virtual_slot").agg(F.sum("size").alias("bytes"), F.count("*").alias("rows"))


def balanced_map(slots: DataFrame, shards: int, version: int = 1) -> DataFrame:
    """First version of the map: slots by falling bytes, each to the shard that is lightest so far (ties: the lowest number).

    The table has at most as many rows as there are slots, a fixed number, so one array holds it and one
    aggregate over that array deals it out. No slot, no row.
    """
    held = slots.groupBy().agg(F.sort_array(F.collect_list(F.struct((-F.col("bytes")).alias("less"), "virtual_slot", "rows"))).alias("all"))
    start = F.struct(F.array_repeat(F.lit(0).cast("long"), shards).alias("sums"), F.array().cast("array<int>").alias("to"))

    def deal(state, slot):
        lightest = F.array_position(state["sums"], F.array_min(state["sums"])).cast("int") - 1
        return F.struct(F.transform(state["sums"], lambda x, i: F.when(i == lightest, x - slot["less"]).otherwise(x)).alias("sums"), F.concat(state["to"], F.array(lightest)).alias("to"))

    dealt = held.select("all", F.aggregate("all", start, deal).getField("to").alias("to"))
    return dealt.select(F.explode(F.arrays_zip("all", "to")).alias("x")).select(
        F.lit(version).alias("version"), "x.all.virtual_slot", (-F.col("x.all.less")).alias("bytes"), "x.all.rows", F.col("x.to").alias("shard"))


def grown_map(current: DataFrame, shards: int) -> DataFrame:
    """Next version with one more shard: each shard gives it the slots that pass the new even share; nothing else moves."""
    total = Window.partitionBy(F.lit(0))
    run = Window.partitionBy("shard").orderBy(F.desc("bytes"), "virtual_slot").rowsBetween(Window.unboundedPreceding, 0)
    share = F.sum("bytes").over(total) / (shards + 1)
    return current.withColumn("share", share).withColumn("upto", F.sum("bytes").over(run)).select(
        (F.col("version") + 1).alias("version"), "virtual_slot", "bytes", "rows",
        F.when(F.col("upto") - F.col("bytes") / 2 > F.col("share"), F.lit(shards)).otherwise(F.col("shard")).cast("int").alias("shard"))


def store_map(slot_map: DataFrame, folder: str, version: int) -> DataFrame:
    """Adds a version to the map's folder, once: versions are never written over, so a reader of an older one is not disturbed."""
    slot_map.drop("version").write.mode("errorifexists").parquet(f"{folder}/version={version}")
    return read_map(slot_map.sparkSession, folder, version)


def read_map(spark: SparkSession, folder: str, version: int | None = None) -> DataFrame:
    """One version of a stored map; by default the newest."""
    stored = spark.read.parquet(folder).select("version", "virtual_slot", "bytes", "rows", "shard")
    if version is None:
        version = stored.agg(F.max("version")).first()[0]
    return stored.where(F.col("version") == version)


def place(rows: DataFrame, slot_map: DataFrame) -> DataFrame:
    """Adds shard and slot, the record's gapless place in its shard: by virtual slot, then id (nulls first), crc32 and size.

    Rows equal in all of these are alike but each gets a place of its own. The place is the rank inside the virtual slot plus the rows of the shard's earlier slots, so no
    window ever holds a whole shard. The map is small by its bound on slots and is broadcast.
    """
    before = F.coalesce(F.sum("rows").over(Window.partitionBy("shard").orderBy("virtual_slot").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    seats = slot_map.select("virtual_slot", "shard", before.alias("__before"))
    rank = F.row_number().over(Window.partitionBy("virtual_slot").orderBy("doc_id", "text_crc32", "size"))
    return rows.withColumn("__rank", rank).join(F.broadcast(seats), "virtual_slot").withColumn(
        "slot", (F.col("__before") + F.col("__rank") - 1).cast("long")).drop("__before", "__rank")
