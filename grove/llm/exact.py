"""Exact dedup by skew-safe combining; full content is compared at every stage."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .store import neutral

SALTS = 32


def exact_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, keep_id, group_size, kept, text_sha256) per row; of equal texts the row with the largest id stays.

    Stage one deduplicates inside each input task (the partial side of the aggregate), stage two
    merges salted digest groups, stage three combines the winners of the salts. Grouping keys hold
    digest and text, so two texts that shared a digest would stay apart; the rows are joined back on the
    digest and a second hash, and the query fails rather than merge two texts that shared both. Null text counts as empty. Null ids lose against
    others; a group with null ids only has a null keep_id and keeps none. Repeated rows with the
    winning id: one of them is kept. Other columns are ignored; an empty table gives an empty one.
    """
    docs, _, (doc, text) = neutral(docs, id_col, text_col)
    rows = docs.select(F.col(doc).alias("__id"), F.coalesce(F.col(text), F.lit("")).alias("__text")).withColumn("__sha", F.sha2("__text", 256))
    salted = rows.groupBy("__sha", "__text", F.pmod(F.xxhash64("__id"), F.lit(SALTS)).alias("__salt")).agg(
        F.max("__id").alias("__keep"), F.count("*").alias("__size"))
    texts = salted.groupBy("__sha", "__text").agg(F.max("__keep").alias("__keep"), F.sum("__size").alias("__size"))
    mark = F.xxhash64("__text", F.lit(42)).alias("__mark")
    # rows find their group without moving their text again: by digest and a second hash, checked to name one text only
    winners = texts.select("__sha", mark, "__keep", "__size").groupBy("__sha", "__mark").agg(
        F.count("*").alias("__texts"), F.max("__keep").alias("__keep"), F.max("__size").alias("__size"))
    sure = F.when(F.col("__texts") == 1, F.col("__size")).otherwise(F.raise_error(F.lit("two texts share both hashes")).cast("long"))
    out = rows.select("__id", "__sha", mark).join(winners, ["__sha", "__mark"]).select("__id", "__sha", "__keep", sure.alias("__size"))
    first = F.row_number().over(Window.partitionBy("__sha", "__id").orderBy(F.lit(1)))
    return out.select(
        F.col("__id").alias(id_col), F.col("__keep").alias("keep_id"), F.col("__size").alias("group_size"),
        (F.coalesce(F.col("__id") == F.col("__keep"), F.lit(False)) & (first == 1)).alias("kept"), F.col("__sha").alias("text_sha256"))
