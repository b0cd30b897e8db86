"""The corpus pipeline: five stages over documents, each written as Parquet and read again."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from grove.llm.decontam import decontaminate
from grove.llm.jaccard import NgramJaccardJoin
from grove.llm.lines import line_dedup
from grove.llm.packing import best_fit_packing
from grove.llm.store import materialise, table
from grove.llm.toxicity import fit_grammar, toxicity_scores

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the grammar rejects go."""
    grammar = fit_grammar(docs, table(spark, sf_dir, "labels"))
    return toxicity_scores(docs, grammar).where("not toxic").select(*COLUMNS)


def drop_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Blocks of lines that an earlier document has are deleted; every document stays."""
    out = line_dedup(docs)
    return out.withColumn("n_chars", F.when(F.col("n_lines_removed") > 0, F.length("text").cast("long")).otherwise(F.col("n_chars"))).select(*COLUMNS)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates stays: the one with the smallest id (null ids last, then by a hash).

    Rows are told apart by id and text, so ids may be null or repeat; rows equal in both are one document. Texts without words are in no group and stay.
    """
    keyed = docs.withColumn("row_key", F.xxhash64(F.col("doc_id").isNull(), "doc_id", F.col("text").isNull(), "text"))
    found = NgramJaccardJoin().classes(keyed.select("row_key", "text"), "row_key").select("row_key", "component_id").distinct()
    ids = keyed.select("row_key", "doc_id").distinct()
    first = found.join(ids, "row_key").groupBy("component_id").agg(F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "row_key")).alias("first"))
    return keyed.join(first.select("first.row_key"), "row_key", "left_semi").dropDuplicates(["row_key"]).select(*COLUMNS)


def drop_benchmark_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark item, verbatim or with other numbers and names, go."""
    return decontaminate(docs, table(spark, sf_dir, "benchmark")).where("not contaminated").select(*COLUMNS)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document that is left is packed into sequences."""
    return best_fit_packing(docs)


STAGES = [("toxicity", drop_toxic), ("line_dedup", drop_repeated_lines), ("ngram_jaccard_join", drop_near_duplicates), ("benchmark_decontamination", drop_benchmark_leaks), ("best_fit_packing", pack)]
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Applies STAGES to the table documents, each to all that its predecessor kept; the last one's rows are the result. No rows in, none out."""
    docs = table(spark, sf_dir, "documents").select(*COLUMNS)
    for name, stage in STAGES:
        docs = materialise(stage(spark, docs, sf_dir), f"stage-{name}")
    return docs
