"""The queries of this subpackage, and their SQL where SQL can express them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import sharding
from .decontam import decontaminate
from .exact import exact_dedup
from .jaccard import NgramJaccardJoin
from .lines import line_dedup
from .packing import best_fit_packing
from .store import materialise, new_path, table
from .suffixtree import language_model_scores
from .tokencounts import token_counts
from .toxicity import THRESHOLD, fit_grammar, toxicity_scores
from .warc import roundtrip

SHARDS = 40


def op1_ngram_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document with its number of shingles and its component."""
    return NgramJaccardJoin().classes(table(spark, sf_dir, "documents").select("doc_id", "text"))


def op2_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document with the row that stays of its group of equal texts."""
    return exact_dedup(table(spark, sf_dir, "documents"))


def op3_suffix_tree_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document with its base score and its score by the suffix tree."""
    return language_model_scores(table(spark, sf_dir, "documents"))


def op4_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document with whether it leaks, and the benchmark items it holds."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return decontaminate(docs, table(spark, sf_dir, "benchmark")).select("doc_id", "contaminated", "benchmark_items")


def op5_toxicity_grammar(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document with its score; labels of held-out ids are never read."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    scored = toxicity_scores(docs, fit_grammar(docs, table(spark, sf_dir, "labels")))
    return scored.select(
        "doc_id", (F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit(""))) % 3 == 1).alias("held_out"),
        F.col("toxicity_score").alias("score"), (F.col("toxicity_score") >= THRESHOLD).cast("int").alias("predicted"))


def op6_warc_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every page's record as the archives hold it."""
    return roundtrip(table(spark, sf_dir, "pages"))


def op7_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every piece of every document with its bin."""
    return best_fit_packing(table(spark, sf_dir, "documents"))


def op8_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document with its text after the deletions, and the number of lines deleted."""
    return line_dedup(table(spark, sf_dir, "documents").select("doc_id", "text"))


def op9_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document with its number of tokens, found in the files written."""
    return token_counts(table(spark, sf_dir, "documents"))


def op10_virtual_slot_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Law bytes over 40 shards by version 1 of the stored map; next_shard is the row's place by version 2, edited for one shard more."""
    rows = sharding.sized(table(spark, sf_dir, "documents").select("doc_id", "text"))
    folder = new_path(spark, "slot-map")
    first = sharding.store_map(sharding.balanced_map(sharding.slot_bytes(rows), SHARDS), folder, 1)
    grown = sharding.store_map(sharding.grown_map(first, SHARDS), folder, 2)
    placed = sharding.place(rows, first).join(F.broadcast(grown.select("virtual_slot", F.col("shard").alias("next_shard"))), "virtual_slot")
    return placed.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"), "virtual_slot", "next_shard")


QUERIES = {f.__name__: f for f in (
    op1_ngram_jaccard_join, op2_exact_dedup, op3_suffix_tree_scoring, op4_benchmark_decontamination, op5_toxicity_grammar,
    op6_warc_roundtrip, op7_best_fit_packing, op8_line_dedup, op9_token_counts, op10_virtual_slot_sharding)}

ORACLES = {
    "op1_ngram_jaccard_join": r"""
WITH RECURSIVE w AS (SELECT doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS t FROM documents),
s AS (SELECT DISTINCT doc_id, g FROM (SELECT doc_id, CASE WHEN len(t) = 0 THEN [] WHEN len(t) < 5 THEN [array_to_string(t, ' ')]
      ELSE list_transform(range(1, len(t) - 3), lambda i: array_to_string(t[i:i+4], ' ')) END AS gs FROM w), unnest(gs) AS u(g)),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY 1),
i AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM s a JOIN s b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY 1, 2),
e AS (SELECT i.a, i.b FROM i JOIN n x ON x.doc_id = i.a JOIN n y ON y.doc_id = i.b WHERE 100 * c >= 75 * (x.n + y.n - c)),
d AS (SELECT a, b FROM e UNION ALL SELECT b, a FROM e),
r(doc_id, o) AS (SELECT doc_id, doc_id FROM documents UNION SELECT r.doc_id, d.b FROM r JOIN d ON d.a = r.o)
SELECT r.doc_id, coalesce(any_value(n.n), 0)::BIGINT AS n_shingles, min(r.o) AS component_id FROM r LEFT JOIN n ON n.doc_id = r.doc_id GROUP BY 1""",
    "op2_exact_dedup": """
SELECT doc_id, max(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size, doc_id = max(doc_id) OVER w AS kept, sha256(coalesce(text, '')) AS text_sha256
FROM documents WINDOW w AS (PARTITION BY coalesce(text, ''))""",
    "op6_warc_roundtrip": """
SELECT page_id, octet_length(encode(h))::BIGINT AS payload_bytes, sha256(h) AS payload_digest,
  CASE WHEN octet_length(encode(h)) >= 100 AND page_id <> f THEN 'revisit' ELSE 'response' END AS record_type,
  CASE WHEN octet_length(encode(h)) >= 100 AND page_id <> f THEN f END AS refers_to
FROM (SELECT page_id, coalesce(html, '') AS h, min(page_id) OVER (PARTITION BY coalesce(html, '')) AS f FROM pages)""",
}
