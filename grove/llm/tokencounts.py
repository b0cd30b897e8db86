"""Token counts by a separator scan over flat, unindexed token files.

A token file is nothing but 16-bit identifiers, an end-of-document identifier after each document.
Files are cut in blocks of fixed size anywhere; each block is searched for separators as one
array, and a prefix scan over a file's blocks stitches what crosses a boundary: it carries the
number of separators before a block and the place of the last one.
"""

from __future__ import annotations

import base64
import os
import uuid

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import SparkFiles
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .store import materialise, neutral, new_path
from .warc import file_system

TOKENIZER = "/opt/tokenizers/byte_bpe_50k.tiktoken"
# fixed value: the split pattern that belongs to that vocabulary
PATTERN = r"""'(?:[sdmt]|ll|ve|re)| ?\p{L}++| ?\p{N}++| ?[^\s\p{L}\p{N}]++|\s++$|\s+(?!\S)|\s"""
EOD = 50256
BLOCK_TOKENS = 4 << 20
_encodings: dict = {}


def encoding(path: str):
    """The tokenizer of a vocabulary file; a worker takes the copy that was shipped to it, if there is one."""
    import tiktoken

    if path not in _encodings:
        shipped = SparkFiles.get(os.path.basename(path)) if SparkFiles._root_directory or SparkFiles._is_running_on_worker else path
        with open(shipped if os.path.exists(shipped) else path, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        _encodings[path] = tiktoken.Encoding("own", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={})
    return _encodings[path]


def write_token_files(docs: DataFrame, tokenizer: str = TOKENIZER, id_col: str = "doc_id", text_col: str = "text") -> tuple[str, DataFrame]:
    """Writes one flat file per task; returns the folder and the manifest (file, tokens, ordinal, id).

    The manifest is written once and names the files that count: one left by an attempt that was
    lost is in no manifest. The scan does not read ordinals or counts from it, only file names.
    """
    folder = new_path(docs.sparkSession, "tokens")
    docs.sparkSession.sparkContext.addFile(tokenizer)

    def run(batches):
        fs, root = file_system(folder)
        fs.create_dir(root, recursive=True)
        enc, name, out, done = encoding(tokenizer), f"part-{uuid.uuid4().hex}.u16", None, 0
        for b in batches:
            if not b.num_rows:
                continue
            if out is None:
                out = fs.open_output_stream(f"{root}/{name}")
            for text in pc.fill_null(b.column(1), "").to_pylist():
                ids = np.asarray([*enc.encode_ordinary(text), EOD], "<u2")
                out.write(ids.tobytes())
            yield pa.RecordBatch.from_arrays([pa.array([name] * b.num_rows), pa.array(np.arange(done, done + b.num_rows)), b.column(0)], ["file", "ordinal", "id"])
            done += b.num_rows
        if out is not None:
            out.close()

    docs, _, (doc, text) = neutral(docs, id_col, text_col)
    manifest = docs.select(F.col(doc).cast("long").alias("id"), F.col(text).alias("text")).mapInArrow(run, "file string, ordinal long, id long")
    return folder, materialise(manifest, "token-manifest")


def scan_blocks(tokens: np.ndarray, start: int, eod: int = EOD) -> np.ndarray:
    """Places in the file of the separators of one block that begins at token ``start``."""
    return np.flatnonzero(tokens == eod) + start


def separator_scan(spark: SparkSession, folder: str, files: DataFrame, eod: int = EOD, block_tokens: int = BLOCK_TOKENS) -> DataFrame:
    """files (file) -> (file, ordinal, n_tokens) of every document, and of an unterminated rest, which has closed = false."""

    def plan(batches):
        fs, root = file_system(folder)
        for b in batches:
            names, firsts, sizes = [], [], []
            for name in b.column(0).to_pylist():
                total = fs.get_file_info(f"{root}/{name}").size // 2
                for k in range(0, max(total, 1), block_tokens):
                    names.append(name), firsts.append(k), sizes.append(total)
            yield pa.RecordBatch.from_arrays([pa.array(names, pa.string()), pa.array(firsts, pa.int64()), pa.array(sizes, pa.int64())], ["file", "start", "total"])

    def scan(batches):
        fs, root = file_system(folder)
        for b in batches:
            for name, start, total in zip(*(c.to_pylist() for c in b.columns), strict=True):
                with fs.open_input_file(f"{root}/{name}") as f:
                    f.seek(2 * start)
                    at = scan_blocks(np.frombuffer(f.read(2 * min(block_tokens, total - start)), "<u2"), start, eod)
                yield pa.RecordBatch.from_arrays([pa.array([name]), pa.array([start]), pa.array([total]), pa.array([at.tolist()], pa.list_(pa.int64()))], ["file", "start", "total", "seps"])

    blocks = files.select("file").distinct().mapInArrow(plan, "file string, start long, total long")
    found = materialise(blocks.repartition("file", "start").mapInArrow(scan, "file string, start long, total long, seps array<long>"), "token-blocks")
    before = Window.partitionBy("file").orderBy("start").rowsBetween(Window.unboundedPreceding, -1)
    scanned = found.withColumns({
        "base": F.coalesce(F.sum(F.size("seps")).over(before), F.lit(0)),
        "carry": F.coalesce(F.last(F.when(F.size("seps") > 0, F.element_at("seps", -1)), ignorenulls=True).over(before), F.lit(-1)),
        "last": F.row_number().over(Window.partitionBy("file").orderBy(F.desc("start"))) == 1})
    # inside a block each separator's predecessor is its left neighbour, the first one's is the carry
    each = scanned.select("file", "base", F.posexplode(F.zip_with("seps", F.array_insert("seps", 1, F.col("carry")), lambda x, p: x - p - 1)).alias("k", "n_tokens"))
    each = each.where("n_tokens is not null").select("file", (F.col("base") + F.col("k")).alias("ordinal"), "n_tokens", F.lit(True).alias("closed"))
    tail = scanned.where("last").select("file", (F.col("base") + F.size("seps")).alias("ordinal"),
                                        (F.col("total") - 1 - F.when(F.size("seps") > 0, F.element_at("seps", -1)).otherwise(F.col("carry"))).alias("n_tokens"), F.lit(False).alias("closed")).where("n_tokens > 0")
    return each.unionByName(tail)


def token_counts(docs: DataFrame, tokenizer: str = TOKENIZER, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_tokens) per row, its separator not counted, found by scanning the files written from the rows.

    Null text counts as empty and has no tokens. Null ids and repeated rows are counted each; an empty
    table gives an empty one. Other columns are ignored.
    """
    folder, manifest = write_token_files(docs, tokenizer, id_col, text_col)
    counts = separator_scan(docs.sparkSession, folder, manifest.select("file"))
    return manifest.join(counts.where("closed"), ["file", "ordinal"]).select(F.col("id").alias(id_col), "n_tokens")
