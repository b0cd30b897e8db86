"""Conflict-constrained best-fit packing of documents into sequences of fixed length."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .store import materialise, neutral

CAPACITY = 2048
GROUP_TOKENS = CAPACITY * 4096


def pack_group(sizes, sources, clusters, capacity: int = CAPACITY):
    """Bins and offsets for pieces in order of falling size.

    A piece goes to the tightest bin that is large enough and holds neither its source nor its
    duplicate cluster, and to a new bin if there is none. Open bins lie in buckets by residual and,
    inside, by their bitmap of sources; for each residual the bins of each source are counted, so
    the tightest bucket with a bin free of the source is found without a walk over bins. Pieces of
    one cluster follow each other: bins that hold it are set aside meanwhile.
    """
    order = sorted(range(len(sizes)), key=lambda i: (-sizes[i], clusters[i], i))
    buckets: list[dict[int, list[int]]] = [{} for _ in range(capacity + 1)]  # by residual: bitmap -> bins
    n_bins = np.zeros(capacity + 1, np.int64)
    n_source: dict[int, np.ndarray] = {}
    residual: list[int] = []
    bitmap: list[int] = []
    held: list[list[int]] = []  # the sources of each bin
    holders: dict = {}
    where, offset = [0] * len(sizes), [0] * len(sizes)

    def count(b: int, by: int) -> None:
        n_bins[residual[b]] += by
        for s in held[b]:
            n_source[s][residual[b]] += by

    def put(b: int) -> None:
        buckets[residual[b]].setdefault(bitmap[b], []).append(b)
        count(b, 1)

    def take(b: int) -> None:
        same = buckets[residual[b]][bitmap[b]]
        same.pop() if same[-1] == b else same.remove(b)
        if not same:
            del buckets[residual[b]][bitmap[b]]
        count(b, -1)

    last, aside = None, []
    for i in order:
        need, src, cl = int(sizes[i]), int(sources[i]), clusters[i]
        if cl != last:
            for b in aside:
                put(b)
            last, aside = cl, holders.setdefault(cl, []).copy()
            for b in aside:
                take(b)
        mine = n_source.setdefault(src, np.zeros(capacity + 1, np.int64))
        free = n_bins[need:] > mine[need:]
        k = int(free.argmax())
        if free[k]:
            b = next(bins[-1] for m, bins in buckets[need + k].items() if not m >> src & 1)
            take(b)
        else:
            b = len(residual)
            residual.append(capacity)
            bitmap.append(0)
            held.append([])
        where[i], offset[i] = b, capacity - residual[b]
        residual[b] -= need
        bitmap[b] |= 1 << src
        held[b].append(src)
        holders[cl].append(b)
        aside.append(b)
    return where, offset, len(residual)


def _pack(capacity: int):
    def run(table: pa.Table) -> pa.Table:
        t = table.sort_by([("tokens", "descending"), ("cluster", "ascending"), ("doc_id", "ascending"), ("piece", "ascending")])
        names = {s: k for k, s in enumerate(sorted({x or "" for x in t["source"].to_pylist()}))}
        where, offset, _ = pack_group(t["tokens"].to_pylist(), [names[x or ""] for x in t["source"].to_pylist()], t["cluster"].to_pylist(), capacity)
        group = t["grp"].to_numpy().astype(np.int64)
        return pa.table({
            "doc_id": t["doc_id"], "piece": t["piece"], "n_tokens": t["tokens"],
            "bin_id": pa.array((group << 32) + np.asarray(where, np.int64)), "bin_offset": pa.array(offset, pa.int32())})

    return run


OUT = "doc_id long, piece int, n_tokens int, bin_id long, bin_offset int"


def best_fit_packing(docs: DataFrame, capacity: int = CAPACITY, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """One row per piece: (doc_id, piece, n_tokens, bin_id, bin_offset).

    Tokens are white-space words and one end mark, so an empty or null text has one token. Texts
    beyond the capacity are cut in pieces, each of them a duplicate cluster of its own text and
    piece. Documents are dealt at random, by a hash of their id and text, to groups whose tokens have a fixed mean, so memory
    is bounded and a hot source or cluster spreads evenly. A bin never holds two pieces of one source (null and
    empty are one source) or of one duplicate cluster. Null ids stay null; repeated rows are
    packed each. Every piece is in one bin; no row is dropped.
    """
    docs, _, (doc, body, source) = neutral(docs, id_col, text_col, source_col)
    text = F.coalesce(F.col(body), F.lit(""))
    words = F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+"))
    rows = docs.select(F.col(doc).cast("long").alias("doc_id"), F.col(source).cast("string").alias("source"),
                       F.xxhash64(text).alias("cluster"), (words + 1).cast("int").alias("total"))
    rows = materialise(rows, "pack-sizes")
    tokens = rows.agg(F.sum("total")).first()[0] or 0
    groups = max(1, -(-int(tokens) // GROUP_TOKENS))
    pieces = rows.withColumn("row", F.monotonically_increasing_id()).withColumn("piece", F.explode(F.sequence(F.lit(0), F.floor((F.col("total") - 1) / capacity).cast("int"))))
    pieces = pieces.select(
        "doc_id", "source", F.xxhash64("cluster", "piece").alias("cluster"), "piece",
        F.least(F.lit(capacity), F.col("total") - F.col("piece") * capacity).cast("int").alias("tokens"),
        F.pmod(F.xxhash64(F.coalesce("doc_id", "row"), "cluster", "piece"), F.lit(groups)).cast("int").alias("grp"))
    return pieces.groupBy("grp").applyInArrow(_pack(capacity), OUT)
