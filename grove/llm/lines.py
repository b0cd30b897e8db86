"""Line dedup by pairwise alignment.

Documents that share lines are paired through the lines' hashes: each line leads from a later
document to the first one that has it, so pairs grow with the lines and not with the square of
a line's frequency. The shared lines of a pair are aligned as patience diff does (longest
increasing run of matched positions, then again on what is left, for moved blocks), and aligned
blocks of enough words are deleted from the later document.

A line's first owner need not be the document that has the whole block. So spans of consecutive
lines that just reach the least number of words, onward from each line and back from each, are
keyed as lines are: every line of a block that one earlier document has lies in such a span, and
a span that any earlier document has is deleted.
"""

from __future__ import annotations

from bisect import bisect_left
from collections import defaultdict

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .store import materialise, neutral, restored
from .textblocks import _P, _Q, _U, frugal, mix

MIN_BLOCK_WORDS = 25
SPACE = " \t\n\x0b\f\r"
_LINES = "__id long, __th long, __ord int, __last int, __pos int, __h long, __words int"
_OUT = "__id long, __th long, __gone array<int>"


def increasing_run(values: list[int]) -> list[int]:
    """Indices of a longest strictly increasing subsequence (patience sorting with back pointers)."""
    tops, at, back = [], [], [-1] * len(values)
    for i, v in enumerate(values):
        k = bisect_left(tops, v)
        if k == len(tops):
            tops.append(v)
            at.append(i)
        else:
            tops[k], at[k] = v, i
        back[i] = at[k - 1] if k else -1
    out, i = [], at[-1] if at else -1
    while i >= 0:
        out.append(i)
        i = back[i]
    return out[::-1]


def aligned_blocks(mine: list[int], theirs: list[int], words: dict[int, int], least: int = MIN_BLOCK_WORDS) -> set[int]:
    """Positions of ``mine`` in aligned blocks of at least ``least`` words.

    mine[i] and theirs[i] are the ordinals of a shared line in the later and the earlier document;
    words: all shared lines of the later document (shared with any earlier one) and their words. A
    block goes on over lines that are shared too and lie in a gap of equal length on both sides.
    """
    gone: set[int] = set()
    left = sorted(zip(mine, theirs, strict=True))
    while left:
        run = increasing_run([t for _, t in left])
        taken = [left[i] for i in run]
        block = [taken[0]]
        for m, t in [*taken[1:], (-5, -5)]:
            pm, pt = block[-1]
            if m > pm and m - pm == t - pt and all(x in words for x in range(pm + 1, m)):
                block.append((m, t))
                continue
            span = range(block[0][0], block[-1][0] + 1)
            if sum(words[x] for x in span) >= least:
                gone.update(span)
            block = [(m, t)]
        chosen = set(run)
        left = [x for i, x in enumerate(left) if i not in chosen]
    return gone


def spans(words: np.ndarray, starts: np.ndarray, ends: np.ndarray, least: int = MIN_BLOCK_WORDS) -> tuple[np.ndarray, np.ndarray]:
    """First and last of each run of two or more lines that just reaches ``least`` words, onward from a line or back from it.

    words: of the lines of all documents in order; starts, ends: of its document for each line.
    """
    n = len(words)
    total = np.concatenate([[0], np.cumsum(words)])
    at = np.arange(n)
    onward = np.searchsorted(total, total[:-1] + least) - 1
    back = np.searchsorted(total, total[1:] - least, "right") - 1
    ok, ko = onward < ends, back >= starts
    first, last = np.concatenate([at[ok], back[ko]]), np.concatenate([onward[ok], at[ko]])
    both = np.unique((first * (n + 1) + last)[first < last])
    return both // (n + 1), both % (n + 1)


@frugal
def _spread(batches):
    """Rows of single lines and of spans, with hashes; a span's own place and words are not used."""
    inverse = _U(pow(int(_P), -1, 1 << 64))
    for b in batches:
        row = pc.list_parent_indices(b.column(2)).to_numpy()
        if not len(row):
            continue
        pos, h, words = (x.to_numpy() for x in b.column(2).flatten().flatten())
        n = len(row)
        starts, ends = np.searchsorted(row, row), np.searchsorted(row, row, "right")
        first, last = spans(words.astype(np.int64), starts, ends)
        with np.errstate(over="ignore"):
            power, down = (np.cumprod(np.concatenate([[_U(1)], np.full(n - 1, x, np.uint64)])) for x in (_U(_P), inverse))
            summed = np.concatenate([np.zeros(1, np.uint64), np.cumsum(h.view(np.uint64) * power)])
            key = mix((summed[last + 1] - summed[first]) * down[first] + (last - first).astype(np.uint64) * _U(_Q))
        take = pa.array(np.concatenate([row, row[first]]))
        order = np.arange(n) - starts
        cols = [(order, order[first]), (order, order[last]), (pos, np.full(len(first), -1)), (h, key.view(np.int64)), (words, np.zeros(len(first), np.int64))]
        kinds = (pa.int32(), pa.int32(), pa.int32(), pa.int64(), pa.int32())
        yield pa.RecordBatch.from_arrays([b.column(0).take(take), b.column(1).take(take), *(pa.array(np.concatenate(c)).cast(t) for c, t in zip(cols, kinds, strict=True))],
                                         ["__id", "__th", "__ord", "__last", "__pos", "__h", "__words"])


@frugal
def _align(batches):
    for b in batches:
        ids, hashes, gone = [], [], []
        for row in b.to_pylist():
            single = [m for m in row["__shared"] if m["ord"] == m["last"]]
            words = {m["ord"]: m["words"] for m in single}
            where = {m["ord"]: m["pos"] for m in single}
            pairs = defaultdict(lambda: ([], []))
            for m in single:
                mine, theirs = pairs[m["o_id"], m["o_th"]]
                mine.append(m["ord"])
                theirs.append(m["o_ord"])
            out: set[int] = set()
            for mine, theirs in pairs.values():
                out |= aligned_blocks(mine, theirs, words)
            for m in row["__shared"]:
                if m["ord"] < m["last"]:
                    out.update(range(m["ord"], m["last"] + 1))
            if out:
                ids.append(row["__id"])
                hashes.append(row["__th"])
                gone.append(sorted(where[x] for x in out))
        yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(hashes, pa.int64()), pa.array(gone, pa.list_(pa.int32()))], ["__id", "__th", "__gone"])


def line_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The input's columns, the text without the blocks that an earlier document has, and n_lines_removed.

    Documents stand in order of id (nulls last), then of their text's hash. Lines are compared
    without white space at their ends; blank lines match nothing and are kept. A text that repeats
    within one document is no concern of this operator. Rows that repeat id and text are one
    document. Null text stays null. Extra columns pass through, whatever their names; one named n_lines_removed is replaced.
    """
    plain, names, (doc, body) = neutral(docs, id_col, text_col)
    text = F.coalesce(F.col(body), F.lit(""))
    keyed = plain.withColumns({"__id": F.col(doc).cast("long"), "__th": F.xxhash64(text)})
    # one pass over the texts writes every line and span; ordinals leave blank lines out
    full = F.filter(F.transform(F.split(text, "\n", -1), lambda x, i: F.struct(i.alias("pos"), F.btrim(x, F.lit(SPACE)).alias("line"))), lambda x: x.line != "")
    hashed = F.transform(full, lambda x: F.struct(x.pos.alias("pos"), F.xxhash64(x.line).alias("h"), F.regexp_count(x.line, F.lit(r"[^\x20\x09-\x0D]++")).alias("words")))
    lines = keyed.select("__id", "__th", hashed.alias("__x")).mapInArrow(_spread, _LINES)
    lines = materialise(lines, "line-hashes")
    owner = F.struct(F.col("__id").isNull().alias("n"), F.col("__id").alias("id"), F.col("__th").alias("th"), F.col("__ord").alias("ord"))
    owners = lines.groupBy("__h").agg(F.min(owner).alias("__o"), F.max(F.struct("__id", "__th")).alias("__z"), F.min(F.struct("__id", "__th")).alias("__a")).where("__z <> __a").select("__h", "__o")
    # written, so that both sides of the join are plain exchanges and adaptive execution can split a common line
    owners = materialise(owners, "line-owners")
    shared = lines.join(owners, "__h").where(~(F.col("__o.id").eqNullSafe(F.col("__id")) & (F.col("__o.th") == F.col("__th"))))
    shared = shared.select("__id", "__th", F.struct(
        F.col("__ord").alias("ord"), F.col("__last").alias("last"), F.col("__pos").alias("pos"), F.col("__words").alias("words"), F.col("__o.id").alias("o_id"), F.col("__o.th").alias("o_th"), F.col("__o.ord").alias("o_ord")).alias("__m"))
    gone = shared.groupBy("__id", "__th").agg(F.collect_set("__m").alias("__shared")).mapInArrow(_align, _OUT)
    gone = gone.select(F.col("__id").alias("__gid"), F.col("__th").alias("__gth"), "__gone")
    out = keyed.join(gone, F.col("__id").eqNullSafe(F.col("__gid")) & (F.col("__th") == F.col("__gth")), "left")
    kept = F.array_join(F.filter(F.split(text, "\n", -1), lambda x, i: ~F.array_contains("__gone", i)), "\n")
    removed = F.coalesce(F.size("__gone"), F.lit(0))
    out = out.withColumns({body: F.when(F.col("__gone").isNull(), F.col(body)).otherwise(kept), "removed": F.when(F.col("__gone").isNull(), 0).otherwise(removed)})
    return restored(out, names, n_lines_removed=F.col("removed"))
