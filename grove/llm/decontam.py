"""Benchmark decontamination by templates.

Words become a canonical sequence: numbers, units after a number and names (capitalised words
inside a sentence, a run of them as one) turn into typed placeholders, everything else is
lower-cased and stripped of punctuation. Windows of that sequence are joined by hash between
documents and benchmark items; what stood in the placeholders must map one to one between an
item and a document, so the same question with other numbers or names is caught and a chance
meeting of placeholders is not. Windows of the words as they stand, case and punctuation aside, are
matched too: a verbatim copy is found where a window has too few literal words, as in items made
of numbers and names, or where the words around the copy change what counts as a name.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .store import materialise, neutral, restored
from .textblocks import _BYTE_LOWER, _P, _Q, _U, _power_table, byte_slices, frugal, mix, window_hashes, word_bounds

WINDOW = 8
MIN_LITERALS = 4
COVERAGE = 0.5
CONSISTENT = 0.8
FILTER_BITS = 1 << 23
# fixed values: words that are units where they follow a number
UNITS = ("km m cm mm mi mile miles ft feet inch inches kg g mg lb lbs pound pounds ton tons l ml liter liters litre litres "
         "s sec second seconds min minute minutes h hour hours day days week weeks month months year years "
         "dollar dollars euro euros cent cents usd eur percent % degree degrees").split()

_PUNCT = np.zeros(256, bool)
_PUNCT[[c for c in range(33, 127) if not chr(c).isalnum() and chr(c) != "%"]] = True
_DIGIT = np.zeros(256, bool)
_DIGIT[48:58] = True
_UPPER = np.zeros(256, bool)
_UPPER[65:91] = True
_STOP = np.zeros(256, bool)
_STOP[[ord(c) for c in ".!?:;|"]] = True
NUMBER, UNIT, NAME = (_U(x) for x in (0x1111111111111111, 0x2222222222222222, 0x3333333333333333))
VERBATIM = _U(0x4444444444444444)  # keeps hashes of words as they stand apart from those of templates


def span_hashes(raw: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Hashes of the lower-cased spans [start, end); spans are in order and do not overlap."""
    if not len(starts):
        return np.zeros(0, np.uint64)
    base = int(starts[0])
    span = np.diff(np.append(starts, len(raw)))
    size = ends - starts
    place = np.arange(base, len(raw)) - np.repeat(starts, span)
    with np.errstate(over="ignore"):
        value = _BYTE_LOWER[raw[base:]] * _power_table(int(span.max()) + 1)[place] * (place < np.repeat(size, span))
        return mix(np.add.reduceat(value, starts - base) + size.astype(np.uint64) * _U(_Q))


def _unit_hashes() -> np.ndarray:
    raw = np.frombuffer(" ".join(UNITS).encode(), np.uint8)
    starts, ends, _ = word_bounds(raw, np.array([0, len(raw)]))
    return np.sort(span_hashes(raw, starts, ends))


_UNIT_HASHES = _unit_hashes()


def canonical(raw: np.ndarray, offsets: np.ndarray):
    """(codes, literals, is placeholder, first token of each row, all words, first word of each row).

    Canonical hash and own hash of each token; a run of names is one token, and all words are their
    own hashes before that.
    """
    starts, ends, at = word_bounds(raw, offsets)
    row_first = np.zeros(len(starts) + 1, bool)
    row_first[at[:-1]] = True
    if len(starts):
        closes = _STOP[raw[ends - 1]]
        fresh = row_first[:-1].copy()
        fresh[1:] |= closes[:-1]
        # a line break before a word also begins a sentence
        newline = np.concatenate([[0], np.cumsum(raw == 10)])
        fresh[1:] |= newline[starts[1:]] > newline[ends[:-1]]
        s, e = starts.copy(), ends.copy()
        for _ in range(64):  # strips punctuation at both ends
            lead = (s < e) & _PUNCT[raw[np.minimum(s, len(raw) - 1)]]
            trail = (s < e) & _PUNCT[raw[np.maximum(e - 1, 0)]]
            if not lead.any() and not trail.any():
                break
            s, e = s + lead, e - (trail & (e - 1 >= s + lead))
        row = np.searchsorted(at[1:], np.arange(len(starts)), "right")
        full = s < e
        s, e, fresh, row = s[full], e[full], fresh[full], row[full]
    else:
        s = e = row = np.zeros(0, np.int64)
        fresh = np.zeros(0, bool)
    literal = span_hashes(raw, s, e)
    first = np.searchsorted(row, np.arange(len(offsets)))
    if not len(s):
        return literal, literal, np.zeros(0, bool), first, literal, first
    digits = np.concatenate([[0], np.cumsum(_DIGIT[raw])])
    number = digits[e] > digits[s]
    head = np.zeros(len(s), bool)
    head[first[:-1][first[:-1] < len(s)]] = True
    after_number = np.zeros(len(s), bool)
    after_number[1:] = number[:-1]
    unit = np.isin(literal, _UNIT_HASHES) & after_number & ~head & ~number
    b0, b1 = raw[s], raw[np.minimum(s + 1, len(raw) - 1)]
    name = (_UPPER[b0] | ((b0 == 0xC3) & (b1 >= 0x80) & (b1 <= 0x9E))) & ~fresh & ~number
    code = literal.copy()
    code[number], code[unit], code[name] = NUMBER, UNIT, NAME
    repeated = np.zeros(len(s), bool)
    repeated[1:] = name[1:] & name[:-1] & ~head[1:]
    keep = ~repeated
    return code[keep], literal[keep], (number | unit | name)[keep], np.concatenate([[0], np.cumsum(keep)])[first], literal, first


def _windows(code, slot, a: int, b: int, k: int) -> np.ndarray:
    """Starts of the usable windows of length k among tokens a .. b."""
    if b - a < k:
        return np.zeros(0, np.int64)
    filled = np.concatenate([[0], np.cumsum(slot[a:b])])
    at = np.arange(b - a - k + 1)
    return a + at[(filled[at + k] - filled[at]) <= k - min(MIN_LITERALS, k)]


@frugal
def _items(batches):
    for b in batches:
        rows = [], [], [], [], [], [], []
        ids = b.column(0).to_pylist()
        for lo, hi, raw, offsets in byte_slices(b.column(1)):
            code, literal, slot, first, every, begin = canonical(raw, offsets)
            for r in range(hi - lo):
                for verbatim, tokens, begins in ((False, code, first), (True, every, begin)):
                    a, z = int(begins[r]), int(begins[r + 1])
                    k = min(WINDOW, z - a)
                    if not k:
                        continue
                    at = np.arange(a, z - k + 1) if verbatim else _windows(code, slot, a, z, k)
                    hashes = window_hashes(tokens[a:z], k) ^ (VERBATIM if verbatim else _U(0))
                    for i in at:
                        part = slice(i, i + k)
                        slots = [] if verbatim else literal[part][slot[part]].view(np.int64).tolist()
                        for col, v in zip(rows, (ids[lo + r], int(i - a), int(hashes[i - a].view(np.int64)), k, len(at), slots, verbatim), strict=True):
                            col.append(v)
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(rows, (pa.int64(), pa.int32(), pa.int64(), pa.int32(), pa.int32(), pa.list_(pa.int64()), pa.bool_()), strict=True)],
                                         ["item_id", "item_pos", "h", "k", "n_windows", "item_slots", "verbatim"])


def _filter_at(h: np.ndarray) -> np.ndarray:
    return (mix(h ^ _U(_P)) % np.uint64(FILTER_BITS)).astype(np.int64)


def _hits(bits, lengths):
    @frugal
    def run(batches):
        mask = np.unpackbits(bits.value, bitorder="little").astype(bool)
        for b in batches:
            ids, poss, hs, slots = [], [], [], []
            rid = b.column(0).to_numpy()
            for lo, hi, raw, offsets in byte_slices(b.column(1)):
                code, literal, slot, first, every, begin = canonical(raw, offsets)
                rows = np.searchsorted(first[1:], np.arange(len(code)), "right"), np.searchsorted(begin[1:], np.arange(len(every)), "right")
                for k, verbatim in lengths:
                    h = window_hashes(every, k) ^ VERBATIM if verbatim else window_hashes(code, k)
                    if not len(h):
                        continue
                    row, origin = rows[verbatim], (begin if verbatim else first)
                    whole = row[: len(h)] == row[k - 1 :]
                    for i in np.flatnonzero(whole & mask[_filter_at(h)]):
                        part = slice(i, i + k)
                        ids.append(int(rid[lo + row[i]])), poss.append(int(i - origin[row[i]])), hs.append(int(h[i].view(np.int64)))
                        slots.append([] if verbatim else literal[part][slot[part]].view(np.int64).tolist())
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(poss, pa.int32()), pa.array(hs, pa.int64()), pa.array(slots, pa.list_(pa.int64()))], ["rid", "pos", "h", "slots"])

    return run


def _mark(batches):
    for b in batches:
        at = np.unique(_filter_at(b.column(0).to_numpy().view(np.uint64)))
        words = np.unique(at >> 3)
        value = np.zeros(len(words), np.int64)
        np.bitwise_or.at(value, np.searchsorted(words, at >> 3), np.int64(1) << (at & 7))
        yield pa.RecordBatch.from_arrays([pa.array(words), pa.array(value)], ["byte", "bits"])


def contaminated_items(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text") -> DataFrame:
    """(rid, item_id, coverage, consistency) of the pairs that count as leaks; rid is the id, or the text's hash where it is null."""
    spark = docs.sparkSession
    benchmark, _, (item, wording) = neutral(benchmark, item_col, item_text_col)
    docs, _, (doc, text) = neutral(docs, id_col, text_col)
    items = materialise(benchmark.select(F.col(item).cast("long").alias("item_id"), F.coalesce(F.col(wording), F.lit("")).alias("text")).where("item_id is not null").mapInArrow(
        _items, "item_id long, item_pos int, h long, k int, n_windows int, item_slots array<long>, verbatim boolean").distinct(), "dc-items")
    # a filter of fixed size, whatever the benchmark's size; the join below is what decides
    marks = items.select("h").distinct().mapInArrow(_mark, "byte long, bits long").groupBy("byte").agg(F.bit_or("bits").alias("bits")).collect()
    packed = np.zeros(FILTER_BITS // 8, np.uint8)
    for m in marks:
        packed[m["byte"]] = m["bits"]
    lengths = sorted({(r["k"], r["verbatim"]) for r in items.select("k", "verbatim").distinct().collect()})  # at most 2 * WINDOW values
    src = docs.select(_key(doc, text).alias("rid"), F.coalesce(F.col(text), F.lit("")).alias("text"))
    hits = src.mapInArrow(_hits(spark.sparkContext.broadcast(packed), lengths), "rid long, pos int, h long, slots array<long>")
    met = hits.join(items, "h").where(F.size("slots") == F.size("item_slots"))
    # the earliest place of each window, whatever stands between them, and each aligned occurrence by itself
    met = met.withColumn("shift", F.explode(F.array(F.lit(-(1 << 31)).cast("long"), F.col("pos").cast("long") - F.col("item_pos"))))
    way = ["rid", "item_id", "verbatim", "shift"]
    # written, as coverage and consistency both read it and the texts should be scanned once
    met = materialise(met.groupBy(*way, "item_pos").agg(F.first("n_windows").alias("n_windows"), F.min(F.struct("pos", "slots", "item_slots")).alias("at")), "dc-met")
    cover = met.groupBy(*way).agg((F.count("*") / F.first("n_windows")).alias("coverage")).where(F.col("coverage") >= COVERAGE)
    pairs = met.join(cover.select(*way), way, "left_semi").select(*way, F.explode(F.arrays_zip("at.item_slots", "at.slots")).alias("p")).select(*way, F.col("p.item_slots").alias("theirs"), F.col("p.slots").alias("mine"))
    each = pairs.groupBy(*way, "theirs", "mine").agg(F.count("*").alias("n"))

    def agreement(side: str) -> DataFrame:
        """Share of the slots whose value goes with the value that most often goes with it, seen from one side."""
        most = each.groupBy(*way, side).agg(F.max("n").alias("most"), F.sum("n").alias("n"))
        return most.groupBy(*way).agg((F.sum("most") / F.sum("n")).alias(f"by_{side}"))

    # one to one: two values of the item may not become one in the document, nor one two
    agree = agreement("theirs").join(agreement("mine"), way).select(*way, F.least("by_theirs", "by_mine").alias("consistency"))
    found = cover.join(agree, way, "left").withColumn("consistency", F.coalesce("consistency", F.lit(1.0))).where(F.col("consistency") >= CONSISTENT)
    return found.groupBy("rid", "item_id").agg(F.max(F.struct("coverage", "consistency")).alias("best")).select("rid", "item_id", "best.coverage", "best.consistency")


def _key(id_col: str, text_col: str) -> Column:
    return F.coalesce(F.col(id_col).cast("long"), F.xxhash64(text_col), F.lit(0))


def decontaminate(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The input's columns with contaminated (boolean) and benchmark_items (sorted item ids, empty if clean).

    Null text counts as empty and is clean, as is every text if the benchmark is empty. Items
    shorter than a window are matched as a whole; items without words (punctuation alone is none) or without an id match
    nothing, and a verbatim copy of any other is always found. Items that repeat an id are one item if their texts are equal. Repeated rows
    and texts get equal answers. Extra columns pass through, whatever their names; one named like an output is replaced by it.
    """
    leaks = contaminated_items(docs, benchmark, id_col, text_col).groupBy("rid").agg(F.sort_array(F.collect_set("item_id")).alias("items"))
    plain, names, (doc, text) = neutral(docs, id_col, text_col)
    out = plain.withColumn("key", _key(doc, text)).join(leaks, F.col("key") == F.col("rid"), "left")
    return restored(out, names, contaminated=F.col("items").isNotNull(), benchmark_items=F.coalesce("items", F.array().cast("array<long>")))
