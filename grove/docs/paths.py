"""The prefix paths of a document with their numbers of elements, counted where elements are made: none is labelled or stored."""

from __future__ import annotations

import ctypes
import functools

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from grove.docs.builders import LONG_WORD, SEGMENT_WORDS, _word_spans, catalog_tree, html_events, load, page_dom, whole_word_trees, word_trees
from grove.model import SEP
from grove.sources.elements import stored

PATHS = "path string, tag string, level int, n long"
SLICE_BYTES = 2 << 20  # text that is counted as one array, if it is not one longer text
HELD_PATHS = 1 << 17  # different paths that a task of pages or texts holds before it passes them on
CLASSES = 12  # tags of words


def catalog_paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Of catalog_tree without values: a record has the path of its table, so only the keys above it and the conditions of its fields are read."""
    region, nation, item = (load(spark, sf_dir, t) for t in ("region", "nation", "lineitem"))
    nat = F.broadcast(nation.select("n_nationkey"))
    nations = nation.join(region, F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey")  # a few rows, whatever the input
    up = F.broadcast(nations)
    supp = load(spark, sf_dir, "supplier").select(F.col("s_nationkey").alias("n_nationkey")).join(nat, "n_nationkey").join(up, "n_nationkey")
    cust = load(spark, sf_dir, "customer").select("c_custkey", "c_acctbal", F.col("c_nationkey").alias("n_nationkey")).join(nat, "n_nationkey").join(up, "n_nationkey")
    promo = load(spark, sf_dir, "part").where("p_type = 'PROMO'").groupBy(F.col("p_partkey").alias("l_partkey")).agg(F.count("*").alias("promo"))
    items = item.select("l_orderkey", "l_partkey", "l_returnflag").join(promo, "l_partkey", "left").groupBy(F.col("l_orderkey").alias("o_orderkey")).agg(
        F.count("*").alias("items"), F.count_if(F.col("l_returnflag") == "R").alias("item_notes"), F.sum("promo").alias("promos"))
    orders = load(spark, sf_dir, "orders").select("o_orderkey", F.col("o_custkey").alias("c_custkey"), F.col("o_orderpriority").rlike("^[12]").alias("note"))
    orders = orders.join(items, "o_orderkey", "left").join(cust.select("c_custkey"), "c_custkey")
    n, total = F.count("*"), lambda c: F.coalesce(F.sum(c), F.lit(0)).cast("long")
    r, na, c, o = "site/region", "site/region/nation", "site/region/nation/customer", "site/region/nation/customer/order"
    i, p = o + "/item", o + "/item/part"
    found = [
        (spark.range(1), {"site": n}), (region, {r: n, r + "/name": n}), (nations, {na: n, na + "/name": n}),
        (supp, {na + "/supplier": n, na + "/supplier/name": n, na + "/supplier/balance": n}),
        (cust, {**{x: n for x in (c, c + "/name", c + "/segment", c + "/balance")}, c + "/note": F.count_if(F.col("c_acctbal") < 0)}),
        (orders, {**{x: n for x in (o, o + "/status", o + "/date")}, o + "/note": F.count_if("note"), **{x: total("items") for x in (i, i + "/quantity", i + "/date", p, p + "/name", p + "/brand")},
                  i + "/note": total("item_notes"), p + "/promo": total("promos")}),
    ]
    out = None
    for df, counts in found:
        sums = df.agg(*[x.alias(f"n{k}") for k, x in enumerate(counts.values())])
        one = sums.select(F.explode(F.array(*[F.struct(F.lit(path).alias("path"), F.lit(path.rsplit(SEP, 1)[-1]).alias("tag"), F.lit(path.count(SEP) + 1).alias("level"), F.col(f"n{k}").alias("n")) for k, path in enumerate(counts)])).alias("x")).select("x.*")
        out = one if out is None else out.union(one)
    return out.where("n > 0")


def _sparing(run):
    """Wraps a function over batches: a worker is used again, and hands back what it does not hold any more when its task ends."""

    @functools.wraps(run)
    def wrapped(batches):
        try:
            yield from run(batches)
        finally:
            pa.default_memory_pool().release_unused()
            try:
                ctypes.CDLL(None).malloc_trim(0)
            except (AttributeError, OSError):  # a C library without it
                pass

    return wrapped


def page_paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Of page_dom."""

    @_sparing
    def run(batches):
        number, paths, counts = {}, [], []

        def told():
            seen = [k for k, n in enumerate(counts) if n]
            return pa.table({"path": pa.array([paths[k][0] for k in seen], pa.string()), "tag": pa.array([paths[k][1] for k in seen], pa.string()), "level": pa.array([paths[k][2] for k in seen], pa.int32()),
                             "n": pa.array([counts[k] for k in seen], pa.int64())}).to_batches()

        for b in batches:
            for html in b.column(0).to_pylist():
                mine = []
                for tag, p, _, _ in html_events(html):
                    up = mine[p] if p >= 0 else -1
                    k = number.get((up, tag))
                    if k is None:
                        k = number[up, tag] = len(paths)
                        paths.append((f"{paths[up][0]}{SEP}{tag}" if p >= 0 else tag, tag, paths[up][2] + 1 if p >= 0 else 1))
                        counts.append(0)
                    counts[k] += 1
                    mine.append(k)
                if len(paths) >= HELD_PATHS:
                    yield from told()
                    number, paths, counts = {}, [], []
        yield from told()

    return load(spark, sf_dir, "pages").select("html").mapInArrow(run, PATHS).groupBy("path", "tag", "level").agg(F.sum("n").alias("n"))


def _distinct(columns: list[np.ndarray], n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(a place of each different row, the sum of its n). Rows are told apart by a hash, and then held against each other."""
    h = np.zeros(len(n), np.uint64)
    for k, c in enumerate(columns):
        h ^= c.view(np.uint64)
        h *= np.uint64(0x9E3779B97F4A7C15 + 2 * k)
        h ^= h >> np.uint64(29)
    codes, names = pd.factorize(h)
    first = np.empty(len(names), np.int64)
    first[codes[::-1]] = np.arange(len(n))[::-1]
    if not all((c == c[first][codes]).all() for c in columns):
        _, first, codes = np.unique(np.stack(columns), axis=1, return_index=True, return_inverse=True)
        codes = codes.reshape(-1)
    sums = np.zeros(len(first), np.int64)
    np.add.at(sums, codes, n)
    return first, sums


def _ends(size: np.ndarray, stop: np.ndarray) -> np.ndarray:
    """For each word the next shorter one of its text (at least stop if none)."""
    n = len(size)
    row, after = np.arange(n), np.empty(n, np.int64)
    for v in np.unique(size[size <= LONG_WORD]):
        mine = np.flatnonzero(size == v)
        after[mine] = np.minimum.accumulate(np.where(size < v, row, n)[::-1])[::-1][mine]
    for i in reversed(np.flatnonzero(size > LONG_WORD).tolist()):
        j = i + 1
        while j < stop[i] and size[j] >= size[i]:
            j = int(after[j])
        after[i] = j
    return after


def _line_counts(text: pa.Array, sizes) -> dict:
    """By size of segments (None: whole texts): (how many words of each tag are in the line down to a word, as rows; how many words have that line), each line once; and the line of no word, which the roots have."""
    row, length = _word_spans(text)
    n = len(row)
    words = np.bincount(row, minlength=len(text))
    head = np.cumsum(words) - words
    tag = np.minimum(length, CLASSES) - 1
    after = _ends(length, (head + words)[row])
    most = int(np.bincount(row * CLASSES + tag, minlength=1).max(initial=1))
    out = {}
    for size in sizes:
        inside = np.arange(n) - head[row]
        base = np.arange(n) - (inside % size if size else inside)
        stop = np.minimum(base + size, (head + words)[row]) if size else (head + words)[row]
        ends = np.flatnonzero(after < stop)
        bits = min(most, size or most).bit_length()
        per = min(CLASSES, 62 // bits)  # so many tags are counted in one number
        columns = []
        for lo in range(0, CLASSES, per):
            unit = np.where((tag >= lo) & (tag < lo + per), np.int64(1) << (bits * np.clip(tag - lo, 0, per - 1)), 0)
            begun = np.append(0, np.cumsum(unit))
            gone = np.zeros(n + 1, np.int64)
            np.add.at(gone, after[ends], unit[ends])
            gone = np.cumsum(gone)
            columns.append(begun[1:] - begun[base] - gone[:n] + gone[base])  # no line of a tree ends at its first word
        first, sums = _distinct(columns, np.ones(n, np.int64))
        lines = np.zeros((len(first) + 1, CLASSES), np.uint32)
        for k in range(CLASSES):
            lines[1:, k] = columns[k // per][first] >> (bits * (k % per)) & ((1 << bits) - 1)
        trees = np.maximum(1, -(-words // size)).sum() if size else len(text)
        out[size] = lines, np.append(trees, sums)
    return out


def _gathered(lines: list[np.ndarray], n: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    lines, n = np.concatenate(lines), np.concatenate(n)
    first, sums = _distinct(list(np.ascontiguousarray(lines.view(np.int64).T)), n)
    return lines[first], sums


def word_lines(spark: SparkSession, sf_dir: str, sizes=(SEGMENT_WORDS,)) -> DataFrame:
    """(size, line, tag, level, n) of trees of words, in one reading for several sizes of segments (0: whole texts).

    On a path of words no tag stands above a lower one, so a path is told by how often it has each: line holds these twelve counts, a byte each, or four where
    one is larger.
    """
    schema = pa.schema([("size", pa.int32()), ("line", pa.binary()), ("tag", pa.string()), ("level", pa.int32()), ("n", pa.int64())])
    names = pa.array(["doc", *(f"w{k}" for k in range(1, CLASSES + 1))])

    def told(size, lines, n):
        small = lines.max(1, initial=0) < 256
        for mine, kind in ((small, "u1"), (~small, "<u4")):
            some = lines[mine]
            if len(some):
                width = CLASSES * np.dtype(kind).itemsize
                raw = pa.FixedSizeBinaryArray.from_buffers(pa.binary(width), len(some), [None, pa.py_buffer(some.astype(kind).tobytes())]).cast(pa.binary())
                last = np.where(some.any(1), CLASSES - np.argmax(some[:, ::-1] > 0, 1), 0)
                t = pa.RecordBatch.from_arrays([pa.array(np.full(len(some), size or 0, np.int32)), raw, names.take(pa.array(last)), pa.array((1 + some.sum(1, dtype=np.int64)).astype(np.int32)), pa.array(n[mine])], schema=schema)
                for k in range(0, t.num_rows, 1 << 16):
                    yield t.slice(k, 1 << 16)

    @_sparing
    def run(batches):
        held = {size: ([], []) for size in sizes}
        for b in batches:
            text = b.column(0)
            bytes_ = np.cumsum(np.append(0, pc.binary_length(text).fill_null(0).to_numpy()))
            lo = 0
            while lo < len(text):
                hi = max(lo + 1, int(np.searchsorted(bytes_, bytes_[lo] + SLICE_BYTES, "right")) - 1)
                for size, (lines, n) in _line_counts(text.slice(lo, hi - lo), sizes).items():
                    held[size][0].append(lines)
                    held[size][1].append(n)
                    if sum(map(len, held[size][1])) >= 4 * HELD_PATHS:
                        one = _gathered(*held[size])
                        held[size] = ([one[0]], [one[1]])
                        if len(one[1]) >= HELD_PATHS:
                            yield from told(size, *one)
                            held[size] = ([], [])
                lo = hi
        for size, (lines, n) in held.items():
            if n:
                yield from told(size, *_gathered(lines, n))

    made = load(spark, sf_dir, "documents").select("text").mapInArrow(run, "size int, line binary, tag string, level int, n long")
    return made.groupBy("size", "line", "tag", "level").agg(F.sum("n").alias("n"))


def word_paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Of word_trees."""

    @_sparing
    def run(batches):
        for b in batches:
            lines = [np.frombuffer(x, "u1" if len(x) == CLASSES else "<u4").tolist() for x in b.column(0).to_pylist()]
            paths = ["doc" + "".join(f"{SEP}w{k}" * c for k, c in enumerate(line, 1) if c) for line in lines]
            yield pa.RecordBatch.from_arrays([pa.array(paths, pa.string()), *b.columns[1:]], ["path", "tag", "level", "n"])

    return word_lines(spark, sf_dir).select("line", "tag", "level", "n").mapInArrow(run, PATHS)


catalog_tree.paths, page_dom.paths, word_trees.paths = catalog_paths, page_paths, word_paths


def path_statistics(spark: SparkSession, sf_dir: str, builds) -> list[tuple[str, DataFrame]]:
    """(document, (tag, level, elements, paths)) of each builder; texts are read once, whatever is asked of them."""
    sizes = [s for b, s in ((word_trees, SEGMENT_WORDS), (whole_word_trees, None)) if b in builds]
    lines = word_lines(spark, sf_dir, tuple(sizes)).groupBy("size", "tag", "level").agg(F.sum("n").alias("elements"), F.count("*").alias("paths")) if sizes else None
    if len(sizes) > 1:
        lines = stored(lines, "lines")  # a row for each tag and level
    out = []
    for build in builds:
        if build in (word_trees, whole_word_trees):
            of = lines.where(F.col("size") == (SEGMENT_WORDS if build is word_trees else 0)).drop("size")
        else:
            if hasattr(build, "paths"):
                paths = build.paths(spark, sf_dir).withColumn("at", F.lit(0))
            else:  # tags may be null, and are not in paths then: a path counts once
                paths = build(spark, sf_dir).groupBy("path", "tag", "level").agg(F.count("*").alias("n"))
                paths = paths.groupBy("path").agg(F.collect_list(F.struct("tag", "level", "n")).alias("x")).select(F.posexplode("x").alias("at", "x")).select("at", "x.*")
            of = paths.groupBy("tag", "level").agg(F.sum("n").alias("elements"), F.count_if(F.col("at") == 0).alias("paths"))
        out.append((build.__name__, of))
    return out
