"""Structural joins, the binary decomposition baseline, brute force, and answers without tuples."""

from __future__ import annotations

from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from grove.docs.label import edge_holds
from grove.model import Twig


def node_elements(elements: DataFrame, twig: Twig, tag: str) -> DataFrame:
    n = next(x for x in twig.nodes() if x.tag == tag)
    df = elements.where(F.col("tag") == tag)
    return df.where(F.col("value") == n.value) if n.value is not None else df


def structural_join(above: DataFrame, below: DataFrame, axis: str = "ad", how: str = "anc", bin_width: int = 4096) -> DataFrame:
    """(doc_id, a, d) of all pairs. P-C is an equi-join on the parent. A-D: through the ancestor arrays (an
    equi-join), through position bins, or as a range condition inside a document."""
    a = above.select("doc_id", F.col("start_pos").alias("a"), F.col("end_pos").alias("a_end"))
    d = below.select("doc_id", F.col("start_pos").alias("d"), "parent_start", "anc")
    if axis == "pc":
        return a.join(d.withColumnRenamed("parent_start", "p"), (a["doc_id"] == d["doc_id"]) & (F.col("a") == F.col("p"))).select(a["doc_id"], "a", "d")
    if how == "anc":
        up = d.select("doc_id", "d", F.explode(F.slice("anc", 1, F.size("anc") - 1)).alias("a"))
        return a.join(up, ["doc_id", "a"]).select("doc_id", "a", "d")
    if how == "bins":
        bins = a.withColumn("bin", F.explode(F.sequence(F.floor(F.col("a") / bin_width), F.floor(F.col("a_end") / bin_width))))
        return bins.join(d.withColumn("bin", F.floor(F.col("d") / bin_width)), ["doc_id", "bin"]).where("d > a and d < a_end").select("doc_id", "a", "d")
    return a.join(d, "doc_id").where("d > a and d < a_end").select("doc_id", "a", "d")


def structural_semi(above: DataFrame, below: DataFrame, axis: str = "ad", anti: bool = False) -> DataFrame:
    """Elements of ``above`` with (or without) an element of ``below`` under them."""
    if axis == "pc":
        keys = below.select("doc_id", F.col("parent_start").alias("start_pos"))
    else:
        keys = below.select("doc_id", F.explode(F.slice("anc", 1, F.size("anc") - 1)).alias("start_pos"))
    return above.join(keys.distinct(), ["doc_id", "start_pos"], "left_anti" if anti else "left_semi")


def binary_decomposition_join(elements: DataFrame, twig: Twig, how: str = "anc") -> DataFrame:
    """Baseline: one structural join per edge, stitched in pre-order."""
    if not twig.edges():
        return node_elements(elements, twig, twig.root.tag).select("doc_id", F.col("start_pos").alias(twig.root.tag))
    pairs = [structural_join(node_elements(elements, twig, p), node_elements(elements, twig, c), axis, how).select("doc_id", F.col("a").alias(p), F.col("d").alias(c)) for p, c, axis in twig.edges()]
    return reduce(lambda x, y: x.join(y, [c for c in x.columns if c in y.columns]), pairs).select("doc_id", *twig.tags)


def decomposition_pairs(elements: DataFrame, twig: Twig) -> DataFrame:
    """(edge, pairs): sizes of the decomposition's intermediate results."""
    parts = [structural_join(node_elements(elements, twig, p), node_elements(elements, twig, c), axis).agg(F.count("*").alias("pairs")).select(F.lit(f"{p}{'/' if axis == 'pc' else '//'}{c}").alias("edge"), "pairs") for p, c, axis in twig.edges()]
    return reduce(DataFrame.union, parts)


def brute_force_twig(elements: DataFrame, twig: Twig) -> DataFrame:
    """Theta joins inside each document: for tests."""
    out = node_elements(elements, twig, twig.root.tag).alias(twig.root.tag)
    for p, c, axis in twig.edges():
        out = out.join(node_elements(elements, twig, c).alias(c), edge_holds(p, c, axis))
    return out.select(F.col(f"{twig.root.tag}.doc_id").alias("doc_id"), *[F.col(f"{t}.start_pos").alias(t) for t in twig.tags])


def match_nodes(elements: DataFrame, twig: Twig, ret: str) -> DataFrame:
    """Distinct elements of one query node that take part in a match: semi-joins only, up and then down to the node."""
    alive = {}
    for n in reversed(twig.nodes()):
        df = node_elements(elements, twig, n.tag)
        for c in n.children:
            df = structural_semi(df, alive[c.tag], c.axis)
        alive[n.tag] = df
    line = twig.path_to(ret)
    df = alive[line[0].tag]
    for n in line[1:]:
        pairs = structural_join(df, alive[n.tag], n.axis).select("doc_id", F.col("d").alias("start_pos")).distinct()
        df = alive[n.tag].join(pairs, ["doc_id", "start_pos"], "left_semi")
    return df


def count_by_root(elements: DataFrame, twig: Twig) -> DataFrame:
    """(doc_id, start_pos, matches) of each root element, by sums up the twig and products over its arms; no tuple is built."""

    def below(node):
        df = node_elements(elements, twig, node.tag).select("doc_id", "start_pos", "parent_start", "anc", F.lit(1).cast("long").alias("matches"))
        for c in node.children:
            kids = below(c)
            key = F.col("parent_start") if c.axis == "pc" else F.explode(F.slice("anc", 1, F.size("anc") - 1))
            sums = kids.select("doc_id", key.alias("start_pos"), F.col("matches").alias("m")).groupBy("doc_id", "start_pos").agg(F.sum("m").alias("m"))
            df = df.join(sums, ["doc_id", "start_pos"]).withColumn("matches", F.col("matches") * F.col("m")).drop("m")
        return df

    return below(twig.root).select("doc_id", "start_pos", "matches")


def count_dealt(elements: DataFrame, twig: Twig) -> DataFrame:
    """count_by_root where the elements of a document come together and in order of start: sums below an element are differences of running sums, so
    depth costs nothing and nothing is shuffled. Counts that a long cannot hold are an error."""
    nodes = twig.nodes()
    number = {n.tag: k for k, n in enumerate(nodes)}
    if any(n.value is not None for n in nodes):
        raise ValueError("values are not tested here")

    def count(parts):
        t = pa.Table.from_batches(parts).combine_chunks()
        doc, start, end, up, code = (t.column(k).fill_null(0).to_numpy() for k in range(5))
        lost = t.column(0).is_null().to_numpy()
        new = np.ones(len(doc), bool)
        new[1:] = (doc[1:] != doc[:-1]) | (lost[1:] != lost[:-1])
        base = (np.cumsum(new) - 1) * (int(end.max(initial=0)) + 2)  # documents one behind the other on one line
        at, close, above = base + start, base + end, base + up
        found: dict = {}
        for n in reversed(nodes):
            mine = np.flatnonzero(code == number[n.tag])
            m, about = np.ones(len(mine), np.int64), np.ones(len(mine))
            for c in n.children:
                kids, their, near = found[c.tag]
                order = np.argsort(above[kids], kind="stable") if c.axis == "pc" else np.arange(len(kids))
                place = (above if c.axis == "pc" else at)[kids][order]
                lo, hi = np.searchsorted(place, at[mine], "left" if c.axis == "pc" else "right"), np.searchsorted(place, at[mine] if c.axis == "pc" else close[mine], "right")
                sums, guess = np.append(0, np.cumsum(their[order])), np.append(0.0, np.cumsum(near[order]))
                about = about * (guess[hi] - guess[lo])
                if (about > 9e18).any():
                    raise OverflowError(f"more than 2^63 matches below one {n.tag}")
                m = m * (sums[hi] - sums[lo])
            found[n.tag] = mine, m, about
        mine, m, _ = found[twig.root.tag]
        mine, m = mine[m > 0], m[m > 0]
        return pa.RecordBatch.from_arrays([pa.array(doc[mine], mask=lost[mine]), pa.array(start[mine]), pa.array(m)], ["doc_id", "start_pos", "matches"])

    def run(batches):
        held = []
        for b in batches:
            if not b.num_rows:
                continue
            doc, last = b.column(0), b.column(0)[-1]
            other = np.flatnonzero(~(doc.is_null() if last.as_py() is None else pc.fill_null(pc.equal(doc, last), False)).to_numpy(zero_copy_only=False))
            cut = int(other[-1]) + 1 if len(other) else 0  # the last document may go on
            if cut or held and held[-1].column(0)[-1] != last:
                yield count([*held, b.slice(0, cut)])
                held = []
            held.append(b.slice(cut))
        if held:
            yield count(held)

    code = F.array_position(F.array(*[F.lit(n.tag) for n in nodes]), F.col("tag")).cast("int") - 1
    rows = elements.where(F.col("tag").isin(*number)).select("doc_id", "start_pos", "end_pos", "parent_start", code.alias("code"))
    return rows.mapInArrow(run, "doc_id long, start_pos long, matches long")


def has_match(elements: DataFrame, twig: Twig) -> bool:
    return bool(count_by_root(elements, twig).take(1))
