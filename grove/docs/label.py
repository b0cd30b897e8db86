"""Region labels, and label predicates as column expressions."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from grove.model import ELEMENTS, SEP
from grove.sources.elements import stored


def is_descendant(a: str, b: str) -> Column:
    """b lies below a (aliases of two ELEMENTS frames)."""
    return (F.col(f"{a}.doc_id") == F.col(f"{b}.doc_id")) & (F.col(f"{b}.start_pos") > F.col(f"{a}.start_pos")) & (F.col(f"{b}.end_pos") < F.col(f"{a}.end_pos"))


def is_child(a: str, b: str) -> Column:
    return (F.col(f"{a}.doc_id") == F.col(f"{b}.doc_id")) & (F.col(f"{b}.parent_start") == F.col(f"{a}.start_pos"))


def edge_holds(a: str, b: str, axis: str) -> Column:
    return is_child(a, b) if axis == "pc" else is_descendant(a, b)


def from_nested(tree, doc_id: int = 0) -> list[tuple]:
    """ELEMENTS rows of a literal ('tag1', [children]); the key is the name, the tag its letters."""
    rows, clock = [], 0

    def walk(node, level, parent, path, anc):
        nonlocal clock
        name, kids = node if isinstance(node, tuple) else (node, [])
        tag = name.rstrip("0123456789")
        clock += 1
        start = clock
        here, anc, at = f"{path}{SEP}{tag}" if path else tag, [*anc, start], len(rows)
        rows.append(None)
        for k in kids:
            walk(k, level + 1, start, here, anc)
        if kids:
            clock += 1
        rows[at] = (doc_id, start, clock, level, tag, parent, here, anc, name, None)

    walk(tree, 1, None, "", [])
    return rows


def parse_literal(text: str):
    """'a1(b1, c1(d1))' -> nested tuples."""
    def node(i):
        j = i
        while j < len(text) and text[j] not in "(), ":
            j += 1
        name, kids = text[i:j], []
        if j < len(text) and text[j] == "(":
            j += 1
            while text[j] != ")":
                k, j = node(j)
                kids.append(k)
                while text[j] in ", ":
                    j += 1
            j += 1
        return (name, kids), j

    return node(0)[0]


def label_events(events: DataFrame) -> DataFrame:
    """Labels documents given as open and close events: rows (doc_id, seq, kind, tag, node_key, value), kind 'open' or 'close'.

    Set-oriented: an element's level is a running sum over its document's events, it closes with the next close
    on its level, and a tick passes at each opening and at each close that does not directly follow its own opening.
    Unclosed elements close at the end of their document.
    """
    order = Window.partitionBy("doc_id").orderBy("seq")
    opens = F.col("kind") == "open"
    e = events.withColumn("after", F.sum(F.when(opens, 1).otherwise(-1)).over(order.rowsBetween(Window.unboundedPreceding, 0)))
    e = e.withColumn("level", F.when(opens, F.col("after")).otherwise(F.col("after") + 1).cast("int"))
    direct = ~opens & (F.lag("kind").over(order) == "open")
    e = e.withColumn("tick", F.sum(F.when(direct, 0).otherwise(1)).over(order.rowsBetween(Window.unboundedPreceding, 0)))
    e = e.withColumn("still", F.last("after").over(order.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))).withColumn("ticks", F.max("tick").over(Window.partitionBy("doc_id")))
    leaf_last = opens & F.lead("kind").over(order).isNull()
    e = e.withColumn("closes", F.lead("tick").over(Window.partitionBy("doc_id", "level").orderBy("seq"))).withColumn("leaf_last", leaf_last)
    opened = e.where(opens)
    # what is open at the end closes from the deepest up; a last element without content is a leaf of one tick
    late = F.when(F.col("leaf_last"), F.col("tick")).otherwise(F.col("ticks") + F.col("still") - F.col("level") + 1 - F.max(F.col("leaf_last").cast("int")).over(Window.partitionBy("doc_id")))
    labelled = opened.select("doc_id", "seq", F.col("tick").cast("long").alias("start_pos"), F.coalesce("closes", late).cast("long").alias("end_pos"), "level", "tag", "node_key", "value")
    depth = labelled.agg(F.max("level")).first()[0] or 1
    line = F.array(*[F.last(F.when(F.col("level") == k, F.struct("start_pos", "tag")), ignorenulls=True).over(order.rowsBetween(Window.unboundedPreceding, 0)) for k in range(1, depth + 1)])
    out = labelled.withColumn("line", F.slice(line, F.lit(1), F.col("level")))
    return out.select("doc_id", "start_pos", "end_pos", "level", "tag", F.try_element_at("line", F.lit(-2))["start_pos"].alias("parent_start"), F.array_join("line.tag", SEP).alias("path"), F.col("line.start_pos").alias("anc"), "node_key", "value")


UNIT_ROWS = 1 << 18  # rows in document order that are labelled as one array


def _units(schema: pa.Schema):
    """Labels runs of rows that come in document order, as if each run were all; the last row of a run sums it up (its ``unit_ticks`` is not null)."""

    def run(batches):
        task, unit, parts, held = TaskContext.get().partitionId(), 0, [], 0
        for b in batches:
            if b.num_rows:
                parts.append(b)
                held += b.num_rows
            if held >= UNIT_ROWS:
                yield from label(parts, (task << 32) + unit)
                unit, parts, held = unit + 1, [], 0
        if parts:
            yield from label(parts, (task << 32) + unit)

    def label(parts, unit):
        t = pa.Table.from_batches(parts).combine_chunks()
        lv = t["level"].to_numpy().astype(np.int64)
        n, depth = len(lv), int(lv.max())
        ticks = np.ones(n, np.int64)
        ticks[:-1] += lv[1:] > lv[:-1]
        at = np.cumsum(ticks) - ticks - lv + 2
        up, after = np.zeros((n, depth), np.int64), np.full(n, n)
        ups, downs = np.zeros(depth, np.int64), np.full(depth, -1)
        row = np.arange(n)
        for k in range(1, depth + 1):
            on = lv == k
            last = np.maximum.accumulate(np.where(on, row, -1))
            up[:, k - 1] = np.where(last >= 0, at[last], _NONE)
            ups[k - 1] = at[last[-1]] if last[-1] >= 0 else _NONE
            first = np.minimum.accumulate(np.where(lv <= k, row, n)[::-1])[::-1]
            downs[k - 1] = first[0]
            after[on] = np.append(first[1:], n)[on]
        mask = np.arange(depth) < lv[:, None]
        none = lambda v, gone: pa.array(v, pa.int64(), mask=gone)
        values = up[mask]
        anc = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(lv)]), pa.int32()), none(values, values == _NONE))
        open_end = after == n
        follow = np.minimum(after, n - 1)
        cols = [*[t[c].combine_chunks() if isinstance(t[c], pa.ChunkedArray) else t[c] for c in t.schema.names], pa.array(np.full(n, unit)), pa.array(at), anc, none(at[follow], open_end), none(lv[follow], open_end)]
        null = [pa.nulls(n, f.type) for f in list(schema)[len(cols):]]
        yield pa.RecordBatch.from_arrays([*cols, *null], schema=schema)
        d = np.minimum(downs, n - 1)
        sums = [pa.nulls(1, f.type) for f in list(schema)[: len(t.schema.names)]]
        yield pa.RecordBatch.from_arrays([*sums, pa.array([unit]), pa.nulls(1, pa.int64()), pa.nulls(1, anc.type), pa.nulls(1, pa.int64()), pa.nulls(1, pa.int64()),
                                          pa.array([int(ticks.sum())]), pa.array([int(lv[0])]), pa.array([int(lv[-1])]), pa.array([[None if v == _NONE else int(v) for v in ups]], pa.list_(pa.int64())),
                                          pa.array([[None if x == n else int(at[y]) for x, y in zip(downs, d, strict=True)]], pa.list_(pa.int64())),
                                          pa.array([[None if x == n else int(lv[y]) for x, y in zip(downs, d, strict=True)]], pa.list_(pa.int64()))], schema=schema)

    return run


_NONE = np.iinfo(np.int64).min


def label_hierarchy(nodes: DataFrame) -> DataFrame:
    """Labels a forest given by keys: rows (doc_id, ord array<bigint>, tags array<string>, node_key, value).

    ord holds the sibling numbers from the root down, so document order is the order of the arrays.
    In that order the levels alone make the tree: an element is inner if the next row lies deeper, its
    ancestor on level k is the last row there so far, and it closes just before the next row that is
    not deeper, less the closings of elements around it. Rows are range-partitioned and sorted once, and runs of
    them labelled as arrays. What crosses runs is one row for each, summed up by windows over
    those rows and joined back. All documents run on one clock; a document's own starts at its root.
    """
    nodes = nodes.select("doc_id", "ord", F.size("ord").alias("level"), F.element_at("tags", -1).alias("tag"), F.array_join("tags", SEP).alias("path"), "node_key", "value")
    fields = "doc_id long, level int, tag string, path string, node_key string, value string, unit long, at long, up array<long>, next_at long, next_level long, unit_ticks long, first long, last long, ups array<long>, downs_at array<long>, downs_level array<long>"
    long, text = pa.int64(), pa.string()
    kinds = {"long": long, "int": pa.int32(), "string": text, "array<long>": pa.list_(long)}
    schema = pa.schema([(f.split()[0], kinds[f.split()[1]]) for f in fields.split(", ")])
    ranged = nodes.repartitionByRange("doc_id", "ord").sortWithinPartitions("doc_id", "ord").drop("ord")
    local = stored(ranged.mapInArrow(_units(schema), fields), "labelled")
    units = local.where("unit_ticks is not null")
    depth = units.agg(F.max(F.size("ups"))).first()[0] or 1
    levels = range(1, depth + 1)
    so_far = Window.unboundedPreceding
    line, rest = Window.partitionBy(F.lit(0)).orderBy("unit"), Window.partitionBy(F.lit(0)).orderBy(F.desc("unit"))
    cut = units.withColumn("span", F.col("unit_ticks") + F.coalesce(F.lead("first").over(line) > F.col("last"), F.lit(False)).cast("long"))
    cut = cut.withColumn("offset", F.coalesce(F.sum("span").over(line.rowsBetween(so_far, -1)), F.lit(0).cast("long"))).withColumn("end", F.max(F.col("offset") + F.col("span")).over(Window.partitionBy(F.lit(0))))
    # levels that a run does not reach: what it says of its deepest holds for them, as every row is less deep
    said = lambda c, k: F.when(F.size(c) >= k, F.get(c, F.lit(k - 1))).otherwise(F.element_at(c, -1))
    down = lambda k: F.struct((said("downs_at", k) + F.col("offset")).alias("at"), said("downs_level", k).alias("level"))
    earlier = F.array(*[F.last(F.get("ups", F.lit(k - 1)) + F.col("offset"), ignorenulls=True).over(line.rowsBetween(so_far, -1)) for k in levels]).alias("open")
    later = F.array(*[F.last(F.when(down(k)["at"].isNotNull(), down(k)), ignorenulls=True).over(rest.rowsBetween(so_far, -1)) for k in levels]).alias("after")
    cut = cut.select("unit", "offset", "end", earlier, later)
    out = local.where("unit_ticks is null").join(cut, "unit")
    follows = F.coalesce(F.when(F.col("next_at").isNotNull(), F.struct((F.col("next_at") + F.col("offset")).alias("at"), F.col("next_level").alias("level"))),
                         F.get("after", F.col("level") - 1), F.struct((F.col("end") + 1).alias("at"), F.lit(1).cast("long").alias("level")))
    out = out.withColumn("follows", follows).withColumn("line", F.zip_with("up", F.slice("open", F.lit(1), F.col("level")), lambda own, carried: F.coalesce(own + F.col("offset"), carried)))
    base = F.col("line")[0] - 1
    return out.select(
        "doc_id", (F.col("at") + F.col("offset") - base).alias("start_pos"), (F.col("follows.at") - F.col("level") + F.col("follows.level") - 1 - base).alias("end_pos"), "level", "tag",
        (F.try_element_at("line", F.lit(-2)) - base).alias("parent_start"), "path", F.transform("line", lambda x: x - base).alias("anc"), "node_key", "value")


def literal_elements(spark, text: str, doc_id: int = 0) -> DataFrame:
    return spark.createDataFrame(from_nested(parse_literal(text), doc_id), ELEMENTS)
