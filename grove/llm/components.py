"""Connected components by randomised contraction: every step is a grouped minimum and two equi-joins."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .store import materialise

LAST_EDGES = 15_000  # so few edges that are left are solved by one task


def union_find(batches):
    """(node, root) of the edges of one small table."""
    parent: dict[int, int] = {}

    def find(x):
        while parent.setdefault(x, x) != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    for b in batches:
        for x, y in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
            x, y = find(x), find(y)
            if x != y:
                parent[max(x, y)] = min(x, y)
    nodes = sorted(parent)
    yield pa.RecordBatch.from_arrays([pa.array(nodes, pa.int64()), pa.array(np.array([find(x) for x in nodes], np.int64))], ["node", "leader"])


def connected_components(edges: DataFrame, tag: str = "cc") -> DataFrame:
    """edges (a, b) -> (node, root) for every node that has an edge; roots are arbitrary members.

    Each round every node joins the neighbour (or itself) that a fresh hash ranks first, and
    edges are contracted to those leaders. A constant share of the nodes goes each round, a hub
    of any degree included, so rounds grow with the logarithm of the edges. Hubs are met by
    partial aggregation and by joins that adaptive execution can split. The last few edges, at most
    LAST_EDGES, are solved in one task. No edge: an empty table.
    """
    edges = materialise(edges.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).where("a <> b").distinct(), f"{tag}-edges")
    nodes = edges.select(F.col("a").alias("node")).union(edges.select("b")).distinct()
    mapping = None
    step = 0
    while edges.take(1):
        both = edges.union(edges.select("b", "a"))
        rank = lambda c: F.struct(F.xxhash64(F.lit(step), F.col(c)).alias("h"), F.col(c).alias("id"))
        last = edges.count() <= LAST_EDGES
        if last:
            lead = edges.coalesce(1).mapInArrow(union_find, "node long, leader long")
        else:
            lead = both.groupBy(F.col("a").alias("node")).agg(F.min(rank("b")).alias("best")).select(
                "node", F.least(F.col("best"), rank("node")).getField("id").alias("leader"))
        lead = materialise(lead, f"{tag}-lead{step}")
        if mapping is None:
            mapping = lead.select("node", F.col("leader").alias("root"))
        else:
            mapping = mapping.join(lead.withColumnRenamed("node", "root"), "root", "left").select(
                "node", F.coalesce("leader", "root").alias("root"))
        mapping = materialise(mapping, f"{tag}-map{step}")
        if last:
            break
        to = lambda side: lead.select(F.col("node").alias(side), F.col("leader").alias(f"to_{side}"))
        edges = edges.join(to("a"), "a").join(to("b"), "b").select(
            F.least("to_a", "to_b").alias("a"), F.greatest("to_a", "to_b").alias("b")).where("a <> b").distinct()
        edges = materialise(edges, f"{tag}-edges{step}")
        step += 1
    return mapping if mapping is not None else nodes.select("node", F.col("node").alias("root"))
