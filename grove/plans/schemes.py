"""Streaming schemes, the stream catalog and relations between streams."""

from __future__ import annotations

import uuid

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from grove.model import SEP, Custom, Scheme, Twig
from grove.sources.elements import shared_dir


def stream_column(scheme: Scheme) -> Column:
    if scheme is Scheme.TAG:
        return F.col("tag")
    if scheme is Scheme.TAG_LEVEL:
        return F.concat_ws("@", "tag", "level")
    if scheme is Scheme.PREFIX_PATH:
        return F.col("path")
    raise ValueError("bisimulation classes are computed by bisimulation()")


def check_custom(elements: DataFrame, scheme: Custom) -> None:
    """Raises if a stream of the scheme has several tags."""
    bad = elements.groupBy(scheme.column).agg(F.count_distinct("tag").alias("n")).where("n > 1").take(1)
    if bad:
        raise ValueError(f"stream {bad[0][0]!r} has several tags")


def assign_streams(elements: DataFrame, scheme: Scheme | Custom) -> DataFrame:
    """Adds stream_id."""
    if isinstance(scheme, Custom):
        return elements.withColumn("stream_id", F.col(scheme.column).cast("string"))
    if scheme is Scheme.BISIM:
        return bisimulation(elements)
    return elements.withColumn("stream_id", stream_column(scheme))


def bisimulation(elements: DataFrame, max_rounds: int | None = None) -> DataFrame:
    """Forward and backward bisimulation classes, to the fix-point or for max_rounds rounds.

    The backward half starts from the path. Each round refines a class by its parent's class and by the
    set of its children's; the fix-point is reached when no round makes more classes. Every round is
    written where spark.checkpoint.dir points, so lost executors cost one round.
    """
    spark = elements.sparkSession
    where = shared_dir(spark)

    def cut(df, k):
        path = f"{where}/bisim-{uuid.uuid4().hex}-{k}"
        df.write.parquet(path)
        return spark.read.parquet(path)

    state = cut(elements.select("doc_id", "start_pos", "parent_start", F.xxhash64("path").alias("c")), 0)
    classes, k = state.select("c").distinct().count(), 0
    while max_rounds is None or k < max_rounds:
        k += 1
        kids = state.where("parent_start is not null").groupBy("doc_id", F.col("parent_start").alias("start_pos")).agg(F.sort_array(F.collect_set("c")).alias("kids"))
        up = state.select("doc_id", F.col("start_pos").alias("parent_start"), F.col("c").alias("pc"))
        state = cut(state.join(kids, ["doc_id", "start_pos"], "left").join(up, ["doc_id", "parent_start"], "left").select(
            "doc_id", "start_pos", "parent_start", F.xxhash64("c", F.coalesce("kids", F.array().cast("array<bigint>")), F.coalesce("pc", F.lit(0))).alias("c")), k)
        now = state.select("c").distinct().count()
        if now == classes:
            break
        classes = now
    return elements.join(state.select("doc_id", "start_pos", F.concat_ws("#", F.lit("c"), "c").alias("stream_id")), ["doc_id", "start_pos"])


def build_catalog(streams: DataFrame) -> DataFrame:
    """One row per stream; far smaller than the data, and computed by one partial aggregate."""
    return streams.groupBy("stream_id").agg(
        F.first("tag").alias("tag"), F.min("level").alias("level"), F.first("path").alias("path"), F.count("*").alias("n_elements"),
        (F.count("*") * 24).alias("n_bytes"), F.min("start_pos").alias("min_start"), F.max("end_pos").alias("max_end"), F.count_distinct("tag").alias("n_tags"))


def is_refinement(streams: DataFrame, fine: Column, coarse: Column) -> bool:
    """Whether every fine stream lies in one coarse stream."""
    most = streams.groupBy(fine.alias("f")).agg(F.count_distinct(coarse).alias("n")).agg(F.max("n")).first()[0]
    return (most or 0) <= 1


def related(scheme: Scheme, parent: dict, child: dict, axis: str, class_edges=None) -> bool:
    """Whether the child stream can hold matches below the parent stream, by labels alone."""
    if scheme is Scheme.TAG:
        return True
    if scheme is Scheme.TAG_LEVEL:
        return child["level"] == parent["level"] + 1 if axis == "pc" else child["level"] > parent["level"]
    if scheme is Scheme.PREFIX_PATH:
        rest = child["path"].removeprefix(parent["path"] + SEP)
        return rest != child["path"] and (axis == "ad" or SEP not in rest)
    return (parent["stream_id"], child["stream_id"]) in class_edges[axis]


def class_edges(streams: DataFrame) -> dict[str, set]:
    """Edges and their closure between bisimulation classes."""
    up = streams.select("doc_id", F.col("start_pos").alias("parent_start"), F.col("stream_id").alias("p"))
    pc = {(r["p"], r["stream_id"]) for r in streams.join(up, ["doc_id", "parent_start"]).select("p", "stream_id").distinct().collect()}
    ad, todo, by = set(pc), list(pc), {}
    for a, b in pc:
        by.setdefault(a, set()).add(b)
    while todo:
        a, b = todo.pop()
        for c in by.get(b, ()):
            if (a, c) not in ad:
                ad.add((a, c))
                todo.append((a, c))
    return {"pc": pc, "ad": ad}


def prune_streams(rows: list[dict], twig: Twig, scheme: Scheme, edges=None, top_down: bool = True) -> tuple[dict[str, list[dict]], dict]:
    """Useful streams by node, and solution streams (stream, child node) -> ids; dynamic programming on the catalog.

    Bottom up a stream stays if each child edge has a useful solution stream; top down only what a
    useful stream of the parent reaches.
    """
    by_tag: dict[str, list[dict]] = {n.tag: [] for n in twig.nodes()}
    for r in rows:
        if r["tag"] in by_tag:
            by_tag[r["tag"]].append(r)
    solution: dict = {}
    for node in reversed(twig.nodes()):
        found = {c.tag: _solutions(scheme, by_tag[node.tag], by_tag[c.tag], c.axis, edges) for c in node.children}
        keep = [s for s in by_tag[node.tag] if all(s["stream_id"] in f for f in found.values())]
        for s in keep:
            for c, f in found.items():
                solution[s["stream_id"], c] = f[s["stream_id"]]
        by_tag[node.tag] = keep
    for node in twig.nodes() if top_down else []:
        for c in node.children:
            reach = {i for s in by_tag[node.tag] for i in solution[s["stream_id"], c.tag]}
            by_tag[c.tag] = [s for s in by_tag[c.tag] if s["stream_id"] in reach]
    return by_tag, solution


def _solutions(scheme, parents: list[dict], children: list[dict], axis: str, edges) -> dict:
    """Parent stream -> its solution streams among the children; parents without one are left out."""
    out: dict = {}
    if scheme is Scheme.PREFIX_PATH:  # each child names its possible parents, so no pairs are tried
        at = {p["path"]: p["stream_id"] for p in parents}
        for c in children:
            up = c["path"].split(SEP)
            for k in range(len(up) - 1, 0, -1) if axis == "ad" else range(len(up) - 1, max(0, len(up) - 2), -1):
                parent = at.get(SEP.join(up[:k]))
                if parent is not None:
                    out.setdefault(parent, []).append(c["stream_id"])
        return out
    for s in parents:
        hit = [c["stream_id"] for c in children if edge_satisfied(scheme, s, c, axis, edges)]
        if hit:
            out[s["stream_id"]] = hit
    return out


def edge_satisfied(scheme, parent: dict, child: dict, axis: str, edges=None) -> bool:
    """Whether two streams, as rows of the catalog, satisfy a query edge."""
    return scheme.related(parent, child, axis) if isinstance(scheme, Custom) else related(scheme, parent, child, axis, edges)


def solution_streams(catalog: DataFrame, twig: Twig, scheme: Scheme = Scheme.PREFIX_PATH) -> DataFrame:
    """(parent_stream, child_node, child_stream) for every edge, as a table: prefix paths by equi-joins on (proper) prefixes, levels by level."""
    out = None
    for p, c, axis in twig.edges():
        a = catalog.where(F.col("tag") == p).select(F.col("stream_id").alias("parent_stream"), F.col("path").alias("p_path"), F.col("level").alias("p_level"))
        b = catalog.where(F.col("tag") == c).select(F.col("stream_id").alias("child_stream"), "path", "level")
        if scheme is Scheme.PREFIX_PATH:
            found = a.join(_ups(b, axis, "child_stream"), F.col("p_path") == F.col("up"))
        elif scheme is Scheme.TAG_LEVEL:
            found = a.join(b, F.col("level") == F.col("p_level") + 1 if axis == "pc" else F.col("level") > F.col("p_level"))
        else:
            found = a.join(b)  # a tag is one stream: one row a side
        found = found.select("parent_stream", F.lit(c).alias("child_node"), "child_stream")
        out = found if out is None else out.union(found)
    return out


def _ups(df: DataFrame, axis: str, key: str = "stream_id") -> DataFrame:
    """(key, up): the path above each stream's, or for A-D each of them."""
    df = df.where(F.instr("path", SEP) > 0)
    if axis == "pc":
        return df.select(key, F.regexp_replace("path", "/[^/]*$", "").alias("up"))
    return df.select(key, F.explode(F.expr("transform(sequence(1, size(split(path, '/')) - 1), k -> array_join(slice(split(path, '/'), 1, k), '/'))")).alias("up"))


def useful_bottom_up(catalog: DataFrame, twig: Twig, scheme: Scheme = Scheme.PREFIX_PATH) -> DataFrame:
    """The first half of pruning alone: streams with a useful solution stream on every edge below."""
    return prune_relational(catalog, twig, scheme, top_down=False)


def prune_relational(catalog: DataFrame, twig: Twig, scheme: Scheme = Scheme.PREFIX_PATH, top_down: bool = True) -> DataFrame:
    """Useful streams as a table, for catalogs of any size: one semi-join per edge up, one down.

    On prefix paths a P-C edge is an equi-join on the path above, an A-D edge one on each proper prefix. On
    levels a P-C edge is one on the level and an A-D edge compares with the deepest child or the highest parent, a single row.
    """
    by = {n.tag: catalog.where(F.col("tag") == n.tag) for n in twig.nodes()}

    def above(parents, children, axis):
        """Parents with a solution among the children."""
        if scheme is Scheme.PREFIX_PATH:
            return parents.join(_ups(children, axis).select("up"), F.col("path") == F.col("up"), "left_semi")
        if scheme is Scheme.TAG_LEVEL and axis == "pc":
            return parents.join(children.select((F.col("level") - 1).alias("up")), F.col("level") == F.col("up"), "left_semi")
        one = children.agg(F.max("level").alias("most")).where("most is not null")
        return parents.join(F.broadcast(one), F.col("level") < F.col("most") if scheme is Scheme.TAG_LEVEL else F.lit(True), "left_semi")

    def below(parents, children, axis):
        if scheme is Scheme.PREFIX_PATH:
            hit = _ups(children, axis).join(parents.select(F.col("path").alias("up")), "up", "left_semi").select("stream_id").distinct()
            return children.join(hit, "stream_id", "left_semi")
        if scheme is Scheme.TAG_LEVEL and axis == "pc":
            return children.join(parents.select((F.col("level") + 1).alias("up")), F.col("level") == F.col("up"), "left_semi")
        one = parents.agg(F.min("level").alias("least")).where("least is not null")
        return children.join(F.broadcast(one), F.col("level") > F.col("least") if scheme is Scheme.TAG_LEVEL else F.lit(True), "left_semi")

    for node in reversed(twig.nodes()):
        for c in node.children:
            by[node.tag] = above(by[node.tag], by[c.tag], c.axis)
    for node in twig.nodes() if top_down else []:
        for c in node.children:
            by[c.tag] = below(by[node.tag], by[c.tag], c.axis)
    out = None
    for df in by.values():
        out = df if out is None else out.union(df)
    return out


def useful_in_tree(twig: Twig, start, end, level, node):
    """For the elements of one tree, or of several side by side, in document order: whether each is in a match. end: the last start inside an element; node: places in the twig's tags, or -1.

    One semi-join for each edge up and one down, as searches in sorted arrays.
    """
    number = {t: k for k, t in enumerate(twig.tags)}
    span = int(max(start.max(initial=0), end.max(initial=0))) + 2
    good = node >= 0
    of = lambda n: np.flatnonzero((node == number[n.tag]) & good)
    for n in reversed(twig.nodes()):
        for c in n.children:
            mine, kids, pc_ = of(n), of(c), c.axis == "pc"
            place = np.sort((level[kids] * span if pc_ else 0) + start[kids])
            base = (level[mine] + 1) * span if pc_ else np.zeros(len(mine), np.int64)
            at = np.searchsorted(place, base + start[mine], "right")
            good[mine] = np.append(place, np.iinfo(np.int64).max)[at] <= base + end[mine]
    for n in twig.nodes():
        for c in n.children:
            up, mine, pc_ = of(n), of(c), c.axis == "pc"
            if pc_:  # of those a level above, the last that starts before
                up = up[np.lexsort((start[up], level[up]))]
                place, want, reach = level[up] * span + start[up], (level[mine] - 1) * span, level[up] * span + end[up]
            else:  # of all that start before, the one that ends last
                place, want, reach = start[up], np.zeros(len(mine), np.int64), np.maximum.accumulate(end[up])
            at = np.searchsorted(place, want + start[mine], "left")
            good[mine] = np.append(-1, reach)[at] >= want + start[mine]
    return good


def useful_paths(paths: DataFrame, twig: Twig) -> DataFrame:
    """(path, n) of the useful prefix paths, for catalogs of any size: rows (path, tag, level, n), one for each path of the document, those of other tags too.

    The paths of a document make a tree, each below the path it extends, and a stream is useful if and only if it is in a match of the twig in that tree. It
    is cut at the outermost elements of the root's tag, and each part is sorted and reduced as arrays.
    """
    tags = F.split("path", SEP)
    at = F.array_position(tags, twig.root.tag).cast("int")
    parts = paths.where(at > 0).select("path", "tag", "level", "n", F.array_join(F.slice(tags, F.lit(1), at), SEP).alias("top"))

    def run(t: pa.Table) -> pa.Table:
        order = pc.sort_indices(pc.replace_substring(t["path"], SEP, "\0"))  # a path comes right before those that extend it
        t = t.take(order)
        level, n = t["level"].to_numpy().astype(np.int64), t.num_rows
        end = np.empty(n, np.int64)
        for v in np.unique(level):
            stops = np.minimum.accumulate(np.append(np.where(level <= v, np.arange(n), n), n)[::-1])[::-1]
            mine = np.flatnonzero(level == v)
            end[mine] = stops[mine + 1] - 1
        node = pc.fill_null(pc.index_in(t["tag"], pa.array(twig.tags)), -1).to_numpy().astype(np.int64)
        return t.filter(pa.array(useful_in_tree(twig, np.arange(n), end, level, node))).select(["path", "n"])

    return parts.groupBy("top").applyInArrow(run, "path string, n long")
