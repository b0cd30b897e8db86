"""The set-oriented holistic join: the plan for scale.

Root-to-leaf query paths are matched against the dictionary of label paths; where a leaf's label
embeds the query path, its ancestors array holds the whole path solution, so path solutions come
from a scan of the leaf streams alone. Semi-joins on shared prefixes then remove every path that is in no match,
and equi-joins assemble the tuples.
"""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from grove.model import SEP, Scheme, Twig, renamed
from grove.operators.holistic import lookahead_twig_join, merge_paths, multi_stream_twig_join, path_holistic_join, tag_holistic_join
from grove.operators.structural import binary_decomposition_join, count_by_root, has_match, node_elements
from grove.plans.schemes import assign_streams, build_catalog, prune_relational


def embeddings(label: list[str], line) -> list[list[int]]:
    """All ways to place the query nodes of a root-to-leaf line on the levels of a label that ends in the leaf."""
    out = [[]]
    for n in line:
        nxt = []
        for e in out:
            lo = e[-1] if e else 0
            levels = range(lo + 1, len(label) + 1) if n.axis == "ad" or not e else [lo + 1]
            nxt += [[*e, k] for k in levels if k <= len(label) and label[k - 1] == n.tag]
        out = nxt
    return [e for e in out if e[-1] == len(label)]


def path_solutions(elements: DataFrame, twig: Twig) -> dict[str, DataFrame]:
    """By leaf: (doc_id and one column per node of its line). No join but that with the embeddings of the labels."""
    out = {}
    for leaf in twig.leaves():
        line = twig.path_to(leaf.tag)
        mine = node_elements(elements, twig, leaf.tag)

        def run(batches, line=line):
            for b in batches:
                found = [(p, e) for p in b.column(0).to_pylist() for e in embeddings(p.split(SEP), line)]
                yield pa.RecordBatch.from_arrays([pa.array([p for p, _ in found], pa.string()), pa.array([e for _, e in found], pa.list_(pa.int32()))], ["path", "levels"])

        embed = mine.select("path").distinct().mapInArrow(run, "path string, levels array<int>")
        df = mine.select("doc_id", "anc", "path").join(embed, "path").select("doc_id", *[F.col("anc")[F.col("levels")[k] - 1].alias(n.tag) for k, n in enumerate(line)])
        for n in line[:-1]:
            if n.value is not None:
                keys = node_elements(elements, twig, n.tag).select("doc_id", F.col("start_pos").alias(n.tag))
                df = df.join(keys, ["doc_id", n.tag], "left_semi")
        out[leaf.tag] = df
    return out


def reduce_paths(paths: dict[str, DataFrame], twig: Twig) -> dict[str, DataFrame]:
    """Full reducer on the shared prefixes, backward and forward over the leaves in pre-order: what stays is in a match."""
    leaves = [n.tag for n in twig.leaves()]
    out = dict(paths)

    def shared(a, b):
        return [c for c in out[a].columns if c in out[b].columns]

    # the join tree: each leaf hangs on the earlier leaf that shares most of its line
    hang = {leaves[i]: max(leaves[:i], key=lambda a: len(shared(a, leaves[i]))) for i in range(1, len(leaves))}
    for leaf in reversed(leaves[1:]):
        on = shared(hang[leaf], leaf)
        out[hang[leaf]] = out[hang[leaf]].join(out[leaf].select(*on), on, "left_semi")
    for leaf in leaves[1:]:
        on = shared(hang[leaf], leaf)
        out[leaf] = out[leaf].join(out[hang[leaf]].select(*on), on, "left_semi")
    return out


def set_twig_join(elements: DataFrame, twig: Twig, reduce_first: bool = True) -> DataFrame:
    """All matches (doc_id, one start per node)."""
    paths = path_solutions(elements, twig)
    return merge_paths(reduce_paths(paths, twig) if reduce_first else paths, twig)


def match_twig(elements: DataFrame, twig: Twig, method: str = "auto", want: str = "matches", max_streams: int = 150) -> DataFrame | bool:
    """Dispatcher. want: matches; count (by root element); exists; paths or measures (of a cursor join).

    auto: counts and existence never build tuples; matches of a path are its path solutions, without a merge; other
    matches are made by the set plan. What only a cursor join has runs on prefix paths if at most max_streams of them are useful, else on
    levels. By name: set, cursor, binary, tag, lookahead, path. A repeated tag goes to the binary decomposition.
    """
    if want == "count":
        return count_by_root(elements, twig)
    if want == "exists":
        return has_match(elements, twig)
    if len(set(twig.tags)) < len(twig.tags):
        return binary_decomposition_join(*with_names(elements, twig))
    plain = {"tag": tag_holistic_join, "lookahead": lookahead_twig_join, "path": path_holistic_join}
    if method in plain:
        return plain[method](elements, twig, collect=want)
    if method == "binary":
        return binary_decomposition_join(elements, twig)
    if want == "matches" and method in ("auto", "set"):
        return path_solutions(elements, twig)[twig.leaves()[0].tag] if not twig.branches() else set_twig_join(elements, twig)
    catalog = build_catalog(assign_streams(elements.where(F.col("tag").isin(twig.tags)), Scheme.PREFIX_PATH))
    few = prune_relational(catalog, twig).limit(max_streams + 1).count() <= max_streams
    return multi_stream_twig_join(elements, twig, Scheme.PREFIX_PATH if few else Scheme.TAG_LEVEL, collect=want)


def with_names(elements: DataFrame, twig: Twig) -> tuple[DataFrame, Twig]:
    """A twig in which a tag repeats, and elements, both with the further nodes of a tag under names of their own."""
    named, tags = renamed(twig)
    copies = F.create_map(*[x for t in set(tags.values()) for x in (F.lit(t), F.array(*[F.lit(n) for n, of in tags.items() if of == t]))])
    return elements.where(F.col("tag").isin(*set(tags.values()))).withColumn("tag", F.explode(F.element_at(copies, F.col("tag")))), named


def redundancy(emitted: DataFrame, twig: Twig, matches: DataFrame) -> DataFrame:
    """(leaf, paths, useful): paths emitted by a cursor join and those that occur in a match."""
    rows = None
    for leaf in twig.leaves():
        names = [n.tag for n in twig.path_to(leaf.tag)]
        mine = emitted.where(F.col("leaf") == leaf.tag).select("doc_id", *[F.col("starts")[k].alias(t) for k, t in enumerate(names)])
        used = mine.join(matches.select("doc_id", *names).distinct().withColumn("used", F.lit(1)), ["doc_id", *names], "left")
        one = used.agg(F.count("*").alias("paths"), F.count("used").alias("useful")).select(F.lit(leaf.tag).alias("leaf"), "paths", "useful")
        rows = one if rows is None else rows.union(one)
    return rows
