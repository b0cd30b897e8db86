"""Cursor joins on Spark: one run per document, level group or subtree, then an equi-join merge of the paths.

Runs are independent, so they are dealt by a hash of (document, group) and a worker takes them one
after the other from a sorted stream of rows: it holds one run at a time, and small runs cost no call each.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from grove.model import SEP, Custom, Scheme, Twig
from grove.operators.cursor import PathRun, Run, TagRun, blocked
from grove.operators.together import MOST_WIDE, WORTH, Together
from grove.plans.schemes import assign_streams, class_edges, prune_relational, prune_streams, related
from grove.sources.elements import Packed, stored, unpacked

OUT = "doc_id long, kind string, name string, starts array<long>, value long"
FAR = (1 << 62) - 1  # the end of an element whose end does not matter, as all others of its run lie inside
BATCH = 50_000
HELD = 300_000  # rows of whole runs that a worker holds to take them side by side
DRIVER_STREAMS = 50_000  # catalogs up to this size are pruned on the driver, larger ones by joins


def split_tag(twig: Twig) -> str:
    """The node at whose outermost elements a document can be cut: the first that branches, or the last but one of a path.

    Above it the twig is a line, so a match has one element of that node, everything below it lies in that
    element's subtree, and what stands above it is known from its ancestors.
    """
    node = twig.root
    while len(node.children) == 1 and node.children[0].children:
        node = node.children[0]
    return node.tag


def _split(own: DataFrame, streams: DataFrame, twig: Twig, scheme) -> DataFrame:
    """Adds grp: the outermost element of the split tag that holds an element; the line above comes along in each group."""
    cut = split_tag(twig)
    above = [n.tag for n in twig.path_to(cut)[:-1]]
    tags = F.split("path", SEP)
    depth = F.array_position(tags, cut).cast("int")
    inside = streams.where(depth > 0).withColumn("grp", F.get("anc", depth - 1))
    if not above:
        return inside
    # the line above is rebuilt from the ancestors of the outermost elements themselves
    outer = own.where((F.col("tag") == cut) & (depth == F.col("level")))
    rank = F.explode(F.filter(F.sequence(F.lit(1), F.col("level") - 1), lambda k: F.array_contains(F.array(*map(F.lit, above)), F.get(F.split("path", SEP), k - 1))))
    line = outer.where("level > 1").withColumn("grp", F.col("start_pos")).withColumn("level", rank)
    line = line.select("doc_id", F.get("anc", F.col("level") - 1).alias("start_pos"), (F.lit(FAR) - F.col("level")).alias("end_pos"), "level", F.get(tags, F.col("level") - 1).alias("tag"),
                       F.array_join(F.slice(tags, F.lit(1), F.col("level")), SEP).alias("path"), "grp", F.slice("anc", F.lit(1), F.col("level")).alias("anc"))
    for n in twig.path_to(cut)[:-1]:
        if n.value is not None:
            keys = own.where(F.col("tag") == n.tag).select("doc_id", "start_pos", "tag")
            line = line.where(F.col("tag") != n.tag).unionByName(line.where(F.col("tag") == n.tag).join(keys, ["doc_id", "start_pos", "tag"], "left_semi"))
    return inside.select(*line.columns, "stream_id").unionByName(assign_streams(line, scheme).select(*line.columns, "stream_id"))


def roots_with_match(twig: Twig, run, start, end, level, node) -> np.ndarray:
    """For rows of whole runs, in order of run and start: whether they are elements of the root with a match. node: places in the twig's tags.

    One semi-join for each edge from the leaves up, as a search in sorted arrays: the first child element that
    starts inside an element (for P-C one level below) lies below it if it starts before its end.
    """
    begins = np.flatnonzero(np.append(True, run[1:] != run[:-1]))
    run = np.repeat(np.arange(len(begins)), np.diff(np.append(begins, len(run))))
    first = start[begins][run]
    start = start - first
    span = int(start.max()) + 2
    end = np.minimum(end - first, span - 1)
    number = {t: k for k, t in enumerate(twig.tags)}
    deep = int(level.max()) + 2
    good = np.ones(len(run), bool)
    for n in reversed(twig.nodes()):
        mine = np.flatnonzero(node == number[n.tag])
        for c in n.children:
            kids = np.flatnonzero((node == number[c.tag]) & good)
            pc = c.axis == "pc"
            place = np.sort((run[kids] * deep + (level[kids] if pc else 0)) * span + start[kids])
            base = (run[mine] * deep + (level[mine] + 1 if pc else 0)) * span
            at = np.searchsorted(place, base + start[mine], "right")
            found = np.append(place, np.iinfo(np.int64).max)[at] < base + end[mine]
            good[mine] &= found
    return good & (node == 0)


_OUT_TYPES = (pa.int64(), pa.string(), pa.string(), pa.list_(pa.int64()), pa.int64())


def _batch(docs, lost, kind: str, names, starts, value):
    n = len(docs)
    cols = [pa.array(docs, mask=lost), pa.array([kind]).take(pa.array(np.zeros(n, np.int64))), names, starts, value]
    return pa.RecordBatch.from_arrays([c if c is not None else pa.nulls(n, t) for c, t in zip(cols, _OUT_TYPES, strict=True)], ["doc_id", "kind", "name", "starts", "value"])


def _measures(docs, lost, found: dict, zeros: bool = False):
    """Rows of the runs' measures, of those that are not 0."""
    names, values = pa.array(list(found)), np.stack(list(found.values()))
    k, run = np.nonzero(values >= 0 if zeros else values > 0)
    return _batch(docs[run], lost[run], "measure", names.take(pa.array(k)), None, pa.array(values[k, run]))


def _paths(docs, lost, leaf: str, run, starts):
    flat = pa.ListArray.from_arrays(pa.array(np.arange(len(run) + 1) * starts.shape[1], pa.int32()), pa.array(starts.ravel()))
    return _batch(docs[run], lost[run], "path", pa.array([leaf]).take(pa.array(np.zeros(len(run), np.int64))), flat, None)


def _cursor_rows(elements: DataFrame, twig: Twig, scheme, prune, runner, look_ahead, group_levels, split: bool = False, min_index: bool = True, check: bool = False, kinds=("path", "measure", "trace"), lean: bool = False, dealt: bool = False) -> DataFrame:
    """prune: True (useful streams of the whole collection), 'document' (of each run), 'up' (bottom-up half only) or False.

    kinds: what runs tell of themselves. lean: runs without a match are left out (they may have paths and measures): arrays of runs are reduced by semi-joins first.
    dealt: the rows of a document already come together and in order, so without a split nothing is shuffled; nor with one if they are
    cut already (their grp names the part) and bring the line above along.
    """
    if packed := isinstance(elements, Packed):
        if scheme not in (Scheme.TAG, Scheme.TAG_LEVEL) or runner not in (Run, TagRun) or prune == "document" or check or not min_index or "trace" in kinds or any(n.value is not None for n in twig.nodes()):
            raise ValueError("packed documents have neither paths nor values, and their runs tell no trace")
        useful = None
        if prune and scheme is Scheme.TAG_LEVEL:
            there = [{"stream_id": f"{t}@{k}", "tag": t, "level": k} for t, k in elements.levels()]
            useful = np.zeros((len(twig.tags), max((x["level"] for x in there), default=0) + 2), bool)
            for s in (s for ss in prune_streams(there, twig, scheme, top_down=prune is True)[0].values() for s in ss):
                useful[twig.tags.index(s["tag"]), s["level"]] = True
    names = elements.names if packed else None
    numbered, edges = [(t, t, None, None) for t in twig.tags], None
    if not packed:
        own = elements.where(F.col("tag").isin(twig.tags))
        for n in twig.nodes():
            if n.value is not None:
                own = own.where((F.col("tag") != n.tag) | (F.col("value") == n.value))
        streams = assign_streams(elements, scheme).join(own.select("doc_id", "start_pos"), ["doc_id", "start_pos"], "left_semi") if scheme is Scheme.BISIM else assign_streams(own, scheme)
        edges = class_edges(assign_streams(elements, scheme)) if scheme is Scheme.BISIM else None
        numbered = None
        if prune in (True, "up") and (scheme in (Scheme.TAG_LEVEL, Scheme.PREFIX_PATH)):
            catalog = stored(streams.select("stream_id", "tag", "level", F.col("path") if scheme is Scheme.PREFIX_PATH else F.lit(None).cast("string").alias("path")).distinct(), "catalog")
            few = catalog.limit(DRIVER_STREAMS + 1).collect()
            if len(few) <= DRIVER_STREAMS:
                numbered = [(s["stream_id"], s["tag"], s["level"], s["path"]) for ss in prune_streams([r.asDict() for r in few], twig, scheme, top_down=prune is True)[0].values() for s in ss]
                useful = F.broadcast(streams.sparkSession.createDataFrame([(x[0], k) for k, x in enumerate(numbered)], "stream_id string, code int"))
            else:
                useful = prune_relational(catalog, twig, scheme, top_down=prune is True).select("stream_id")
            streams = streams.join(useful.select("stream_id"), "stream_id", "left_semi")
        ready = dealt and "grp" in elements.columns
        streams = streams if ready else _split(own, streams, twig, scheme) if split and scheme in (Scheme.TAG, Scheme.TAG_LEVEL, Scheme.PREFIX_PATH) else streams.withColumn("grp", F.lit(0).cast("long"))
        # a row names its stream by a number where the names are known beforehand
        if scheme in (Scheme.TAG, Scheme.TAG_LEVEL):
            numbered = [(t, t, None, None) for t in twig.tags]
            streams = streams.withColumn("code", F.array_position(F.array(*map(F.lit, twig.tags)), F.col("tag")).cast("int") - 1)
        elif numbered is not None:
            streams = streams.join(useful, "stream_id")  # what _split adds of the line above may be in no useful stream, and then in no match
        shift = F.create_map(*[F.lit(x) for n in twig.nodes() for x in (n.tag, len(twig.path_to(n.tag)))])
        streams = streams.withColumn("sub", (F.col("level") - F.element_at(shift, F.col("tag")) if group_levels else F.lit(0)).cast("long"))
    by_label = isinstance(scheme, Scheme) and scheme is not Scheme.BISIM

    def one(doc, rows):
        """rows: (start, end, level, number) or (start, end, level, stream id, tag, path) in order of start."""
        lists: dict = {}
        labels: dict = {}
        for a, z, level, *name in rows:
            s = name[0] if numbered is None else (name[0], level) if scheme is Scheme.TAG_LEVEL else name[0]
            if s not in lists:
                lists[s] = []
                ident, tag, _, path = (name[0], name[1], level, name[2]) if numbered is None else numbered[name[0]]
                labels[s] = {"stream_id": f"{tag}@{level}" if scheme is Scheme.TAG_LEVEL else ident, "tag": tag, "level": level, "path": path}
            lists[s].append((a, z, level))
        lists, labels = {labels[s]["stream_id"]: rows for s, rows in lists.items()}, {l["stream_id"]: l for l in labels.values()}
        edge = lambda s, t, c: related(scheme, labels[s], labels[t], axis[c], edges) if by_label or edges is not None else scheme.related(labels[s], labels[t], axis[c])
        if prune == "document" or edges is not None:
            nodes, solution = prune_streams(list(labels.values()), twig, scheme, edges)
            ids = {t: [s["stream_id"] for s in ss] for t, ss in nodes.items()}
        else:
            ids = {t: [] for t in twig.tags}
            for s, l in labels.items():
                ids[l["tag"]].append(s)
            solution = {(s, c): [t for t in ids[c] if edge(s, t, c)] for p, c, _ in twig.edges() for s in ids[p]}
        if not all(ids[leaf.tag] for leaf in twig.leaves()):
            return [("measure", "elements_scanned", None, 0)] if "measure" in kinds else []
        r = runner(twig, lists, ids, solution, look_ahead, min_index, blocked(edge) if check else None).go()
        out = [("path", leaf, list(p), None) for leaf, p in r.paths]
        if "measure" in kinds:
            out += [("measure", k, None, v) for k, v in r.measures.items()]
        return out + [("trace", tag, [i, at], None) for i, (tag, at) in enumerate(r.trace)] if "trace" in kinds else out

    axis = {c: a for _, c, a in twig.edges()}
    places = None if numbered is None or not lean else np.array([twig.tags.index(x[1]) for x in numbered] or [0], np.int64)

    def whole(b, new):
        """Rows of the runs that have a match, and of the first and last run, which may go on in other batches."""
        begins = np.flatnonzero(new)
        start, end, level, code = (b.column(k).to_numpy().astype(np.int64) for k in range(3, 7))
        have = np.logical_or.reduceat(roots_with_match(twig, np.cumsum(new), start, end, level, places[code]), begins)
        have[[0, -1]] = True
        return np.repeat(have, np.diff(np.append(begins, len(new))))

    def told(out):
        cols = list(zip(*out, strict=True)) or [[]] * 5
        return pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(cols, _OUT_TYPES, strict=True)], ["doc_id", "kind", "name", "starts", "value"])

    # runs that tell neither trace nor blocked heads are taken side by side
    known: dict = {}

    def streams_related(p, c, above, own):
        """Whether streams can hold matches below others: numbers of levels or of useful prefix paths, as arrays."""
        if scheme is Scheme.TAG:
            return np.True_
        if scheme is Scheme.TAG_LEVEL:
            return own == above + 1 if axis[twig.tags[c]] == "pc" else own > above
        pair, back = np.unique(np.maximum(above, 0) * len(numbered) + np.maximum(own, 0), return_inverse=True)
        for x in pair.tolist():
            if (c, x) not in known:
                known[c, x] = related(scheme, {"path": numbered[x // len(numbered)][3]}, {"path": numbered[x % len(numbered)][3]}, axis[twig.tags[c]])
        return np.array([known[c, x] for x in pair.tolist()], bool)[back].reshape(np.broadcast_shapes(above.shape, own.shape))

    def side_by_side(batches):
        held, many = [], 0

        def runs_of(t, last):
            """Batches of what the whole runs of the rows tell, and the rows of the last run, which may go on."""
            keys = [(x.fill_null(0).to_numpy(), x.is_null().to_numpy(zero_copy_only=False)) for x in (t[k].combine_chunks() for k in range(3))]
            new = np.ones(t.num_rows, bool)
            new[1:] = np.logical_or.reduce([x[1:] != x[:-1] for pair in keys for x in pair])
            begin = np.flatnonzero(new)
            cut = t.num_rows if last else int(begin[-1])
            begin = begin[begin < cut]
            cols = (t[k].slice(0, cut).to_numpy().astype(np.int64) for k in range(3, 7))
            return taken(keys[0][0][begin], keys[0][1][begin], np.cumsum(new[:cut]) - 1, begin, *cols) if len(begin) else [], t.slice(cut)

        for b in batches:
            held.append(b)
            many += b.num_rows
            if many >= HELD:
                found, rest = runs_of(pa.Table.from_batches(held), False)
                yield from found
                # a run that is longer than what is held is looked at again when twice as much has come
                held, many = rest.to_batches(), 0 if rest.num_rows < HELD // 2 else -rest.num_rows
        if sum(b.num_rows for b in held):
            yield from runs_of(pa.Table.from_batches(held), True)[0]

    def from_packed(batches):
        sizes = {t: len(twig.path_to(t)) for t in twig.tags}
        of = np.array([twig.tags.index(t) if t in twig.tags else -1 for t in names])
        depth = np.array([sizes[t] for t in twig.tags])

        def opened(parts):
            docs = pa.chunked_array([b.column(0) for b in parts]).combine_chunks()
            number, start, end, level, name = unpacked(pa.chunked_array([b.column(1) for b in parts]).combine_chunks())
            code = of[name]
            keep = code >= 0
            if useful is not None:
                keep &= useful[np.maximum(code, 0), np.minimum(level, useful.shape[1] - 1)]
            number, start, end, level, code = (x[keep] for x in (number, start, end, level, code))
            if not len(number):
                return []
            key = number
            if group_levels:
                sub = level - depth[code]
                key = number * (int(sub.max()) - int(sub.min()) + 1) + sub - int(sub.min())
                order = np.argsort(key, kind="stable")
                key, number, start, end, level, code = (x[order] for x in (key, number, start, end, level, code))
            new = np.append(True, key[1:] != key[:-1])
            begin = np.flatnonzero(new)
            return taken(docs.fill_null(0).to_numpy()[number[begin]], docs.is_null().to_numpy(zero_copy_only=False)[number[begin]], np.cumsum(new) - 1, begin, start, end, level, code)

        held, many = [], 0
        for b in batches:
            for lo in range(0, b.num_rows, 2000):
                held.append(b.slice(lo, 2000))
                many += held[-1].column(1).nbytes // 16
                if many >= HELD:
                    yield from opened(held)
                    held, many = [], 0
        if held:
            yield from opened(held)

    def taken(docs, lost, run, begin, start, end, level, code):
        """Batches of what whole runs tell. docs, lost, begin: of each run; run, start, end, level, code: of each row."""
        place = np.array([twig.tags.index(x[1]) for x in numbered] or [0], np.int64)
        leaves = [twig.tags.index(n.tag) for n in twig.leaves()]
        cut = len(run)
        node = place[code]
        stream = np.zeros(cut, np.int64) if scheme is Scheme.TAG else level if scheme is Scheme.TAG_LEVEL else code
        there = np.zeros((len(begin), len(twig.tags)), bool)
        there[run, node] = True
        ready = there[:, leaves].all(1)
        out = [_measures(docs[~ready], lost[~ready], {"elements_scanned": np.zeros(int((~ready).sum()), np.int64)}, True)]
        size = np.diff(np.append(begin, cut))
        # how many streams of one tag a run has at most
        wide = np.ones(len(begin), np.int64)
        if scheme is Scheme.TAG_LEVEL:
            wide = np.maximum.reduceat(level, begin) - np.minimum.reduceat(level, begin) + 1
        elif scheme is Scheme.PREFIX_PATH:
            group = np.unique((run * len(twig.tags) + node) * len(numbered) + code) // len(numbered)
            np.maximum.at(wide, group // len(twig.tags), np.bincount(group, minlength=1)[group])
        todo = np.flatnonzero(ready & (wide <= MOST_WIDE))
        alone = np.flatnonzero(ready & (wide > MOST_WIDE)).tolist()
        todo = todo[np.lexsort((size[todo], np.minimum(wide[todo], 4) if scheme is Scheme.PREFIX_PATH else wide[todo]))]
        step = 1 << 12
        for k in range(0, len(todo), step):
            part = todo[k : k + step]
            if size[part].sum() < WORTH * size[part].max():
                alone += part.tolist()
                continue
            part = np.sort(part)
            number = np.full(len(begin), -1)
            number[part] = np.arange(len(part))
            rows = np.flatnonzero(number[run] >= 0)
            r = Together(twig, number[run[rows]], start[rows], end[rows], level[rows], node[rows], stream[rows], streams_related, look_ahead, scheme is Scheme.TAG_LEVEL).go()
            if "path" in kinds:
                out += [_paths(docs[part], lost[part], twig.tags[leaf], whose, r.start[lines]) for leaf, whose, lines in r.gathered()]
            if "measure" in kinds:
                x = r.told
                out.append(_measures(docs[part], lost[part], {"elements_scanned": x["scanned"], "peak_stacked": x["peak"], "intermediate_paths": x["found"], "min_updates": x["updates"], "refused": x["refused"]}))
        for k in alone:  # long runs, one after the other
            lo, hi = begin[k], begin[k] + size[k]
            doc = None if lost[k] else int(docs[k])
            out.append(told([(doc, *o) for o in one(doc, list(zip(*(x[lo:hi].tolist() for x in (start, end, level, code)), strict=True)))]))
        return [b for b in out if b.num_rows]

    def run(batches):
        key, rows, out = None, [], []

        for b in batches:
            if not b.num_rows:
                continue
            if places is not None:
                new = np.ones(b.num_rows, bool)
                keys = [(c.fill_null(0).to_numpy(), c.is_null().to_numpy(zero_copy_only=False)) for c in b.columns[:3]]
                new[1:] = np.logical_or.reduce([x[1:] != x[:-1] for pair in keys for x in pair])
                b = b.filter(pa.array(whole(b, new)))
            for *own, row in zip(*(c.to_pylist() for c in b.columns[:3]), zip(*(c.to_pylist() for c in b.columns[3:]), strict=True), strict=True):
                if own != key:
                    if rows:
                        out += [(key[0], *o) for o in one(key[0], rows)]
                        if len(out) >= BATCH:
                            yield told(out)
                            out = []
                    key, rows = own, []
                rows.append(row)
        if rows:
            out += [(key[0], *o) for o in one(key[0], rows)]
        if out:
            yield told(out)

    if packed:
        return elements.rows.mapInArrow(from_packed, OUT)
    if runner in (Run, TagRun) and numbered is not None and min_index and not check and "trace" not in kinds and "measure" in kinds and prune != "document":
        run = side_by_side
    rows = streams.select("doc_id", "grp", "sub", "start_pos", "end_pos", "level", *(("stream_id", "tag", "path") if numbered is None else ("code",)))
    if ready or dealt and not split:
        return (rows.sortWithinPartitions("doc_id", "grp", "sub", "start_pos") if group_levels else rows).mapInArrow(run, OUT)
    return rows.repartition("doc_id", "grp", "sub").sortWithinPartitions("doc_id", "grp", "sub", "start_pos").mapInArrow(run, OUT)


def merge_paths(paths: dict[str, DataFrame], twig: Twig) -> DataFrame:
    """Path tables (doc_id and one column per node of the path) joined on their shared prefixes, leaves in pre-order."""
    return reduce(lambda a, b: a.join(b, [c for c in a.columns if c in b.columns]), [paths[n.tag] for n in twig.leaves()]).select("doc_id", *twig.tags)


def path_tables(rows: DataFrame, twig: Twig) -> dict[str, DataFrame]:
    out = {}
    for leaf in twig.leaves():
        names = [n.tag for n in twig.path_to(leaf.tag)]
        out[leaf.tag] = rows.where((F.col("kind") == "path") & (F.col("name") == leaf.tag)).select("doc_id", *[F.col("starts")[k].alias(t) for k, t in enumerate(names)])
    return out


def root_counts(rows: DataFrame, twig: Twig) -> DataFrame:
    """(doc_id, root, matches) of the merge without its tuples: equal shared parts of a leaf's paths are counted, and the counts multiplied where paths meet. Runs are made once for all leaves."""
    lines = {n.tag: [x.tag for x in twig.path_to(n.tag)] for n in twig.leaves()}
    kept = {leaf: [t for t in line if t == twig.root.tag or any(t in other for k, other in lines.items() if k != leaf)] for leaf, line in lines.items()}
    key = F.coalesce(*[F.when(F.col("name") == leaf, F.array(*[F.get("starts", F.lit(lines[leaf].index(t))) for t in ts])) for leaf, ts in kept.items()])
    counted = stored(rows.where("kind = 'path'").select("doc_id", "name", key.alias("key")).groupBy("doc_id", "name", "key").agg(F.count("*").alias("n")), "path-counts")
    out = None
    for leaf, ts in kept.items():
        one = counted.where(F.col("name") == leaf).select("doc_id", *[F.get("key", F.lit(k)).alias(t) for k, t in enumerate(ts)], F.col("n").alias(f"n_{leaf}"))
        out = one if out is None else out.join(one, [c for c in out.columns if c in one.columns])
    total = reduce(lambda a, b: a * b, [F.col(f"n_{leaf}") for leaf in kept])
    return out.groupBy("doc_id", twig.root.tag).agg(F.coalesce(F.sum(total), F.lit(0)).alias("matches"))


def collected(rows: DataFrame, twig: Twig, collect: str, order: str = "leaf") -> DataFrame:
    """matches, counts (by root), paths, trace or measures out of the rows of the runs, or the rows themselves. order='root': paths of a document and leaf in order of their elements from the root, as a sort instead of held-back lists."""
    if collect in ("rows", "run"):  # run: without the trace
        return rows
    if collect == "counts":
        return root_counts(rows, twig)
    if collect == "matches":
        return merge_paths(path_tables(rows, twig), twig)
    if collect == "paths":
        paths = rows.where("kind = 'path'").select("doc_id", F.col("name").alias("leaf"), "starts")
        return paths.repartition("doc_id", "leaf").sortWithinPartitions("doc_id", "leaf", "starts") if order == "root" else paths
    if collect == "trace":
        return rows.where("kind = 'trace'").select("doc_id", F.col("starts")[0].alias("step"), F.col("name").alias("node"), F.col("starts")[1].alias("start_pos"))
    return rows.where("kind = 'measure'").groupBy(F.col("name").alias("metric")).agg(F.when(F.first("name") == "peak_stacked", F.max("value")).otherwise(F.sum("value")).alias("value"))


def _asked(collect: str) -> dict:
    """What runs have to tell for a result."""
    kinds = {"matches": ("path",), "counts": ("path",), "paths": ("path",), "trace": ("trace",), "measures": ("measure",), "run": ("path", "measure")}
    return {"kinds": kinds.get(collect, ("path", "measure", "trace")), "lean": collect in ("matches", "counts")}


def multi_stream_twig_join(elements: DataFrame, twig: Twig, scheme: Scheme | Custom = Scheme.PREFIX_PATH, prune: bool | str = True, collect: str = "matches", group_levels: bool | str = "auto",
                           split: bool = False, min_index: bool = True, check: bool = False, order: str = "leaf", dealt: bool = False) -> DataFrame:
    """The multi-stream holistic join. collect: matches, counts (by root), paths, trace, measures, run (paths and measures) or rows (all three).

    group_levels (for P-C-only twigs on tag_level): one run per level of the root, as groups never
    share a match; it restores freedom from redundant paths and is a finer key for the shuffle.
    split: a document is cut at the outermost elements of the first branching node, each a run of its
    own; measures are then sums over runs. min_index=False finds each minimum anew; check counts selections of blocked heads.
    dealt: the rows of a document come together and in order, and need no shuffle.
    """
    if group_levels == "auto":
        group_levels = scheme is Scheme.TAG_LEVEL and "pc_only" in twig.classes()
    return collected(_cursor_rows(elements, twig.validate(), scheme, prune, Run, None, group_levels, split, min_index, check, **_asked(collect), dealt=dealt), twig, collect, order)


def tag_holistic_join(elements: DataFrame, twig: Twig, collect: str = "matches", split: bool = False, dealt: bool = False) -> DataFrame:
    """Baseline: one stream per tag."""
    return collected(_cursor_rows(elements, twig.validate(), Scheme.TAG, False, TagRun, None, False, split, **_asked(collect), dealt=dealt), twig, collect)


def path_holistic_join(elements: DataFrame, twig: Twig, collect: str = "matches", split: bool = False, dealt: bool = False) -> DataFrame:
    """Baseline for twigs without a branch: heads are taken in document order, nothing is selected."""
    if twig.branches():
        raise ValueError("the twig has a branch")
    return collected(_cursor_rows(elements, twig.validate(), Scheme.TAG, False, PathRun, None, False, split, **_asked(collect), dealt=dealt), twig, collect)


def lookahead_twig_join(elements: DataFrame, twig: Twig, limit: int = 64, collect: str = "matches", split: bool = False, dealt: bool = False) -> DataFrame:
    """Baseline: tag streams with a bounded look-ahead that refuses heads without a P-C child; limit 0 is the tag-holistic join."""
    return collected(_cursor_rows(elements, twig.validate(), Scheme.TAG, False, TagRun, limit or None, False, split, **_asked(collect), dealt=dealt), twig, collect)
