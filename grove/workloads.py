"""The experiment workloads as data, and their queries with SQL that knows nothing of labels."""

from __future__ import annotations

import time
from functools import partial, reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from grove.docs.builders import catalog_tree, page_dom, reply_chains, whole_word_trees, word_trees
from grove.docs.label import literal_elements
from grove.docs.paths import path_statistics
from grove.model import Scheme, parse_twig
from grove.operators import holistic, setjoin, structural
from grove.plans.schemes import assign_streams, build_catalog, prune_relational, prune_streams, useful_paths
from grove.sources.elements import dealt, document, stored

TWIGS = {
    "X1": (catalog_tree, "//region/nation/customer/name"), "X2": (catalog_tree, "//site//nation//customer//order[//note]//brand"),
    "X3": (catalog_tree, "//order[note]/item/part"), "X3m": (catalog_tree, "//order[//note]/item/part"),
    "X4": (catalog_tree, "//customer[//note]/order//date"), "X5": (catalog_tree, "//customer[//note]/order[//quantity]/date"),
    "Y1": (page_dom, "//html/body/nav/ul/li/a"), "Y2": (page_dom, "//body//p[//br]//b"), "Y3": (page_dom, "//b[br]/p"),
    "Y4": (page_dom, "//article[//br]/p//b"), "Y5": (page_dom, "//body[//a]/article[//br]/p"),
    "T1": (word_trees, "//w2//w4//w7"), "T2": (word_trees, "//w2[w7]/w4"), "T2m": (word_trees, "//w2[//w7]/w4"),
    "T3": (word_trees, "//w2/w3/w4[w5/w7]/w6"), "T4": (word_trees, "//w2/w3/w4[//w5/w7]/w6"), "T5": (word_trees, "//w2//w4[//w5/w6][//w7/w8]/w9"),
}
# the T twigs over texts that are one tree each; the T queries themselves read every text in segments of 64 words
WHOLE = {f"{n}_whole": (whole_word_trees, text) for n, (build, text) in TWIGS.items() if build is word_trees}
METHODS = {"tag": holistic.tag_holistic_join, "lookahead": holistic.lookahead_twig_join, "tag_level": partial(holistic.multi_stream_twig_join, scheme=Scheme.TAG_LEVEL), "prefix_path": partial(holistic.multi_stream_twig_join, scheme=Scheme.PREFIX_PATH)}
LITERALS = {
    "pruning": ("a1(e1(d1), a2(d2, b1(c1)), b2(d3(c2)))", "a[//d]/b//c"),
    "two_branches": ("a1(b1(a2(c1)), b2(a3(c2, b4(e1, d1))), b3(a4(b5(e2)), d2))", "a[//c]/b[/d]//e"),
    "level_group": ("a1(d1, z1(b1(c1), c2), b2, a2(d2, b3(c3)))", "a[d]/b/c"),
    "early_end": ("a1(b1(c1), d1, d2, d3)", "a[b/c]//d"),
}


def _with_keys(counts: DataFrame, elements: DataFrame, twig) -> DataFrame:
    """Counts by the key of the root element (documents with several roots keep them apart)."""
    root = elements.where(F.col("tag") == twig.root.tag).select("doc_id", F.col("start_pos").alias(twig.root.tag), F.col("node_key").alias("root_key"))
    return counts.join(root, ["doc_id", twig.root.tag]).select("doc_id", "root_key", "matches")


def workload(name: str, method: str = "set"):
    build, text = (TWIGS | WHOLE)[name]

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        twig = parse_twig(text)
        # texts are labelled anew at each reading where neither paths nor ancestors are asked for: nothing is stored, and a document comes in one piece
        light = hasattr(build, "light") and (method in ("tag", "lookahead", "tag_level", "path") or method == "count" and name in WHOLE)
        # cursor queries count, and take only the trees with a match as soon as these are labelled
        elements = build.light(spark, sf_dir, twig.tags, None if method == "count" else partial(holistic.roots_with_match, twig)) if light else document(spark, sf_dir, build, values=any(n.value is not None for n in twig.nodes()))
        if method == "count":
            found = structural.count_dealt(elements, twig) if light else structural.count_by_root(elements, twig)
            keys = elements.where(F.col("tag") == twig.root.tag).select("doc_id", "start_pos", F.col("node_key").alias("root_key"))
            return found.join(keys, ["doc_id", "start_pos"]).select("doc_id", "root_key", "matches")
        if method in ("set", "binary"):
            found = (setjoin.set_twig_join if method == "set" else structural.binary_decomposition_join)(elements, twig)
            counts = found.groupBy("doc_id", twig.root.tag).agg(F.count("*").alias("matches"))
        else:
            make = METHODS[method] if method in METHODS else holistic.path_holistic_join
            # where the subtrees of the cut come together from their records, they are not shuffled
            ready = None if light or any(n.value is not None for n in twig.nodes()) else dealt(spark, sf_dir, build, twig.tags, holistic.split_tag(twig), holistic.FAR)
            counts = make(elements if ready is None else ready, twig, collect="counts", **({"split": True} if ready is None and not light else {"dealt": True}))
        return _with_keys(counts, elements, twig)

    return run


def measure(spark: SparkSession, sf_dir: str, names=tuple(TWIGS), methods=tuple(METHODS)) -> list[dict]:
    """One row for each workload and method: elements and bytes scanned, paths, useful and redundant paths, peak of stacked
    elements, matches, seconds. Cursor rows are written once; catalogs of D1 run split, so their sums are over subtrees.

    Texts are labelled once, as records that hold a tree's elements and those on the lines of each twig, which are all that the set plan and the
    prefix-path join look at. Elements of a tree, or of a subtree of the cut, come in one piece from its record where there are records.
    """
    out, held = [], {}
    for name in names:
        build, text = TWIGS[name]
        q, ready = parse_twig(text), True
        if hasattr(build, "held"):
            if build not in held:
                mine = [n for n in names if TWIGS[n][0] is build]
                every, lines = build.held(spark, sf_dir, [parse_twig(TWIGS[n][1]) for n in mine])
                held[build] = every, dict(zip(mine, lines, strict=True))
            every, lined = held[build][0], held[build][1][name]
            e = {m: lined if m == "prefix_path" else every for m in methods}
        else:
            lined = document(spark, sf_dir, build, values=False)
            cut = dealt(spark, sf_dir, build, q.tags, holistic.split_tag(q), holistic.FAR) if build is catalog_tree else None
            e, ready = dict.fromkeys(methods, lined if cut is None else cut), cut is not None
        matches = stored(setjoin.set_twig_join(lined, q), "matches")
        total = matches.count()
        for m in methods:
            began = time.time()
            rows = stored(METHODS[m](e[m], q, collect="run", **({"dealt": True} if ready else {"split": build is catalog_tree})), "cursor")
            took = time.time() - began
            paths = holistic.collected(rows, q, "paths")
            found = {r["metric"]: r["value"] for r in holistic.collected(rows, q, "measures").collect()}
            red = setjoin.redundancy(paths, q, matches).agg(F.sum("paths").alias("p"), F.sum("useful").alias("u")).first()
            out.append({"workload": name, "method": m, "elements_scanned": found.get("elements_scanned", 0), "bytes_scanned": 24 * found.get("elements_scanned", 0), "paths": red["p"], "useful_paths": red["u"],
                        "redundant_paths": red["p"] - red["u"], "peak_stacked": found.get("peak_stacked", 0), "min_updates": found.get("min_updates", 0), "matches": total, "seconds": round(took, 2)})
    return out


def measure_table(spark: SparkSession, sf_dir: str, names=("X3", "Y3", "T2", "T4")) -> DataFrame:
    rows = [{k: v for k, v in r.items() if k != "seconds"} for r in measure(spark, sf_dir, names)]
    return spark.createDataFrame([tuple(r.values()) for r in rows], "workload string, method string, " + ", ".join(f"{k} long" for k in list(rows[0])[2:]))


def scale_curve(spark: SparkSession, dirs: list[str], name: str = "X5") -> list[dict]:
    """The four methods on one workload over documents of growing size."""
    return [{"size": d.rstrip("/").rsplit("/", 1)[-1], **r} for d in dirs for r in measure(spark, d, (name,))]


def stream_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Streams and elements before and after pruning, by workload and scheme. From counted prefix paths, which are written once: no element is stored, and paths are pruned where they lie."""
    names, paths, levels = list(TWIGS), {}, {}
    for build in dict.fromkeys(b for b, _ in TWIGS.values()):
        paths[build] = stored(build.paths(spark, sf_dir), "paths")
        levels[build] = [r.asDict() for r in paths[build].groupBy("tag", "level").agg(F.concat_ws("@", "tag", "level").alias("stream_id"), F.count("*").alias("paths"), F.sum("n").alias("n_elements")).collect()]
    counts = [useful_paths(paths[TWIGS[name][0]], parse_twig(TWIGS[name][1])).agg(F.lit(k).alias("k"), F.count("*").alias("streams"), F.coalesce(F.sum("n"), F.lit(0)).alias("n")) for k, name in enumerate(names)]
    pruned = {names[r["k"]]: (r["streams"], r["n"]) for r in reduce(DataFrame.union, counts).collect()}
    out = []
    for name in names:
        twig = parse_twig(TWIGS[name][1])
        rows = [r for r in levels[TWIGS[name][0]] if r["tag"] in twig.tags]
        kept = [s for ss in prune_streams(rows, twig, Scheme.TAG_LEVEL)[0].values() for s in ss]
        total = sum(r["n_elements"] for r in rows)
        out.append((name, Scheme.TAG_LEVEL.value, len(rows), len(kept), total, sum(r["n_elements"] for r in kept)))
        out.append((name, Scheme.PREFIX_PATH.value, sum(r["paths"] for r in rows), pruned[name][0], total, pruned[name][1]))
    return spark.createDataFrame(out, "workload string, scheme string, streams int, useful_streams int, elements long, useful_elements long")


def document_statistics(spark: SparkSession, sf_dir: str) -> DataFrame:
    """From counted prefix paths: no element is stored."""
    parts = []
    for name, found in path_statistics(spark, sf_dir, (catalog_tree, page_dom, word_trees, whole_word_trees, reply_chains)):
        total = F.sum("elements")
        parts.append(found.agg(F.coalesce(total, F.lit(0)).alias("elements"), F.count_distinct("tag").alias("tags"), F.count_distinct("tag", "level").alias("tag_level_streams"), F.coalesce(F.sum("paths"), F.lit(0)).alias("prefix_paths"),
                               F.max("level").alias("max_depth"), F.round(F.sum(F.col("level") * F.col("elements")) / total, 4).alias("avg_depth")).select(F.lit(name).alias("document"), "*"))
    return reduce(DataFrame.union, parts)


def literal_trace(name: str):
    text, twig = LITERALS[name]

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return holistic.multi_stream_twig_join(literal_elements(spark, text), parse_twig(twig), Scheme.PREFIX_PATH, collect="trace")

    return run


def relational_pruning(spark: SparkSession, sf_dir: str) -> DataFrame:
    build, text = TWIGS["T2"]
    catalog = build_catalog(assign_streams(document(spark, sf_dir, build), Scheme.PREFIX_PATH))
    return prune_relational(catalog, parse_twig(text)).select("stream_id", "tag", "n_elements")


QUERIES = {f"match_{n}": workload(n) for n in TWIGS}
QUERIES |= {f"{m}_{n}": workload(n, m) for n in TWIGS for m in ("tag", "lookahead", "tag_level", "prefix_path")}
QUERIES |= {f"path_{n}": workload(n, "path") for n in ("X1", "Y1", "T1")}
QUERIES |= {f"{m}_{n}": workload(n, m) for n in ("T2", "Y3", "X3", "X4", "X5") for m in ("binary", "count")}
# counted without tuples: matches of a whole text grow with the power of its length
QUERIES |= {f"match_{n}": workload(n, "count") for n in WHOLE}
QUERIES |= {f"trace_{n}": literal_trace(n) for n in LITERALS}
QUERIES |= {"measures": measure_table, "stream_counts": stream_counts, "document_statistics": document_statistics, "prune_relational_T2": relational_pruning}

_N = "customer JOIN nation ON c_nationkey = n_nationkey"
_LI = "(SELECT l_orderkey, count(*) AS items, count_if(l_returnflag = 'R') AS item_notes FROM lineitem GROUP BY 1)"
_O = f"""(SELECT o_custkey, o_orderkey, coalesce(items, 0) AS items, coalesce(item_notes, 0) AS item_notes, CASE WHEN o_orderpriority[1] IN ('1', '2') THEN 1 ELSE 0 END AS note
  FROM orders LEFT JOIN {_LI} ON l_orderkey = o_orderkey)"""
_C = f"""(SELECT c_custkey, CASE WHEN c_acctbal < 0 THEN 1 ELSE 0 END + coalesce(sum(note + item_notes), 0) AS notes, coalesce(sum(1 + items), 0) AS dates, coalesce(sum(items), 0) AS quantities
  FROM customer LEFT JOIN {_O} ON o_custkey = c_custkey GROUP BY c_custkey, c_acctbal)"""
_X = {
    "X1": f"SELECT 0::BIGINT AS doc_id, 'r:' || n_regionkey AS root_key, count(*) AS matches FROM {_N} GROUP BY 2",
    "X2": f"SELECT 0::BIGINT AS doc_id, 'site' AS root_key, sum((note + item_notes) * items)::BIGINT AS matches FROM {_O}",
    "X3": f"SELECT 0::BIGINT AS doc_id, 'o:' || o_orderkey AS root_key, items AS matches FROM {_O} WHERE note = 1 AND items > 0",
    "X3m": f"SELECT 0::BIGINT AS doc_id, 'o:' || o_orderkey AS root_key, ((note + item_notes) * items)::BIGINT AS matches FROM {_O} WHERE (note + item_notes) * items > 0",
    "X4": f"SELECT 0::BIGINT AS doc_id, 'c:' || c_custkey AS root_key, (notes * dates)::BIGINT AS matches FROM {_C} WHERE notes * dates > 0",
    "X5": f"SELECT 0::BIGINT AS doc_id, 'c:' || c_custkey AS root_key, (notes * quantities)::BIGINT AS matches FROM {_C} WHERE notes * quantities > 0",
}


WORDS_SQL = r"""WITH t AS (SELECT doc_id, list_transform(list_filter(string_split_regex(text, '[ \t\n\r\f\v]+'), lambda x: x <> ''), lambda x: length(x)) AS ws FROM documents),
s AS (SELECT doc_id, ws, unnest(range(0, greatest(1, ceil(len(ws) / 64)::BIGINT))) AS g FROM t),
l AS (SELECT doc_id * 1048576 + g AS doc_id, g * 64 AS base, ws[g * 64 + 1 : g * 64 + 64] AS ls FROM s),
k AS (SELECT doc_id, base, ls, unnest(range(1, len(ls) + 1)) AS i FROM l),
tok AS (SELECT doc_id, base, i, 'w' || least(ls[i], 12) AS tag FROM k),
anc AS MATERIALIZED (SELECT doc_id, j, i FROM (SELECT doc_id, ls, i, unnest(range(1, i)) AS j FROM k) WHERE list_min(ls[j+1:i]) >= ls[j]),
par AS (SELECT doc_id, max(j) AS j, i FROM anc GROUP BY doc_id, i)"""
# the same for pages: the tags of a page as a list, walked with a stack of open elements; attributes only count, as keys do
PAGES_SQL = r"""WITH marks AS (SELECT page_id, list_filter(regexp_extract_all(coalesce(html, ''),
  '<!--(?s:.*?)-->|<!--(?s:.*)|<![A-Za-z0-9_][^>]*>|<(?i:script)(?:[^<>"'']|"[^"]*"|''[^'']*'')*>(?s:.*?)(?:</(?i:script)\s*>|\z)|<(?i:style)(?:[^<>"'']|"[^"]*"|''[^'']*'')*>(?s:.*?)(?:</(?i:style)\s*>|\z)|</?[A-Za-z][A-Za-z0-9_:-]*(?:[^<>"'']|"[^"]*"|''[^'']*'')*>'),
  lambda x: NOT starts_with(x, '<!')) AS ts FROM pages),
walked AS (SELECT page_id, list_reduce(list_transform(ts, lambda x: {'name': lower(regexp_extract(x, '^</?([A-Za-z][A-Za-z0-9_:-]*)', 1)), 'close': starts_with(x, '</'),
    'leaf': regexp_matches(lower(regexp_extract(x, '^</?([A-Za-z][A-Za-z0-9_:-]*)', 1)), '^(area|base|br|col|embed|hr|img|input|link|meta|source|track|wbr|script|style)$') OR regexp_matches(x, '^<[^>]*/\s*>$'),
    'took': 1 + len(regexp_extract_all(regexp_replace(regexp_extract(x, '^<[A-Za-z][A-Za-z0-9_:-]*((?:[^<>"'']|"[^"]*"|''[^'']*'')*)>', 1), '/\s*$', ''), '[A-Za-z0-9_:-]+(?:\s*=\s*(?:"[^"]*"|''[^'']*''|[^\s"''>]+))?')),
    'stack': []::STRUCT(id INT, name VARCHAR)[], 'n': 0, 'out': []::STRUCT(id INT, name VARCHAR, anc INT[])[]}),
  lambda a, x: CASE WHEN x.close THEN CASE WHEN list_contains(list_transform(a.stack, lambda s: s.name), x.name)
      THEN {'name': '', 'close': false, 'leaf': false, 'took': 0, 'stack': a.stack[1 : len(a.stack) - list_position(list_reverse(list_transform(a.stack, lambda s: s.name)), x.name)], 'n': a.n, 'out': a.out} ELSE a END
    ELSE {'name': '', 'close': false, 'leaf': false, 'took': 0, 'stack': CASE WHEN x.leaf THEN a.stack ELSE list_append(a.stack, {'id': (a.n + 1)::INT, 'name': x.name}) END, 'n': a.n + x.took,
      'out': list_append(a.out, {'id': (a.n + 1)::INT, 'name': x.name, 'anc': list_transform(a.stack, lambda s: s.id)})} END,
  {'name': '', 'close': false, 'leaf': false, 'took': 0, 'stack': []::STRUCT(id INT, name VARCHAR)[], 'n': 0, 'out': []::STRUCT(id INT, name VARCHAR, anc INT[])[]}).out AS els FROM marks),
tok AS MATERIALIZED (SELECT page_id AS doc_id, e.id AS i, e.name AS tag, e.anc AS anc FROM (SELECT page_id, unnest(els) AS e FROM walked)),
anc AS MATERIALIZED (SELECT doc_id, i, unnest(anc) AS j FROM tok),
par AS MATERIALIZED (SELECT doc_id, i, anc[-1] AS j FROM tok WHERE len(anc) > 0)"""


def count_sql(text: str, head: str, key: str) -> str:
    """Counts by root element, bottom up over tables tok (doc_id, i, tag), par and anc (doc_id, j, i), which know nothing of labels.

    In a word tree j is above i if no word in (j, i] is shorter than j.
    """
    twig = parse_twig(text)
    number = {t: k for k, t in enumerate(twig.tags)}
    for n in reversed(twig.nodes()):
        arms = "".join(f" JOIN (SELECT e.doc_id, e.j AS i, sum(m) AS m{number[c.tag]} FROM {'par' if c.axis == 'pc' else 'anc'} e JOIN n{number[c.tag]} USING (doc_id, i) GROUP BY 1, 2) USING (doc_id, i)" for c in n.children)
        product = " * ".join(["1", *[f"m{number[c.tag]}" for c in n.children]])
        head += f", n{number[n.tag]} AS (SELECT tok.*, ({product})::BIGINT AS m FROM tok{arms} WHERE tag = '{n.tag}')\n"
    return f"{head}SELECT doc_id, {key} AS root_key, m AS matches FROM n0"


def label_free_sql(name: str) -> str:
    build, text = TWIGS[name]
    return _X[name] if build is catalog_tree else count_sql(text, PAGES_SQL, "tag || (i - 1)") if build is page_dom else count_sql(text, WORDS_SQL, "'w:' || (base + i - 1)")


CURSORS = ("tag", "lookahead", "tag_level", "prefix_path")
ORACLES = {f"match_{n}": label_free_sql(n) for n in TWIGS}
ORACLES |= {q: label_free_sql(q.rsplit("_", 1)[1]) for q in QUERIES if q.rsplit("_", 1)[0] in (*CURSORS, "binary", "count", "path") and q.rsplit("_", 1)[1] in TWIGS}
