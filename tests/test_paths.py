import os
import random
from functools import partial

import pyarrow as pa
import pyarrow.parquet as pq
import pytest
from pyspark.sql import functions as F

from grove import workloads
from grove.docs import paths
from grove.docs.builders import catalog_tree, page_dom, reply_chains, whole_word_trees, word_trees
from grove.model import SEP, Scheme, parse_twig
from grove.operators.holistic import roots_with_match
from grove.plans.schemes import assign_streams, build_catalog, prune_streams, useful_paths

DIR = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def odd(tmp_path_factory):
    """Orphans and nulls in every table, texts with lines of more than 255 equal tags, with words of many bytes and longer than any class."""
    d = tmp_path_factory.mktemp("odd")
    long_words = " ".join(["x" * k for k in (30, 40, 25, 26, 40, 3, 50, 2)] * 12)
    texts = ["a " * 400, "bb ccc " * 300, None, "", " \n\t", "é éé 漢字 x y a", long_words, "one\u000bword\fa b c", "a" * 70, *["the same text here"] * 3]
    tables = {
        "documents": {"doc_id": list(range(len(texts))), "text": texts},
        "pages": {"page_id": [1, 2, 3, 4], "html": ["<html><body a=1 b><p>x<br/><b>y</p><p/><script><b></script>", None, "", "<p><p><p></b><B><i/></p>"]},
        "conversations": {"conv_id": [1, 1, 1, 2, 2], "turn": [0, 1, 2, 0, 1], "role": ["user", None, "user", "user", "user"], "text": ["a"] * 5},
        "region": {"r_regionkey": [0, 1], "r_name": ["A", None]},
        "nation": {"n_nationkey": [0, 1, 2], "n_name": ["a", "b", "c"], "n_regionkey": [0, 1, 9]},
        "supplier": {"s_suppkey": [1, 2, 3, 4], "s_name": ["s"] * 4, "s_nationkey": [0, 2, 7, None], "s_acctbal": [1.0, None, 2.0, 3.0]},
        "customer": {"c_custkey": [1, 2, 3, 4], "c_name": ["c"] * 4, "c_mktsegment": ["m"] * 4, "c_nationkey": [0, 1, 2, 0], "c_acctbal": [-1.0, None, -5.0, 3.0]},
        "part": {"p_partkey": [1, 2, 3], "p_name": ["p"] * 3, "p_brand": ["b"] * 3, "p_type": ["PROMO", "X", None]},
        "orders": {"o_orderkey": [1, 2, 3, 4, 5], "o_custkey": [1, 1, 2, 3, None], "o_orderstatus": ["F"] * 5, "o_orderdate": ["d"] * 5, "o_orderpriority": ["1-URGENT", None, "5-LOW", "1-URGENT", "2-HIGH"]},
        "lineitem": {"l_orderkey": [1, 1, 1, 3, 4, 8, None], "l_linenumber": [1, 2, 2, 1, 1, 1, 1], "l_partkey": [1, 2, 99, 1, 1, 1, 1], "l_suppkey": [1] * 7, "l_extendedprice": [1.0] * 7, "l_quantity": [1.0] * 7, "l_discount": [0.0] * 7,
                     "l_tax": [0.0] * 7, "l_returnflag": ["R", None, "N", "R", "R", "R", "R"], "l_linestatus": ["F"] * 7, "l_shipdate": ["d"] * 7},
    }
    for name, columns in tables.items():
        pq.write_table(pa.table({c: pa.array(v, pa.float64() if c.endswith("acctbal") else None) for c, v in columns.items()}), d / f"{name}.parquet")
    return str(d)


def labelled(spark, d, build):
    return build(spark, d, False) if build is catalog_tree else build(spark, d)


@pytest.mark.parametrize("small", [False, True])
@pytest.mark.parametrize("build", [catalog_tree, page_dom, word_trees])
def test_counted_paths_are_those_of_the_elements(spark, odd, build, small, monkeypatch):
    if small:
        monkeypatch.setattr(paths, "SLICE_BYTES", 50)
        monkeypatch.setattr(paths, "HELD_PATHS", 3)
    for d in (odd,) if small else (odd, DIR):
        got = sorted(map(tuple, build.paths(spark, d).select("path", "tag", "level", "n").collect()))
        assert got == sorted(map(tuple, labelled(spark, d, build).groupBy("path", "tag", "level").count().collect()))


def test_document_statistics_are_those_of_the_elements_and_store_none(spark, odd):
    before = set(os.listdir(spark.conf.get("spark.checkpoint.dir")))
    got = [tuple(r) for r in workloads.document_statistics(spark, odd).collect()]
    new = set(os.listdir(spark.conf.get("spark.checkpoint.dir"))) - before
    assert [x.rsplit("-", 1)[0] for x in new] == ["lines"]  # a row for each tag and level of texts
    want = [(build.__name__, *labelled(spark, odd, build).agg(F.count("*"), F.count_distinct("tag"), F.count_distinct("tag", "level"), F.count_distinct("path"), F.max("level"), F.round(F.avg("level"), 4)).first())
            for build in (catalog_tree, page_dom, word_trees, whole_word_trees, reply_chains)]
    assert got == want


@pytest.mark.parametrize("seed", range(4))
def test_useful_paths_are_those_of_the_catalog(spark, seed):
    rng = random.Random(seed)
    found = {("a",)}
    for _ in range(60):
        found.add((*rng.choice(sorted(found)), rng.choice("abcdef")))
    rows = [(SEP.join(p), p[-1], len(p), rng.randint(1, 9)) for p in sorted(found)]
    df = spark.createDataFrame(rows, paths.PATHS)
    for text in ("//a/b", "//a//b[//c]/d", "//b[c][//d/e]//f", "//c//e"):
        twig = parse_twig(text)
        kept = prune_streams([{"stream_id": p, "tag": t, "level": k, "path": p} for p, t, k, _ in rows], twig, Scheme.PREFIX_PATH)[0]
        want = sorted((p, n) for p, t, _, n in rows if any(s["path"] == p for s in kept.get(t, ())))
        assert sorted(map(tuple, useful_paths(df, twig).collect())) == want


def test_stream_counts_are_those_of_the_catalogs_and_store_no_element(spark, odd):
    before = set(os.listdir(spark.conf.get("spark.checkpoint.dir")))
    got = [tuple(r) for r in workloads.stream_counts(spark, odd).collect()]
    new = set(os.listdir(spark.conf.get("spark.checkpoint.dir"))) - before
    assert [x.rsplit("-", 1)[0] for x in new] == ["paths"] * 3
    want, catalogs = [], {}
    for name, (build, text) in workloads.TWIGS.items():
        twig = parse_twig(text)
        for scheme in (Scheme.TAG_LEVEL, Scheme.PREFIX_PATH):
            if (build, scheme) not in catalogs:
                catalogs[build, scheme] = [r.asDict() for r in build_catalog(assign_streams(labelled(spark, odd, build), scheme)).collect()]
            rows = [r for r in catalogs[build, scheme] if r["tag"] in twig.tags]
            kept = [s for ss in prune_streams(rows, twig, scheme)[0].values() for s in ss]
            want.append((name, scheme.value, len(rows), len(kept), sum(r["n_elements"] for r in rows), sum(r["n_elements"] for r in kept)))
    assert got == want
    assert sum(w[3] for w in want) > 0


@pytest.mark.parametrize("name", ["T1", "T2", "T4"])
def test_trees_without_a_match_are_left_out_where_they_are_labelled(spark, name):
    twig = parse_twig(workloads.TWIGS[name][1])
    every = word_trees.light(spark, DIR, twig.tags)
    some = word_trees.light(spark, DIR, twig.tags, partial(roots_with_match, twig))
    docs = {r["doc_id"] for r in workloads.QUERIES[f"match_{name}"](spark, DIR).collect()}
    assert docs and {r["doc_id"] for r in some.select("doc_id").distinct().collect()} == docs
    assert sorted(map(tuple, some.drop("anc").collect()), key=str) == sorted(map(tuple, every.where(F.col("doc_id").isin(list(docs))).drop("anc").collect()), key=str)
    counts = [sorted(map(tuple, workloads.QUERIES[f"{m}_{name}"](spark, DIR).collect())) for m in ("match", "lookahead", "tag", "tag_level")]
    assert all(c == counts[0] for c in counts)
