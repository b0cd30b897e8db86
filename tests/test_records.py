"""Documents that are made from stored records when they are read, and cursor joins that deal numbers and count without tuples."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from grove.docs import builders
from grove.docs.builders import catalog_nodes, catalog_tree
from grove.docs.label import from_nested, label_hierarchy, literal_elements
from grove.model import ELEMENTS, Scheme, parse_twig
from grove.operators import holistic
from grove.operators.cursor import Run
from grove.operators.structural import brute_force_twig
from grove.plans.schemes import assign_streams
from grove.sources import elements
from grove.sources.elements import document, shared_dir

DIR = "/root/testdata/sf0.001"


def test_catalog_from_records_is_the_tree_of_its_keys(spark):
    """As the labelling by sorted keys makes it, but for ticks of absent fields."""
    new, old = (df.toPandas().sort_values("start_pos", ignore_index=True) for df in (catalog_tree(spark, DIR), label_hierarchy(catalog_nodes(spark, DIR))))
    for c in ("doc_id", "level", "tag", "path", "node_key", "value"):
        assert new[c].fillna("~").tolist() == old[c].fillna("~").tolist()

    def named(df):
        key = dict(zip(df["start_pos"], df["node_key"], strict=True))
        return [[key[a] for a in line] for line in df["anc"]], [key.get(p) for p in df["parent_start"]]

    assert named(new) == named(old)
    ends = {(k, int((new["start_pos"] <= e).sum())) for k, e in zip(new["node_key"][:300], new["end_pos"][:300], strict=True)}
    assert ends == {(k, int((old["start_pos"] <= e).sum())) for k, e in zip(old["node_key"][:300], old["end_pos"][:300], strict=True)}


@pytest.fixture
def own_copy(tmp_path):
    """The tables by a path at which nothing is stored yet."""
    (tmp_path / "copy").symlink_to(DIR)
    return str(tmp_path / "copy")


def test_elements_of_the_catalog_are_not_stored(spark, own_copy):
    import glob

    import pyarrow.parquet as pq

    def rows():
        return sum(pq.read_metadata(f).num_rows for f in glob.glob(f"{shared_dir(spark).removeprefix('file:')}/**/*.parquet", recursive=True))

    before = rows()
    found = entry.queries()["agg_by_tag"](spark, own_copy).agg(F.sum("n")).first()[0]
    assert found == 44923
    assert rows() - before < found / 3


def test_parts_are_joined_for_values_alone(spark):
    plan = document(spark, DIR, catalog_tree, values=False).where("tag = 'brand'")._jdf.queryExecution().optimizedPlan().toString()
    assert "Join" not in plan
    assert document(spark, DIR, catalog_tree).where("tag = 'brand' and value is not null").count() == 6000


def test_trees_of_words_labelled_as_arrays(spark):
    rng = random.Random(1)
    texts = [(k, " ".join(rng.choice("xé") * rng.choice([1, 2, 3, 4, 5, 9, 13, 26, 30, 40]) for _ in range(rng.choice([0, 1, 63, 64, 65, 200])))) for k in range(40)]
    df = spark.createDataFrame([*texts, (100, None), (None, "a bb\x0bccc d  "), (101, " \t"), (102, "a")], "doc_id long, text string")
    cols = ["doc_id", "start_pos", "end_pos", "level", "tag", "parent_start", "node_key"]
    for size in (64, None):
        for tags in (["doc", *(f"w{k}" for k in range(1, 13))], ["w2", "w4"]):
            want = builders._trees(df, builders.word_segments(size)).where(F.col("tag").isin(tags)).select(*cols).collect()
            assert builders.word_labels(df, size, tags).select(*cols).collect() == want


@pytest.mark.parametrize("name", ["tag_T5", "lookahead_T1", "tag_level_T3", "match_T1_whole"])
def test_texts_are_labelled_without_a_stored_copy(spark, own_copy, name):
    entry.queries()[name](spark, own_copy).collect()
    assert not [k for k in elements._stored if own_copy in k]


def test_counts_need_no_tuples(spark):
    e, q = document(spark, DIR, catalog_tree, values=False), parse_twig("//customer[//note]/order[//quantity]/date")
    counts = holistic.multi_stream_twig_join(e, q, collect="counts", split=True)
    assert counts.agg(F.sum("matches")).first()[0] == 114908
    assert "Generate" not in counts._jdf.queryExecution().executedPlan().toString() and counts.count() == 150


def test_counting_runs_tell_no_trace(spark):
    e, q = literal_elements(spark, "a1(d1, z1(b1(c1), c2), b2, a2(d2, b3(c3)))"), parse_twig("a[d]/b/c")
    run = holistic.multi_stream_twig_join(e, q, Scheme.TAG_LEVEL, collect="run")
    assert {r["kind"] for r in run.collect()} == {"path", "measure"}


@pytest.mark.parametrize("text", ["a[b]/c", "a[//b]/c", "a/b[//c/d]", "a//b[c]//d"])
def test_runs_without_a_match_are_left_out(spark, text):
    """The semi-joins over arrays of runs find the root elements that have a match, and no others."""
    rng = random.Random(text)

    def tree(depth):
        return (rng.choice("abcd"), [tree(depth - 1) for _ in range(rng.randint(0, 3))] if depth else [])

    rows = [r for doc in range(60) for r in from_nested(tree(5), doc)]
    e, q = spark.createDataFrame(rows, ELEMENTS), parse_twig(text)
    rows = [r for r in rows if r[4] in q.tags]
    doc, start, end, level = (np.array([r[k] for r in rows]) for k in range(4))
    found = holistic.roots_with_match(q, doc, start, end, level, np.array([q.tags.index(r[4]) for r in rows]))
    want = {tuple(r) for r in brute_force_twig(e, q).select("doc_id", "a").collect()}
    assert want and {(int(d), int(s)) for d, s in zip(doc[found], start[found], strict=True)} == want
    for got in (holistic.tag_holistic_join(e, q, collect="counts"), holistic.lookahead_twig_join(e, q, collect="counts"), holistic.multi_stream_twig_join(e, q, Scheme.TAG_LEVEL, collect="counts")):
        assert {(r["doc_id"], r["a"]) for r in got.collect()} == want


@pytest.mark.parametrize("text", ["//order[//note]/item/part", "//site//nation//customer//order[//note]//brand", "//order[note]/item/part"])
def test_orders_come_with_their_subtrees(spark, text):
    """The elements of an order are made from its record in one piece, so runs on them are not shuffled."""
    q = parse_twig(text)
    e, ready = document(spark, DIR, catalog_tree, values=False), elements.dealt(spark, DIR, catalog_tree, q.tags, holistic.split_tag(q), holistic.FAR)
    cols = ["doc_id", "grp", "start_pos", "end_pos", "level", "tag", "path"]
    own = e.where(F.col("tag").isin(q.tags))
    want = holistic._split(own, assign_streams(own, Scheme.PREFIX_PATH), q, Scheme.PREFIX_PATH).select(*cols)
    assert sorted(map(tuple, ready.select(*cols).collect())) == sorted(map(tuple, want.collect()))
    rows = holistic._cursor_rows(ready, q, Scheme.PREFIX_PATH, True, Run, None, False, dealt=True, kinds=("path",), lean=True)
    assert "Exchange hashpartitioning" not in rows._jdf.queryExecution().executedPlan().toString()
    a, b = (sorted(map(tuple, holistic.multi_stream_twig_join(x, q, collect="counts", **how).collect())) for x, how in ((ready, {"dealt": True}), (e, {"split": True})))
    assert a == b and a
