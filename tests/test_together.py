"""Cursor runs side by side tell what they tell one after the other."""

import random

import pytest

from grove import workloads
from grove.docs import builders
from grove.docs.label import from_nested
from grove.model import ELEMENTS, Scheme, parse_twig
from grove.operators import holistic, setjoin
from grove.operators.cursor import Run, TagRun
from grove.sources import elements

TEXTS = ["a[b]/c", "a[//b]//c", "a/b[//c/d]/e", "//a//b[c]//d", "a[//b/c][//d]/e", "a//b//c"]
KINDS = [(Scheme.TAG, False, TagRun, None, False), (Scheme.TAG, False, TagRun, 3, False), (Scheme.TAG_LEVEL, True, Run, None, False), (Scheme.TAG_LEVEL, True, Run, None, True), (Scheme.PREFIX_PATH, True, Run, None, False),
         (Scheme.TAG_LEVEL, False, Run, None, False), (Scheme.PREFIX_PATH, False, Run, None, False)]


def told(rows):
    return sorted((r["doc_id"] is None, r["doc_id"] or 0, r["kind"], r["name"], r["starts"] or [], r["value"] or 0) for r in rows)


@pytest.mark.parametrize("text", TEXTS)
def test_side_by_side_as_one_by_one(spark, monkeypatch, text):
    rng = random.Random(text)

    def tree(depth):
        return (rng.choice("abcde"), [tree(depth - 1) for _ in range(rng.randint(0, 4))] if depth else [])

    rows = [r for doc in range(200) for r in from_nested(tree(rng.randint(3, 6)), doc or None)]
    e, q = spark.createDataFrame(rows, ELEMENTS).repartition(2).cache(), parse_twig(text)
    seen = set()
    for scheme, prune, runner, ahead, levels in KINDS if "//" not in text[1:] else [k for k in KINDS if not k[4]]:
        how = e, q, scheme, prune, runner, ahead, levels
        got = told(holistic._cursor_rows(*how, kinds=("path", "measure")).collect())
        # a class of its own is run one by one
        want = told(holistic._cursor_rows(*how[:4], type("Alone", (runner,), {}), *how[5:], kinds=("path", "measure")).collect())
        assert got == want
        seen |= {r[3] for r in got}
    assert {"elements_scanned", "peak_stacked", "intermediate_paths", "min_updates"} <= seen


@pytest.mark.parametrize("text", TEXTS[:3])
def test_few_or_long_runs(spark, text):
    """Runs that end beyond a batch, and so few that they are taken alone."""
    rng = random.Random(text)

    def tree(depth):
        return (rng.choice("abcde"), [tree(depth - 1) for _ in range(rng.randint(2, 5))] if depth else [])

    rows = [r for doc in range(3) for r in from_nested(tree(8), doc)]
    e, q = spark.createDataFrame(rows, ELEMENTS).repartition(1), parse_twig(text)
    one, all_ = (told(holistic._cursor_rows(e, q, Scheme.TAG_LEVEL, True, r, None, False, kinds=("path", "measure")).collect()) for r in (type("Alone", (Run,), {}), Run))
    assert one == all_ and one


def test_word_trees_are_measured_from_records(spark, tmp_path):
    """Stored word trees give the cursor joins the same runs as elements that are labelled one by one, and no element table is written."""
    texts = [(k, " ".join("x" * random.Random(k * 1000 + i).choice([1, 2, 2, 3, 4, 5, 7, 13]) for i in range(k * 7 % 200))) for k in range(60)]
    spark.createDataFrame([*texts, (100, None), (101, "")], "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    whole = builders.word_trees(spark, str(tmp_path)).cache()
    twigs = [parse_twig(workloads.TWIGS[n][1]) for n in ("T2", "T4")]
    packed, lines = builders.word_trees.held(spark, str(tmp_path), twigs)
    for q, lined in zip(twigs, lines, strict=True):
        for m, own in (("tag", packed), ("lookahead", packed), ("tag_level", packed), ("prefix_path", lined)):
            got, want = (told(r for r in workloads.METHODS[m](x, q, collect="run", **how).collect() if r["value"] != 0) for x, how in ((own, {"dealt": True}), (whole, {})))
            assert got == want and (got or q is twigs[1])  # T4 has few lines in so few words
        assert told_matches(lined, q) == told_matches(whole, q)
    before = set(elements._stored)
    assert {r["workload"] for r in workloads.measure(spark, str(tmp_path), ("T2",))} == {"T2"}
    assert set(elements._stored) == before


def told_matches(e, q):
    return sorted(map(tuple, setjoin.set_twig_join(e, q).collect()))
