import random
import re

import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from grove import workloads
from grove.model import parse_twig

DIR = "/root/testdata/sf0.001"
GOLD = {"X1": 150, "X2": 12180, "X3": 2407, "X3m": 12180, "X4": 143021, "X5": 114908, "Y1": 281, "Y2": 337, "Y3": 369, "Y4": 197, "Y5": 474, "T1": 11644, "T2": 350, "T2m": 7671, "T3": 3, "T4": 7, "T5": 0}


@pytest.mark.parametrize("name", GOLD)
def test_match_counts(spark, name):
    assert (workloads.QUERIES[f"match_{name}"](spark, DIR).agg(F.sum("matches")).first()[0] or 0) == GOLD[name]


def test_every_oracle_has_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_set_plan_has_no_nested_loop(spark):
    df = workloads.QUERIES["match_X5"](spark, DIR)
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert not re.search("NestedLoop|Cartesian", plan)


def test_whole_texts_are_matched(spark, tmp_path):
    rng = random.Random(3)
    texts = {1: " ".join("x" * rng.randint(2, 9) for _ in range(150)), 2: " ".join(["yyyyyyyyy"] * 100 + ["xx", "xxxx", "xxxxxxx"]), 3: None, 4: ""}
    spark.createDataFrame(list(texts.items()), "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))

    def count(ls, twig, node, i):
        """Matches of the part of the twig under ``node``, whose word is the i-th."""
        total = 1
        for c in node.children:
            below = [j for j in range(i + 1, len(ls)) if min(ls[i + 1 : j + 1]) >= ls[i] and f"w{ls[j]}" == c.tag]
            if c.axis == "pc":
                below = [j for j in below if max(k for k in range(j) if ls[k] <= ls[j]) == i]
            total *= sum(count(ls, twig, c, j) for j in below)
        return total

    for name in ("T1", "T2", "T2m"):
        twig = parse_twig(workloads.TWIGS[name][1])
        want = {}
        for doc, text in texts.items():
            ls = [len(w) for w in (text or "").split()]
            want |= {(doc, f"w:{i}"): n for i in range(len(ls)) if f"w{ls[i]}" == twig.root.tag and (n := count(ls, twig, twig.root, i))}
        got = {(r["doc_id"], r["root_key"]): r["matches"] for r in workloads.QUERIES[f"match_{name}_whole"](spark, str(tmp_path)).collect()}
        assert got == want
        assert any(int(k[2:]) >= 64 for _, k in got)
