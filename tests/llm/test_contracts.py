"""What every operator does with nulls, empty and long texts, repeated rows, empty tables and clashing names."""

import random
import zlib

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from grove.llm import decontam, exact, jaccard, lines, packing, registry, sharding, suffixtree, tokencounts, toxicity, warc

CLASH = ["__key", "__items", "__rid", "__score", "toxicity_score", "toxic", "contaminated", "benchmark_items", "n_lines_removed", "__id", "__th", "__gone", "c0", "key", "items", "rid", "score", "a.b"]
LONG = " ".join(f"word{i % 997}" for i in range(60_000))
BLOCK = "\n".join(f"line {k} of a shared block has quite a few words in it" for k in range(4))


def odd(spark):
    texts = [(1, "plain text of a document"), (2, None), (3, ""), (None, "plain text of a document"), (None, None), (5, LONG), (6, f"start\n{BLOCK}\nend"), (7, f"other\n{BLOCK}\nends"), (7, f"other\n{BLOCK}\nends"), (8, "You idiot, I will kill you."), (9, " \n\t ")]
    df = spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in texts], "doc_id long, text string, lang string, source string, n_chars long")
    return df.select("*", *[F.lit("x").alias(name) for name in CLASH])


def cased(df):
    """The same with columns that differ from the operators' in case only."""
    return df.toDF(*[f"k{i}" for i in range(len(df.columns))]).select("*", F.lit("x").alias("y"), F.lit("z").alias("z")).toDF(*df.columns, "TEXT", "Doc_Id")


def bench(spark):
    return spark.createDataFrame([(1, "line 0 of a shared block has quite a few words in it", "x"), (2, None, "x"), (None, "nobody", "x"), (1, "line 0 of a shared block has quite a few words in it", "x")], "item_id long, text string, Text2 string").withColumnRenamed("Text2", "TEXT")


CALLS = {
    "op1": lambda s, d: jaccard.NgramJaccardJoin().classes(d), "op2": lambda s, d: exact.exact_dedup(d), "op3": lambda s, d: suffixtree.language_model_scores(d),
    "op4": lambda s, d: decontam.decontaminate(d, bench(s)), "op5": lambda s, d: toxicity.toxicity_scores(d, toxicity.fit_grammar(d, s.createDataFrame([(8, 1), (1, 0), (None, 1), (3, None)], "doc_id long, toxic int"))),
    "op7": lambda s, d: packing.best_fit_packing(d), "op8": lambda s, d: lines.line_dedup(d), "op9": lambda s, d: tokencounts.token_counts(d),
    "op10": lambda s, d: sharding.place(sharding.sized(d), sharding.balanced_map(sharding.slot_bytes(sharding.sized(d)), 3))}


@pytest.mark.parametrize("name", CALLS)
def test_odd_rows_and_clashing_names(spark, name):
    df = cased(odd(spark))
    out = CALLS[name](spark, df)
    rows = out.collect()
    if name == "op7":
        assert sum(r["n_tokens"] for r in rows) == sum(len((r[1] or "").split()) + 1 for r in df.collect())
    else:
        assert len(rows) == df.count()
    assert len({c for c in out.columns}) == len(out.columns)
    assert CALLS[name](spark, df.limit(0)).count() == 0
    at = {c: i for i, c in enumerate(out.columns)}
    by = lambda col: {(r[at["doc_id"]], r[at["text"]] if "text" in at else None): r[at[col]] for r in rows}
    if name == "op4":
        assert {i for (i, _), v in by("contaminated").items() if v} == {6, 7}
    if name == "op5":
        assert {i for (i, _), v in by("toxic").items() if v} == {8}
    if name == "op8":
        assert sorted((r[at["doc_id"]], r[at["n_lines_removed"]]) for r in rows if r[at["n_lines_removed"]]) == [(7, 4), (7, 4)]
    if name == "op10":
        for shard in {r["shard"] for r in rows}:
            mine = sorted(r["slot"] for r in rows if r["shard"] == shard)
            assert mine == list(range(len(mine)))


def test_pages(spark):
    pages = spark.createDataFrame([(1, "u", "h" * 200, "x", "x"), (1, "u", "h" * 200, "x", "x"), (2, None, None, "x", "x"), (None, "u", "", "x", "x"), (3, "u", "long " * 50_000, "x", "x")], "page_id long, url string, html string, a string, b string").toDF("page_id", "url", "html", "HTML", "payload")
    out = warc.roundtrip(pages).collect()
    assert sorted((str(r["page_id"]), r["payload_bytes"], r["record_type"]) for r in out) == [("1", 200, "response"), ("1", 200, "response"), ("2", 0, "response"), ("3", 250_000, "response"), ("None", 0, "response")]


def test_composed_machine_equals_the_machines_in_a_row():
    rng = random.Random(2)
    machines = [toxicity.negation_machine(), toxicity.threat_machine(), toxicity.insult_machine(), toxicity.memory_machine(toxicity.TARGET), toxicity.memory_machine(toxicity.REPORT)]
    for _ in range(300):
        clause, state, one = [rng.randrange(toxicity.READ) for _ in range(rng.randint(1, 12))], [0] * 5, 0
        for c in clause:
            symbol = c
            for k, m in enumerate(machines):
                state[k], symbol = m.step(state[k], symbol)
            assert toxicity.WRITES[one, c] == symbol
            one = toxicity.NEXT[one, c]
            assert toxicity.TUPLES[one] == tuple(state)


def test_threats_negations_and_reports_before_any_label(spark):
    g = toxicity.fit_grammar(odd(spark).limit(0), spark.createDataFrame([], "doc_id long, toxic int"))
    score = lambda t: g.score(__import__("pyarrow").array([t]))[0]
    assert score("I will kill you and burn your house.") >= toxicity.THRESHOLD > score("You are an idiot.") > score("You are not an idiot.")
    assert score("He said I will kill you.") < toxicity.THRESHOLD > score("I will not kill you.") and score("") < 0.1
    assert score("The machine will kill the process") < toxicity.THRESHOLD


def test_slot_map_is_dealt_greedily_and_versions_are_followed(spark, tmp_path):
    rng = random.Random(4)
    slots = [(k, rng.randint(1, 900), 1) for k in range(60)] + [(60, 900, 1), (61, 900, 1)]
    first = sharding.store_map(sharding.balanced_map(spark.createDataFrame(slots, "virtual_slot int, bytes long, rows long"), 5), str(tmp_path / "map"), 1)
    sums, want = [0] * 5, {}
    for slot, size, _ in sorted(slots, key=lambda x: (-x[1], x[0])):
        k = sums.index(min(sums))
        want[slot], sums[k] = k, sums[k] + size
    assert {r["virtual_slot"]: r["shard"] for r in first.collect()} == want
    sharding.store_map(sharding.grown_map(first, 5), str(tmp_path / "map"), 2)
    now = {r["virtual_slot"]: r["shard"] for r in sharding.read_map(spark, str(tmp_path / "map")).collect()}
    assert {r["version"] for r in sharding.read_map(spark, str(tmp_path / "map")).collect()} == {2}
    moved = {k for k in now if now[k] != want[k]}
    assert moved and {now[k] for k in moved} == {5}
    assert {r["virtual_slot"]: r["shard"] for r in sharding.read_map(spark, str(tmp_path / "map"), 1).collect()} == want
    with pytest.raises(Exception):
        sharding.store_map(first, str(tmp_path / "map"), 1)


def test_sharding_columns(spark):
    df = odd(spark).select("doc_id", "text")
    got = sorted(((r["doc_id"], r["size"], r["text_crc32"]) for r in sharding.sized(df).collect()), key=str)
    assert got == sorted(((r[0], len((r[1] or "").encode()) + 16, zlib.crc32((r[1] or "").encode())) for r in df.collect()), key=str)


def test_pipeline(spark, tmp_path):
    rng = random.Random(6)
    text = lambda k: " ".join(random.Random(k).choices("alpha beta gamma delta eps zeta eta theta iota kappa lam mu nu xi omi pi".split(), k=80))
    item = "which of the nine rivers meets the old mill road before it turns north toward the quiet harbour town"
    rows = [(i, text(i)) for i in range(60)]
    rows += [(100, text(3)), (101, " ".join(["changed", *text(4).split()[1:]])), (102, f"{text(900)} {item} {text(901)}"), (103, "I will kill you. You idiot, you moron, you idiot."), (None, text(5)), (None, text(902)), (105, text(903)), (105, text(904)), (106, None), (107, "")]
    d = str(tmp_path)
    spark.createDataFrame([(i, t, "en", f"s{rng.randrange(4)}", len(t or "")) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{d}/documents.parquet")
    spark.createDataFrame([(i, 1, 0) for i in range(60)] + [(103, 0, 1)], "doc_id long, quality int, toxic int").write.parquet(f"{d}/labels.parquet")
    spark.createDataFrame([(1, item)], "item_id long, text string").write.parquet(f"{d}/benchmark.parquet")
    out = corpus_pipeline.run(spark, d).collect()
    ids = [r["doc_id"] for r in out]
    assert set(range(60)) <= set(ids)
    assert {i for i in ids if i is not None and i >= 60} == {100, 105, 106, 107}
    # a copy in one line is emptied by the line stage, which comes first, and an empty text is near to nothing
    assert [r["n_tokens"] for r in out if r["doc_id"] == 100] == [1]
    assert sorted(r["n_tokens"] for r in out if r["doc_id"] is None) == [1, 81] and ids.count(105) == 2
    assert [n for n, _ in corpus_pipeline.STAGES] == ["toxicity", "line_dedup", "ngram_jaccard_join", "benchmark_decontamination", "best_fit_packing"]


def test_every_query_of_the_registry_runs(spark):
    d = "/root/testdata/sf0.001"
    n = spark.read.parquet(f"{d}/documents.parquet").count()
    for name, f in registry.QUERIES.items():
        if name[:3] not in ("op1", "op6", "op7"):
            assert f(spark, d).count() == n, name
