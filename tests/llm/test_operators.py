import io
import re

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from grove.llm import decontam, exact, jaccard, lines, packing, sharding, textblocks, tokencounts, toxicity, warc

WORDS = "alpha beta gamma delta eps zeta eta theta iota kappa lam mu nu xi omi pi rho sig tau ups".split()


def words(n, seed):
    return " ".join(np.random.default_rng(seed).choice(WORDS, n))


def docs(spark, rows):
    return spark.createDataFrame(rows, "doc_id long, text string, source string, sid string, n long")


def case(spark):
    base = words(120, 1)
    near = base.replace(base[:20], "Different start here", 1)
    texts = [(1, base), (2, base), (3, near), (4, words(90, 2)), (5, None), (6, ""), (7, "one two"), (8, "One TWO"), (9, "  \n"), (None, base), (10, words(4000, 3)), (10, words(4000, 3))]
    return docs(spark, [(i, t, "s", "x", 1) for i, t in texts])


def shingles(text):
    w = re.findall(r"[^\x20\x09-\x0D]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in text or ""))
    return {tuple(w)} if 0 < len(w) < 5 else {tuple(w[i : i + 5]) for i in range(len(w) - 4)}


def brute_components(rows):
    sets = [shingles(t) for _, t in rows]
    group = list(range(len(rows)))
    for i in range(len(rows)):
        for j in range(i):
            if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= 75 * len(sets[i] | sets[j]):
                a, b = group[i], group[j]
                group = [b if g == a else g for g in group]
    least = {}
    for g, (i, _) in zip(group, rows, strict=True):
        if i is not None:
            least[g] = min(least.get(g, i), i)
    return sorted(((i, len(s), least.get(g)) for (i, _), s, g in zip(rows, sets, group, strict=True)), key=str)


def test_jaccard_against_brute_force(spark):
    df = case(spark)
    rows = [(r["doc_id"], r["text"]) for r in df.collect()]
    assert sorted(map(tuple, jaccard.NgramJaccardJoin().classes(df).collect()), key=str) == brute_components(rows)
    rng, chain = np.random.default_rng(5), []
    text = words(60, 9).split()
    for i in range(60):  # a chain of small edits: neighbours link, ends do not
        if i % 3 == 0:
            text = [*text]
            text[int(rng.integers(60))] = f"w{i}"
        chain.append((i, " ".join(text)))
    got = jaccard.NgramJaccardJoin().classes(spark.createDataFrame(chain, "doc_id long, text string"))
    assert sorted(map(tuple, got.collect()), key=str) == brute_components(chain)
    assert jaccard.NgramJaccardJoin().classes(df.limit(0)).count() == 0


def test_jaccard_with_tiny_tiles(spark):
    """Salted tiles, blocks and several star rounds: the sizes of work must not change a result."""
    for seed in (1,):
        rng = np.random.default_rng(seed)
        stems = [[f"s{g}w{int(x)}" for x in rng.integers(0, 40, 40)] for g in range(5)]
        common = [f"c{i}" for i in range(30)]  # a passage that many texts share
        rows = []
        for i in range(160):
            t = list(stems[int(rng.integers(5))])
            for _ in range(int(rng.integers(0, 4))):
                t[int(rng.integers(len(t)))] = f"x{int(rng.integers(9))}"
            rows.append((i, " ".join(t[: int(rng.integers(30, 41))] + (common if rng.random() < 0.6 else []))))
        join = jaccard.NgramJaccardJoin(tile_rows=5, heavy_chunk=600, heavy_local=2, heavy_limit=200)
        got = join.classes(spark.createDataFrame(rows, "doc_id long, text string").repartition(4))
        assert sorted(map(tuple, got.collect()), key=str) == brute_components(rows)


def test_signature_bound():
    rng = np.random.default_rng(0)
    for n, m in ((100, 120), (700, 900), (5000, 5200)):
        a = np.unique(rng.integers(0, 2**63, n, dtype=np.uint64))
        b = np.unique(np.concatenate([a[: n // 2], rng.integers(0, 2**63, m - n // 2, dtype=np.uint64)]))
        apart = jaccard.differing_bits(jaccard.signature(a), jaccard.signature(b))
        assert (len(a) + len(b) - apart) // 2 >= len(np.intersect1d(a, b))


def test_exact_dedup(spark):
    out = {(r["doc_id"], r["keep_id"], r["group_size"], r["kept"]) for r in exact.exact_dedup(case(spark)).collect()}
    assert (1, 2, 3, False) in out and (2, 2, 3, True) in out and (None, 2, 3, False) in out and (5, 6, 2, False) in out and (7, 7, 1, True) in out
    assert sum(r["kept"] for r in exact.exact_dedup(case(spark)).where("doc_id = 10").collect()) == 1
    assert exact.exact_dedup(case(spark).limit(0)).count() == 0


def test_decontamination(spark):
    item = "A train leaves Boston at 7 km and travels with Alice for nine hours until it meets the river near the old mill"
    other = "A train leaves Denver at 93 km and travels with Robert for nine hours until it meets the river near the old mill"
    bench = spark.createDataFrame([(1, item), (2, None), (3, "tiny item")], "item_id long, text string")
    rows = [(1, f"Some words first. {item} and more", "s", "x", 1), (2, other, "s", "x", 1), (3, words(200, 4), "s", "x", 1), (4, None, "s", "x", 1), (5, "", "s", "x", 1), (None, item, "s", "x", 1)]
    out = {r["doc_id"]: r["contaminated"] for r in decontam.decontaminate(docs(spark, rows), bench).collect()}
    assert out == {1: True, 2: True, 3: False, 4: False, 5: False, None: True}
    assert decontam.decontaminate(docs(spark, rows), bench.limit(0)).where("contaminated").count() == 0
    assert decontam.decontaminate(docs(spark, []).limit(0), bench).count() == 0


def test_decontamination_of_items_dense_in_numbers_and_names(spark):
    items = ["What is 345 + 678?", "12 14 17 19 23 29 31 37 41 43 47 53", "Alice Baker met Carl Dunn and Eve Frost in Rome", "Compute 12"]
    bench = spark.createDataFrame(list(enumerate(items, 1)), "item_id long, text string")
    rows = [(k, f"Some Words Before {t} and more after", "s", "x", 1) for k, t in enumerate(items, 1)]
    rows += [(11, "What is 345 + 679?", "s", "x", 1), (12, "12 14 17 19 24 29 31 37 42 43 47 54", "s", "x", 1), (13, "Compute 13", "s", "x", 1)]
    out = {r["doc_id"]: r["benchmark_items"] for r in decontam.decontaminate(docs(spark, rows), bench).collect()}
    assert out == {1: [1], 2: [2], 3: [3], 4: [4], 11: [], 12: [], 13: []}


def test_decontamination_judges_each_aligned_occurrence(spark):
    item = "a bus with 31 seats and 31 doors leaves the town by 31 roads for the 31 hills beyond the sea"
    bench = spark.createDataFrame([(1, item)], "item_id long, text string")
    part = "a bus with 52 seats and 52 doors leaves the town by"
    rows = [(1, f"{part} noon. Then {item.replace('31', '90')}", "s", "x", 1), (2, "nothing here", "s", "x", 1)]
    met = decontam.contaminated_items(docs(spark, rows), bench).collect()
    assert [(r["rid"], r["item_id"]) for r in met] == [(1, 1)]


def test_toxicity(spark):
    rows = [(i, words(30, i) + (" you idiot." if i % 4 == 0 else "."), "s", "x", 1) for i in range(300)] + [(1000, None, "s", "x", 1), (1001, "", "s", "x", 1)]
    labels = spark.createDataFrame([(i, 1, int(i % 4 == 0)) for i in range(300)] + [(5, None, None)], "doc_id long, quality int, toxic int")
    g = toxicity.fit_grammar(docs(spark, rows), labels)
    out = {r["doc_id"]: r for r in toxicity.toxicity_scores(docs(spark, rows), g).collect()}
    assert all(out[i]["toxic"] == (i % 4 == 0) for i in range(300)) and not out[1000]["toxic"] and not out[1001]["toxic"]
    empty = toxicity.fit_grammar(docs(spark, rows), labels.limit(0))
    assert toxicity.toxicity_scores(docs(spark, rows), empty).where("toxic").count() == 0


def test_warc(spark):
    pages = spark.createDataFrame([(1, "http://a", "x" * 120), (2, "http://b", "x" * 120), (3, None, "short"), (4, "u", "short"), (5, "u", None), (None, "u", "x" * 120), (6, "u", "é" * 60)], "page_id long, url string, html string")
    out = {(r["page_id"], r["payload_bytes"], r["record_type"], r["refers_to"]) for r in warc.roundtrip(pages).collect()}
    assert out == {(1, 120, "response", None), (2, 120, "revisit", 1), (3, 5, "response", None), (4, 5, "response", None), (5, 0, "response", None), (None, 120, "response", None), (6, 120, "response", None)}
    path = warc.write_archive(pages)
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    assert warc.read_archive(spark, path, pushdown="true").where("record_type = 'revisit'").select("page_id").collect()[0][0] == 2
    assert warc.read_archive(spark, path, recordType="revisit", payload="false").count() == 1
    assert warc.roundtrip(pages.limit(0)).count() == 0
    row = {"record_type": "response", "page_id": 1, "target_uri": "u", "payload": "hi", "payload_digest": "d", "payload_bytes": 2, "refers_to": None}
    assert list(warc.read_records(io.BytesIO(warc.encode_record(row) * 2), pages={1}))[1][-1] == "hi"


def test_packing(spark):
    df = docs(spark, [(i, words(50 + i % 300, i % 40), f"s{i % 3}", "x", 1) for i in range(200)] + [(900, None, None, "x", 1), (901, words(5000, 1), "s", "x", 1), (None, "", "s", "x", 1)])
    out = packing.best_fit_packing(df).toPandas()
    assert set(out.doc_id.dropna()) == {*range(200), 900, 901}
    assert out.groupby("bin_id").n_tokens.sum().max() <= packing.CAPACITY
    where, _, bins = packing.pack_group([10] * 5, [0] * 5, [1] * 5, 100)
    assert sorted(where) == [0, 1, 2, 3, 4] and bins == 5
    assert packing.best_fit_packing(df.limit(0)).count() == 0


def test_packing_finds_the_tightest_bin_without_the_source():
    rng = np.random.default_rng(9)
    cases = [([60] * 400 + [40, 40], [0] * 399 + [1, 0, 0], list(range(402)), 100), ([5, 5], [0, 0], [1, 2], 100)]
    for _ in range(30):
        n = 120
        cluster = rng.integers(0, 60, n)
        cases.append((rng.integers(1, 50, 60)[cluster].tolist(), np.minimum(rng.integers(0, 8, n), 5).tolist(), cluster.tolist(), 100))
    for sizes, sources, clusters, capacity in cases:
        where, offset, bins = packing.pack_group(sizes, sources, clusters, capacity)
        left, held, seen = [], [], set()
        for i in sorted(range(len(sizes)), key=lambda i: (-sizes[i], clusters[i], i)):
            fits = [left[b] for b in range(len(left)) if left[b] >= sizes[i] and not held[b] & {("s", sources[i]), ("c", clusters[i])}]
            if where[i] == len(left):
                assert not fits
                left.append(capacity)
                held.append(set())
            else:
                assert left[where[i]] == min(fits) and not held[where[i]] & {("s", sources[i]), ("c", clusters[i])}
            assert offset[i] == capacity - left[where[i]]
            left[where[i]] -= sizes[i]
            held[where[i]] |= {("s", sources[i]), ("c", clusters[i])}
        assert bins == len(left)


def test_line_dedup(spark):
    block = "\n".join(words(20, k) for k in (50, 51, 52))
    rows = [(1, f"intro one\n{block}\nend", "s", "x", 1), (2, f"other start\n\n{block}\nother end", "s", "x", 1), (3, "intro one\nclean text", "s", "x", 1), (4, None, "s", "x", 1), (5, "", "s", "x", 1), (2, f"other start\n\n{block}\nother end", "s", "x", 1)]
    out = {r["doc_id"]: r for r in lines.line_dedup(docs(spark, rows)).collect()}
    assert out[2]["text"] == "other start\n\nother end" and out[2]["n_lines_removed"] == 3
    assert out[1]["n_lines_removed"] == out[3]["n_lines_removed"] == 0 and out[4]["text"] is None
    assert lines.aligned_blocks([0, 1, 5], [4, 5, 0], {0: 20, 1: 20, 5: 30}) == {0, 1, 5}
    assert lines.line_dedup(docs(spark, rows).limit(0)).count() == 0


def test_line_dedup_whatever_the_first_owner_of_each_line(spark):
    part = [words(10, k) for k in range(70, 76)]
    block = "\n".join(part[:4])
    rows = [(k, f"start {k}\n{part[k - 1]}\nend {k}", "s", "x", 1) for k in (1, 2, 3, 4)]
    rows += [(5, f"five\n{block}\nfive ends", "s", "x", 1), (6, f"six\n{block}\n\nsix ends", "s", "x", 1), (7, f"seven\n{part[0]}\n{part[2]}\n{part[1]}", "s", "x", 1)]
    out = {r["doc_id"]: r for r in lines.line_dedup(docs(spark, rows)).collect()}
    assert out[6]["text"] == "six\n\nsix ends" and out[6]["n_lines_removed"] == 4
    assert all(out[k]["n_lines_removed"] == 0 for k in (1, 2, 3, 4, 5, 7))


def test_spans_cover_every_block():
    rng = np.random.default_rng(5)
    for _ in range(200):
        n = rng.integers(1, 12, 9)
        first, last = lines.spans(n, np.zeros(9, int), np.full(9, 9), 25)
        for a in range(9):
            for z in range(a + 2, 10):
                if n[a:z].sum() >= 25:
                    assert {x for i, j in zip(first, last, strict=True) if a <= i and j < z for x in range(i, j + 1)} == set(range(a, z))


def test_token_counts(spark):
    rows = [(i, words(i * 7, i), "s", "x", 1) for i in range(30)] + [(50, None, "s", "x", 1), (51, "", "s", "x", 1)]
    df = docs(spark, rows).repartition(3)
    enc = tokencounts.encoding(tokencounts.TOKENIZER)
    want = sorted((i, len(enc.encode_ordinary(t or ""))) for i, t, *_ in rows)
    folder, manifest = tokencounts.write_token_files(df)
    for block in (7, 64, 4096):
        counts = tokencounts.separator_scan(spark, folder, manifest.select("file"), block_tokens=block)
        assert sorted(map(tuple, manifest.join(counts.where("closed"), ["file", "ordinal"]).select("id", "n_tokens").collect())) == want
    assert sorted(map(tuple, tokencounts.token_counts(df).collect())) == want


def test_sharding(spark):
    df = docs(spark, [(i, words(i % 50, i), "s", "x", 1) for i in range(2000)] + [(None, None, "s", "x", 1)])
    rows = sharding.sized(df)
    first = sharding.balanced_map(sharding.slot_bytes(rows), 8)
    out = sharding.place(rows, first).toPandas()
    assert len(out) == 2001
    for _, g in out.groupby("shard"):
        assert sorted(g.slot) == list(range(len(g)))
    by = out.groupby("shard")["size"].sum()
    assert by.max() / by.min() < 1.1
    grown = sharding.grown_map(first, 8).toPandas().set_index("virtual_slot").shard
    old = first.toPandas().set_index("virtual_slot").shard
    moved = grown[grown != old.reindex(grown.index)]
    assert len(moved) and set(moved) == {8}


@pytest.mark.parametrize("text", ["", "  ", "a", "A b\tC\n", "é Öl ABC.", "x" * 5000])
def test_word_hashes_match_plain_split(text):
    column = pa.array([text, "other words", text])
    for lo, hi, raw, offsets in textblocks.byte_slices(column):
        starts, ends, at = textblocks.word_bounds(raw, offsets)
        assert [raw[s:e].tobytes().decode() for s, e in zip(starts, ends, strict=True)] == 2 * re.findall(r"[^\x20\x09-\x0D]+", text)[:0] + re.findall(r"[^\x20\x09-\x0D]+", text) + ["other", "words"] + re.findall(r"[^\x20\x09-\x0D]+", text)
        h = textblocks.word_hashes(raw, starts, ends)
        n = at[1] - at[0]
        assert (h[:n] == h[at[2] :]).all() and (lo, hi) == (0, 3)
