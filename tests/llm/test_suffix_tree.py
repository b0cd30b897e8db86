import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from grove.llm import suffixtree
from grove.llm.suffixtree import DEPTH, MIN_COUNT, MIN_GAIN, PRIOR, language_model_scores

WORDS = "alpha beta gamma delta eps zeta eta theta iota kappa lam mu nu xi omi pi rho sig tau ups".split()


def tokens(text):
    return [*re.findall(r"[^\x20\x09-\x0D]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "")), None]


class Brute:
    """The same tree in dictionaries. spell: log10 of an unseen word's spelling."""

    def __init__(self, texts, spell, hot=1 << 60):
        self.spell, self.hot = spell, hot
        self.counts = [defaultdict(Counter) for _ in range(DEPTH + 1)]
        for t in texts:
            line = ["<start>"] * DEPTH + tokens(t)
            for i in range(DEPTH, len(line)):
                for d in range(DEPTH + 1):
                    self.counts[d][tuple(line[i - d : i])][line[i]] += 1
        self.root = self.counts[0][()]
        self.total, self.once = sum(self.root.values()), sum(n == 1 for n in self.root.values())
        self.unseen = (self.once + 0.5) / (self.total + 1)
        self.states = {}

    def weight(self, context):
        n = sum(self.counts[len(context)][context].values())
        if n >= self.hot:
            return PRIOR * n**0.75
        if len(context) > 1 and n < MIN_COUNT:
            return 0
        if context not in self.states:
            seen, gain = self.counts[len(context)][context], 0.0
            w = PRIOR * len(seen)
            for t, c in seen.items():
                parent = 2 ** (-np.clip(np.round(-8 * np.log2(self.p(context[1:], t))), 0, 255) / 8)
                gain += c * np.log((c / parent + w) / (n + w))
            self.states[context] = w if gain >= MIN_GAIN else 0
        return self.states[context]

    def p(self, context, t):
        if not context:
            return (1 - self.unseen) * self.root[t] / self.total if self.root[t] else self.unseen * 10.0 ** self.spell(t)
        below = self.p(context[1:], t)
        whole = len(context) < 2 or (context[-1] != "<start>" and self.state(context[1:]))
        if not whole or not self.state(context):
            return below
        seen, w = self.counts[len(context)][context], self.weight(context)
        return (seen[t] + w * below) / (sum(seen.values()) + w)

    def state(self, context):
        return context in self.counts[len(context)] and self.weight(context) > 0

    def score(self, text):
        line = ["<start>"] * DEPTH + tokens(text)
        return sum(np.log10(self.p(tuple(line[i - DEPTH : i]), line[i])) for i in range(DEPTH, len(line)))


def corpus():
    rng = np.random.default_rng(3)
    base = [" ".join(rng.choice(WORDS, 25, p=np.arange(20, 0, -1) / 210)) for _ in range(12)]
    texts = [base[int(rng.integers(12))] + " " + " ".join(rng.choice(WORDS, 8)) for _ in range(70)] + [f"new{i} Words, here." for i in range(6)] + [None, "", " \n", "é " * 300, "x" * 400]
    rows = [(i, t, 1) for i, t in enumerate(texts)]
    return [*rows, (None, base[0], 1), (3, texts[3], 1), (3, texts[3], 1)]


@pytest.mark.parametrize(("sizes", "hot"), [({}, 1 << 60), ({"chunk_bytes": 700, "part_keys": 40}, 1 << 60), ({"chunk_bytes": 900, "part_keys": 60, "hot": 60}, 60)])
def test_scores_against_dictionaries(spark, sizes, hot):
    rows = corpus()
    df = spark.createDataFrame(rows, "doc_id long, text string, Text_ int").withColumnRenamed("Text_", "held_out").repartition(3)
    got = sorted(map(tuple, language_model_scores(df, **sizes).collect()), key=str)
    held = lambda i: zlib.crc32(b"" if i is None else str(i).encode()) % 5 == 1
    train = [t for i, t, _ in rows if not held(i)]
    model = Brute(train, None, hot)
    ours = suffixtree.Root(model.total, len(model.root), model.once, None)
    want = []
    for i, t, _ in rows:
        ts = tokens(t)
        base = sum(np.log10(model.root[x] + 0.5) - ours.floor for x in ts)
        want.append((i, held(i), len(ts), sum(model.root[x] > 0 for x in ts), model.total, base))
    want.sort(key=str)
    assert [g[:5] for g in got] == [w[:5] for w in want]
    assert np.allclose([g[5] for g in got], [w[5] for w in want])
    known = {i: t for i, t, _ in rows if all(model.root[x] for x in tokens(t))}
    assert len(known) > 40
    model.spell = lambda w: 0.0
    for g in got:
        if g[0] in known:
            assert np.isclose(g[6], model.score(known[g[0]]))


def test_probabilities_sum_to_one():
    model = Brute([t for _, t, _ in corpus()], lambda w: 0.0)
    for context in [("<start>", "<start>"), ("<start>", "alpha"), ("alpha", "beta"), ("beta", "beta"), ("none", "eta")]:
        assert np.isclose(sum(model.p(context, t) for t in [*model.root, "never seen"]), 1)  # with a spelling of 1, the unseen word has all the unseen mass
    s = suffixtree.Spelling(np.array([5, 70, 900]), np.array([4, 2, 9]), np.ones(256))
    assert np.allclose((10.0 ** s.table.reshape(-1, suffixtree.CLASSES).astype(float)).sum(1), 1, atol=1e-5)
    raw = np.frombuffer(b"ab a Zz", np.uint8)
    starts, ends, _ = suffixtree.word_bounds(raw, np.array([0, len(raw)]))
    assert (s.score(raw, starts, ends) < 0).all()


def test_held_out_texts_are_likelier_than_by_shares(spark):
    rng = np.random.default_rng(8)
    follow = {w: rng.choice(WORDS, 2) for w in WORDS}

    def text(k):
        line = [WORDS[k % 20]]
        for _ in range(40):
            line.append(str(rng.choice(follow[line[-1]])))
        return " ".join(line)

    df = spark.createDataFrame([(i, text(i)) for i in range(300)], "doc_id long, text string")
    out = language_model_scores(df).where("held_out").agg((F.sum("score") / F.sum("n_tokens")).alias("m"), (F.sum("base_score") / F.sum("n_tokens")).alias("b")).first()
    assert out["m"] > out["b"] + 0.5


def test_no_rows_and_no_training_rows(spark):
    df = spark.createDataFrame(corpus(), "doc_id long, text string, n int")
    assert language_model_scores(df.limit(0)).count() == 0
    only = df.where(F.crc32(F.col("doc_id").cast("string")) % 5 == 1)
    out = language_model_scores(only).collect()
    assert out and all(r["held_out"] and r["score"] < 0 and r["n_known"] == 0 and r["train_tokens"] == 0 for r in out)


def test_size_of_work_does_not_change_scores(spark):
    """A context that is cut in pieces is tested, and its followers counted, as one that is not."""
    df = spark.createDataFrame([r[:2] for r in corpus()], "doc_id long, text string").repartition(3)
    whole, pieces = ([r["score"] for r in language_model_scores(df, chunk_bytes=900, part_keys=60, cut=cut).sort("doc_id", "score").collect()] for cut in (1 << 60, 9))
    assert len(whole) == len(corpus())
    assert np.allclose(whole, pieces, rtol=1e-12)


def test_frequent_contexts_are_tested_by_default():
    assert suffixtree.Root(10, 3, 1, None).hot > 1 << 60


def test_words_named_by_place_or_by_hash_score_the_same(spark):
    df = spark.createDataFrame([r[:2] for r in corpus()], "doc_id long, text string").repartition(3)
    key = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(key, None)
    by_hash, some, most = ([r["score"] for r in language_model_scores(df, chunk_bytes=900, part_keys=60, cut=30, named=k).sort("doc_id", "score").collect()] for k in (0, 9, suffixtree.NAMED))
    assert len(most) == len(corpus())
    assert by_hash == some == most
    assert spark.conf.get(key, None) == before


def test_counts_above_a_byte_are_written_in_few_bytes():
    n = np.random.default_rng(5).integers(200, 600, 20000)
    small = np.array([0, 254, 255, 256, 70000, 1 << 40])
    size, blob = suffixtree._packed(n, small, np.zeros(0, np.int64), small.astype(np.uint64))
    got = suffixtree._unpacked(size, blob)
    assert [x.tolist() for x in got] == [n.tolist(), small.tolist(), [], small.tolist()]
    assert len(blob) < 2 * len(n)


def test_messages_name_frequent_words_in_few_bytes():
    rng = np.random.default_rng(6)
    texts = [" ".join(f"w{k}" for k in np.minimum(rng.zipf(1.3, 300), 4000)) for _ in range(200)]
    batch = pa.RecordBatch.from_arrays([pa.array(range(200)), pa.array([False] * 200), pa.array(texts)], ["id", "held_out", "text"])
    c = suffixtree.Chunk(next(iter(suffixtree._frames(1 << 23)([batch])))["payload"][0].as_py())
    table = lambda rows: pa.table(dict(zip(("part", "chunk", "size", "blob"), map(list, zip(*rows, strict=True)), strict=True)))
    blobs, [(_, words, times)], (tokens, types, once) = suffixtree.add_words(table(suffixtree.word_needs(7, c, 1)), suffixtree.NAMED)
    assert tokens == len(c.seq) and types == len(words) == len(c.words)
    assert (np.diff(times) <= 0).all()
    root = suffixtree.Root(tokens, types, once, suffixtree.Spelling(np.array([5]), np.array([4]), np.ones(256)))
    answers = {0: suffixtree._unpacked(*blobs[0])}
    for level, most in ((1, 0.8), (2, 0.65)):
        context, number, chosen, occurs, logp, _ = suffixtree.climb(c, answers, root, 1, {})
        said = {}
        for k in (0, 500, len(words)):
            names = suffixtree.Names(words[:k])
            rows = list(suffixtree.pair_needs(7, c, level, context, number, chosen, occurs, logp, 1, suffixtree.CUT, names))
            said[k] = sum(len(r[3]) for r in rows), suffixtree.add_pairs(table(rows), level, names)[0]
        assert said[0][1] == said[500][1] == said[len(words)][1]
        assert said[len(words)][0] < most * said[0][0]
        answers[level] = suffixtree._unpacked(*said[0][1][0])
