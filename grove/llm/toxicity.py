"""Toxicity by a weighted finite-state pattern grammar.

Tokens are mapped to classes: insult, violence, intent, target, negation, reporting verb, other. Five
transducers, each a table of arcs, are composed into one: negation marks what it governs, threat
makes a threat of an announced act of violence, insult passes on what insults, and target and
reported speech remember whether the clause has one. The composed machine reads the classes of one clause
(text between sentence or clause marks) and emits the weight of each insult or threat; its last
state says under which of the remaining conditions. So each clause ends on one of 16 arcs: insult or
threat, negated or not, with a target or without, reported or not. Insult weights (words and word
beginnings) and the weights of the arcs are learned from labelled rows, around priors: an arc or
a word that no labelled row has shown keeps its prior.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StructField, StructType

from .decontam import _PUNCT, span_hashes
from .store import neutral, restored
from .textblocks import byte_slices, frugal, word_bounds

SAMPLE_ROWS = 12_000  # labelled rows that the lexicon and the arc weights are fitted on, a bound on what the driver takes
STEMS = (4, 5, 6)
MIN_SUPPORT = 8  # toxic rows that have a learned word
MIN_LOG_ODDS = 2.0
MAX_LEXICON = 512  # learned words and beginnings, a size of the model
SEED_WEIGHT, SEED_ROWS = 3.0, 4  # prior log odds of a listed insult, and how many rows that prior counts for
THRESHOLD = 0.7
SCOPE = 3  # tokens that a negation reaches over
# fixed values: closed classes of the grammar, in English, German, French and Spanish
INSULTS = ("idiot idiots moron morons stupid dumb loser losers scum trash pathetic worthless disgusting clown clowns imbecile cretin fool bastard bitch asshole jerk scumbag "
           "dumbass garbage vermin filth ugly dumm dummkopf trottel arschloch blöd idioten abschaum wertlos versager con connard crétin imbécile débile ordure salaud "
           "tonto estúpido estúpida imbécil basura inútil asqueroso gilipollas cabrón").split()
VIOLENCE = "kill hurt destroy burn shoot stab beat strangle murder crush schlagen töten umbringen erschießen verbrennen tuer frapper brûler poignarder matar golpear quemar destruir".split()
INTENT = "will shall gonna going i'll we'll they'll he'll she'll werde werden wird vais va allons vont voy vamos van".split()
TARGETS = "you your yourself u he she they him her them dich dir ihr euch sie ihn tu toi vous te il elle ils tú ti usted ustedes él ella ellos lo la".split()
NEGATIONS = "not never no none isn't aren't wasn't don't won't can't wouldn't nicht kein keine nie niemals pas jamais aucun nunca jamás ningún".split()
REPORTS = "said says say wrote writes quoted quotes called according sagte sagt schrieb laut dit écrit selon dijo escribió según".split()
_BREAK = np.zeros(256, bool)
_BREAK[[ord(c) for c in ".,;:!?|"]] = True

# classes of tokens, and the symbols that machines pass on
OTHER, INSULT, VIOLENT, INTEND, TARGET, NEGATION, REPORT, NOT_INSULT, NOT_VIOLENT, THREAT, NOT_THREAT = range(11)
READ = 7  # the first so many are read from the text
EMITS = (INSULT, NOT_INSULT, THREAT, NOT_THREAT)


class Transducer:
    """States from 0, arcs (state, symbol read) -> (next state, symbol written). A symbol without an arc is passed on and leaves the state."""

    def __init__(self, states: int, arcs: dict[tuple[int, int], tuple[int, int]]):
        self.states, self.arcs = states, arcs

    def step(self, state: int, symbol: int) -> tuple[int, int]:
        return self.arcs.get((state, symbol), (state, symbol))


def negation_machine() -> Transducer:
    """State k: the negation reaches k more tokens; what it governs is written as negated."""
    arcs = {}
    for k in range(SCOPE + 1):
        for c in range(READ):
            arcs[k, c] = (max(0, k - 1), {INSULT: NOT_INSULT, VIOLENT: NOT_VIOLENT}.get(c, c) if k else c)
        arcs[k, NEGATION] = (SCOPE, OTHER)
    return Transducer(SCOPE + 1, arcs)


def threat_machine() -> Transducer:
    """Violence that was announced is a threat; other violence is nothing."""
    return Transducer(2, {(0, INTEND): (1, OTHER), (1, INTEND): (1, OTHER), (0, VIOLENT): (0, OTHER), (0, NOT_VIOLENT): (0, OTHER), (1, VIOLENT): (1, THREAT), (1, NOT_VIOLENT): (1, NOT_THREAT)})


def insult_machine() -> Transducer:
    """A negation that itself follows an insult does not take it back; a negated insult after a plain one in the clause only repeats it."""
    return Transducer(2, {(0, INSULT): (1, INSULT), (1, NOT_INSULT): (1, INSULT)})


def memory_machine(symbol: int) -> Transducer:
    """State 1: the clause has the symbol."""
    return Transducer(2, {(0, symbol): (1, OTHER), (1, symbol): (1, OTHER)})


def compose(machines: list[Transducer]) -> tuple[np.ndarray, np.ndarray, list[tuple[int, ...]]]:
    """One machine whose states are the reachable tuples of states, each machine reading what the one before it writes: (next state, symbol written, tuples)."""
    start = (0,) * len(machines)
    number, todo, nxt, out = {start: 0}, [start], [], []
    for state in todo:
        row = []
        for c in range(READ):
            to, symbol = [], c
            for m, s in zip(machines, state, strict=True):
                s, symbol = m.step(s, symbol)
                to.append(s)
            to = tuple(to)
            if to not in number:
                number[to] = len(number)
                todo.append(to)
            row.append((number[to], symbol))
        nxt.append([n for n, _ in row])
        out.append([o for _, o in row])
    return np.array(nxt, np.int16), np.array(out, np.int8), todo


NEXT, WRITES, TUPLES = compose([negation_machine(), threat_machine(), insult_machine(), memory_machine(TARGET), memory_machine(REPORT)])
AIMED = np.array([t[3] for t in TUPLES], bool)
REPORTED = np.array([t[4] for t in TUPLES], bool)
ARCS = [f"{kind}{'_aimed' if aimed else ''}{'_reported' if reported else ''}" for kind in ("insult", "negated_insult", "threat", "negated_threat") for aimed in (0, 1) for reported in (0, 1)]
# prior weights of the arcs, in their order; threats are rare in labelled rows, so theirs alone reach the threshold
PRIOR = np.array([1.5, 0.5, 2.0, 0.7, -0.5, -0.5, -0.5, -0.5, 2.0, 0.5, 6.0, 1.0, -0.5, -0.5, -0.5, -0.5])
BASE_PRIOR = -4.0


def _hash_words(words) -> np.ndarray:
    raw = np.frombuffer(" ".join(words).encode(), np.uint8)
    starts, ends, _ = word_bounds(raw, np.array([0, len(raw)]))
    return np.sort(span_hashes(raw, starts, ends))


_CLASSES = [(c, _hash_words(w)) for c, w in ((VIOLENT, VIOLENCE), (INTEND, INTENT), (TARGET, TARGETS), (NEGATION, NEGATIONS), (REPORT, REPORTS))]
_SEEDS = _hash_words(INSULTS)


def _tokens(raw, offsets):
    """(starts, ends without punctuation, clause number, first token of each row)."""
    starts, ends, at = word_bounds(raw, offsets)
    if not len(starts):
        return starts, ends, starts, np.zeros(len(offsets), np.int64)
    s, e = starts.copy(), ends.copy()
    for _ in range(64):
        lead = (s < e) & _PUNCT[raw[np.minimum(s, len(raw) - 1)]]
        trail = (s < e) & _PUNCT[raw[np.maximum(e - 1, 0)]]
        if not lead.any() and not trail.any():
            break
        s, e = s + lead, e - (trail & (e - 1 >= s + lead))
    new = np.zeros(len(starts) + 1, bool)
    new[at[:-1]] = True
    new = new[:-1]
    new[1:] |= _BREAK[raw[ends[:-1] - 1]]
    lines = np.concatenate([[0], np.cumsum(raw == 10)])
    new[1:] |= lines[starts[1:]] > lines[ends[:-1]]
    clause = np.cumsum(new)
    row = np.searchsorted(at[1:], np.arange(len(starts)), "right")
    full = s < e
    return s[full], e[full], clause[full], np.searchsorted(row[full], np.arange(len(offsets)))


def _feature_hashes(raw, s, e):
    """Hashes of the words and of their beginnings of a few lengths (0 where the word is not longer)."""
    out = [span_hashes(raw, s, e)]
    for n in STEMS:
        h = span_hashes(raw, s, np.minimum(e, s + n))
        out.append(np.where(e - s > n, h + np.uint64(n), np.uint64(0)))
    return out


def run_clauses(classes: np.ndarray, weights: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Runs the composed machine over clauses: (last state of each, weights emitted by symbol of EMITS).

    classes, weights: of the tokens; first: index of each clause's first token. All clauses step at once.
    """
    n, size = len(first), np.diff(np.append(first, len(classes)))
    order = np.argsort(-size, kind="stable")
    start, size = first[order], size[order]
    state, emitted = np.zeros(n, np.int16), np.zeros((n, len(EMITS)))
    for t in range(int(size[0]) if n else 0):
        live = int(np.searchsorted(-size, -t, "left"))  # clauses longer than t
        at = start[:live] + t
        c, s = classes[at], state[:live]
        wrote = WRITES[s, c]
        for k, symbol in enumerate(EMITS):
            hit = wrote == symbol
            emitted[:live][hit, k] += weights[at[hit]]
        state[:live] = NEXT[s, c]
    back = np.argsort(order, kind="stable")
    return state[back], emitted[back]


class Grammar:
    """The fitted model: a lexicon of insults (sorted hashes, weights) and the weights of the composed machine's arcs (base first)."""

    def __init__(self, lexicon: np.ndarray, weights: np.ndarray, beta: np.ndarray):
        self.lexicon, self.weights, self.beta = lexicon, weights, beta

    def insult_weights(self, raw, s, e) -> np.ndarray:
        best = np.zeros(len(s))
        if len(self.lexicon):
            for h in _feature_hashes(raw, s, e):
                at = np.minimum(np.searchsorted(self.lexicon, h), len(self.lexicon) - 1)
                best = np.maximum(best, np.where(self.lexicon[at] == h, self.weights[at], 0))
        return best

    def features(self, column: pa.Array) -> np.ndarray:
        """What the machine emits for each text by arc, summed over its clauses."""
        out = np.zeros((len(column), len(ARCS)))
        for lo, hi, raw, offsets in byte_slices(column):
            s, e, clause, begin = _tokens(raw, offsets)
            if not len(s):
                continue
            insult = self.insult_weights(raw, s, e)
            classes, word = np.where(insult > 0, INSULT, OTHER).astype(np.int8), span_hashes(raw, s, e)
            for c, members in _CLASSES:
                classes[np.isin(word, members)] = c
            weights = np.where(classes == INSULT, insult, SEED_WEIGHT)
            row, k = np.searchsorted(begin[1:], np.arange(len(s)), "right"), clause - clause[0]
            # clauses without insult and violence emit nothing; of a run of other tokens, more than a negation's reach changes nothing
            speaks = np.bincount(k[(classes == INSULT) | (classes == VIOLENT)], minlength=k[-1] + 1) > 0
            last = np.maximum.accumulate(np.where(classes != OTHER, np.arange(len(s)), -SCOPE - 1))
            keep = np.flatnonzero(speaks[k] & (np.arange(len(s)) - last <= SCOPE))
            if not len(keep):
                continue
            classes, weights, row, k = classes[keep], weights[keep], row[keep], k[keep]
            first = np.flatnonzero(np.append(True, k[1:] != k[:-1]))
            state, emitted = run_clauses(classes, weights, first)
            arc = 2 * AIMED[state] + REPORTED[state]
            for j in range(len(EMITS)):
                np.add.at(out, (lo + row[first], 4 * j + arc), emitted[:, j])
        return np.log1p(out)

    def score(self, column: pa.Array) -> np.ndarray:
        z = self.beta[0] + self.features(column) @ self.beta[1:]
        return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def learn_lexicon(column: pa.Array, toxic: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Words and word beginnings that mark label 1: the listed insults, and others by sequential covering.

    A listed insult's weight is its prior, moved by the rows that have it. Of the others, the entry that explains most toxic texts
    that no earlier entry explains is taken next, so words that merely come along in copies of toxic texts are left out.
    """
    def pairs(rows: np.ndarray):
        """Distinct (row, feature) pairs of the rows, slice by slice."""
        for lo, hi, raw, offsets in byte_slices(column.take(pa.array(rows))):
            s, e, _, first = _tokens(raw, offsets)
            if not len(s):
                continue
            row = rows[np.searchsorted(first[1:], np.arange(len(s)), "right") + lo].astype(np.uint64)
            for h in _feature_hashes(raw, s, e):
                pair = np.unique(np.stack([row[h != 0], h[h != 0]]), axis=1)
                yield pair[0].astype(np.int64), pair[1]

    found = list(pairs(np.flatnonzero(toxic)))
    doc, feat = (np.concatenate(c) for c in zip(*found, strict=True)) if found else (np.zeros(0, np.int64), np.zeros(0, np.uint64))
    del found
    names, pos = np.unique(feat, return_counts=True)
    names = np.unique(np.concatenate([names[pos >= MIN_SUPPORT], _SEEDS]))
    at = lambda f: np.minimum(np.searchsorted(names, f), len(names) - 1)
    code = at(feat)
    doc, code = doc[names[code] == feat], code[names[code] == feat]
    pos, neg = np.bincount(code, minlength=len(names)), np.zeros(len(names), np.int64)
    for _, f in pairs(np.flatnonzero(~toxic)):  # of the other rows only these features are counted
        k = at(f)
        neg += np.bincount(k[names[k] == f], minlength=len(names))
    odds = np.log((pos + 0.5) / (toxic.sum() + 1)) - np.log((neg + 0.5) / ((~toxic).sum() + 1))
    seed = np.isin(names, _SEEDS)
    weight = np.where(seed, (SEED_WEIGHT * SEED_ROWS + odds * (pos + neg)) / (SEED_ROWS + pos + neg), odds)
    use = (odds >= MIN_LOG_ODDS)[code] & (pos >= MIN_SUPPORT)[code]
    doc, code = doc[use], code[use]
    by = np.argsort(code, kind="stable")
    doc, code = doc[by], code[by]
    ids, starts = np.unique(code, return_index=True)
    bounds = np.append(starts, len(code))
    open_ = np.ones(len(toxic), bool)
    chosen = []
    while len(ids) and len(chosen) < MAX_LEXICON:
        gain = np.add.reduceat(open_[doc].astype(np.int64), starts)
        value = gain * np.minimum(odds[ids], 6)
        k = int(np.argmax(value))
        if gain[k] < MIN_SUPPORT // 2:
            break
        chosen.append(ids[k])
        open_[doc[bounds[k] : bounds[k + 1]]] = False
    chosen = np.unique(np.concatenate([np.array(chosen, np.int64), np.flatnonzero(seed & (weight > 0))]))
    return names[chosen], weight[chosen]  # names are sorted


def fit(column: pa.Array, toxic: np.ndarray) -> Grammar:
    """The lexicon, then the arcs' weights: the most likely ones under normal priors around PRIOR."""
    lexicon, weights = learn_lexicon(column, toxic)
    g = Grammar(lexicon, weights, np.append(BASE_PRIOR, PRIOR))
    if not len(toxic):
        return g
    x = np.column_stack([np.ones(len(column)), g.features(column)])
    y, prior = toxic.astype(float), g.beta.copy()
    hold = np.diag([1e-2] + [1.0] * len(ARCS))
    beta = prior.copy()
    for _ in range(50):  # Newton steps
        mu = 1 / (1 + np.exp(-np.clip(x @ beta, -30, 30)))
        step = np.linalg.solve(x.T @ (x * (mu * (1 - mu))[:, None]) + hold, x.T @ (y - mu) - hold @ (beta - prior))
        beta += np.clip(step, -2, 2)
        if np.abs(step).max() < 1e-6:
            break
    g.beta = beta
    return g


def fit_grammar(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> Grammar:
    """Fits on at most SAMPLE_ROWS labelled rows that are not held out, in order of a hash of their id; equal texts once.

    Without a labelled row (null ids and null labels are none) the grammar is its priors."""
    labels, _, (key, mark) = neutral(labels, "doc_id", "toxic")
    docs, _, (doc, text) = neutral(docs, id_col, text_col)
    train = labels.select(F.col(key).cast("long").alias("id"), F.col(mark).alias("toxic")).where("toxic is not null and id is not null").where(F.crc32(F.col("id").cast("string")) % 3 != 1)
    train = train.groupBy("id").agg(F.max("toxic").alias("toxic")).orderBy(F.xxhash64("id"), "id").limit(SAMPLE_ROWS)
    rows = docs.select(F.col(doc).cast("long").alias("id"), F.coalesce(F.col(text), F.lit("")).alias("text")).join(F.broadcast(train), "id")
    sample = rows.select("text", "toxic").toArrow()
    pairs = sample.group_by("text").aggregate([("toxic", "max")]).sort_by("text")
    return fit(pairs["text"].combine_chunks(), pairs["toxic_max"].to_numpy() > 0)


def toxicity_scores(docs: DataFrame, grammar: Grammar, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The input's columns with toxicity_score (0 to 1) and toxic (score >= 0.7).

    Null text counts as empty; an empty text has no matched clause and gets the base score. Only the text is
    read. Repeated rows get equal scores. Extra columns pass through, whatever their names; one
    that is named like an output is replaced by it.
    """
    model = docs.sparkSession.sparkContext.broadcast(grammar)
    plain, names, (text,) = neutral(docs, text_col)
    at = plain.columns.index(text)

    @frugal
    def run(batches):
        for b in batches:
            s = model.value.score(b.column(at)) if b.num_rows else np.zeros(0)
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(s, pa.float64())], names=[*b.schema.names, "score"])

    scored = plain.mapInArrow(run, StructType([*plain.schema.fields, StructField("score", DoubleType())]))
    return restored(scored, names, toxicity_score=F.col("score"), toxic=F.col("score") >= THRESHOLD)
