"""Language-model scoring with a probabilistic suffix tree over tokens.

A state is a context of 0 to DEPTH tokens (a text begins after a start mark and its last token is the end). The
root is the share of each token. A longer context that occurs in training (beyond one token, MIN_COUNT times) becomes a state if its suffix is one
and its next-token distribution diverges from its parent's by MIN_GAIN, weighted by its occurrences: no share of
the corpus is asked for, so states grow with it. A state's distribution is smoothed with the parent's, the
more so the more distinct followers it has; a token is scored by the longest suffix state, and one never seen shares the unseen mass
by its spelling (letter classes after three classes). So the probabilities of all texts sum to one at most.

The tree is never in one place and grows with the corpus. Rows are packed in chunks; a chunk asks
for what it needs of a level as sorted arrays, dealt by hashed context to parts of the tree; a part
adds up what all chunks hold, tests its contexts and answers each chunk in the order it asked.
Frequent words are written as places in a list that chunks and parts share, and read as the same hashes again.
"""

from __future__ import annotations

import uuid
from contextlib import contextmanager

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .store import materialise, neutral, new_path
from .textblocks import LOWER, _P, _U, byte_slices, frugal, mix, release_memory, word_bounds, word_hashes

DEPTH = 2  # tokens of the longest context
MIN_COUNT = 2  # occurrences of a context of two tokens or more: a fixed count, so states grow with the corpus
MIN_GAIN = 1.0  # nats that a state must save on its training tokens over its parent: the divergence times the occurrences
PRIOR = 2.0  # the parent's distribution counts for so many tokens for each distinct follower of a state
CUT = 1 << 19  # a context that occurs more often is cut in pieces by its followers, and what they hold is summed up for its test
NEVER = 1 << 62
CHUNK_BYTES = 8 << 20
PART_KEYS = 1 << 20
NAMED = 1 << 16  # words that messages write as two bytes, whatever the input; others are written as bytes of their hash
OWN = 1 << 12  # an array of as many bytes is compressed on its own
WIDE, WIDTHS = (64, 4096), (3, 4, 6)  # a context with more occurrences has more followers, which need more bytes of their hash
START, END = _U(1), _U(0)
# letter classes: a to z, word end, full stop, comma, other ASCII, other bytes
CLOSE, STOP, COMMA, ASCII, OTHER, CLASSES = 26, 27, 28, 29, 30, 32
CLASS = np.full(256, OTHER, np.uint8)
CLASS[:128] = ASCII
CLASS[97:123] = CLASS[65:91] = np.arange(26)
CLASS[ord(".")], CLASS[ord(",")] = STOP, COMMA
_CODEC = pa.Codec("zstd", 3)
_NEED = "part int, chunk long, size long, blob binary"
_NAME = _U((1 << 48) - 1)  # 48 bits tell contexts apart
_LOW = np.array([(1 << 8 * b) - 1 for b in WIDTHS], np.uint64)
_ANSWER = "chunk long, level int, part int, size long, blob binary, tokens long, types long, once long"


def _packed(*arrays: np.ndarray) -> tuple[int, bytes]:
    """(size, compressed bytes) of the arrays. Whole numbers (never negative) take a byte each, and what is above 254 stands in a list of its own. Numbers are written byte by byte, as like bytes compress well."""
    out, apart = [], []
    for a in arrays:
        if a.dtype == np.int64:
            over = a[a > 254] - 255
            a, tail = np.minimum(a, 255).astype(np.uint8), [over.astype(np.min_scalar_type(int(over.max(initial=0))))]
        else:
            tail = []
        for x in (a, *tail):
            out.append(len(x).to_bytes(8, "little") + x.dtype.char.encode() + (b"+" if tail and x is a else b" "))
            raw = np.ascontiguousarray(np.ascontiguousarray(x).view(np.uint8).reshape(len(x), x.itemsize).T).tobytes()
            if len(raw) < OWN:
                out.append(raw)
            else:
                blob = _CODEC.compress(raw, asbytes=True)
                apart += [len(blob).to_bytes(4, "little"), blob]
    raw = b"".join(out)
    head = _CODEC.compress(raw, asbytes=True)
    return len(raw), b"".join([len(head).to_bytes(4, "little"), head, *apart])


def _unpacked(size: int, blob: bytes) -> list[np.ndarray]:
    end = 4 + int.from_bytes(blob[:4], "little")
    raw, at, out = _CODEC.decompress(blob[4:end], size, asbytes=True), 0, []

    def one():
        nonlocal at, end
        kind, more = np.dtype(raw[at + 8 : at + 9].decode()), raw[at + 9 : at + 10] == b"+"
        n = int.from_bytes(raw[at : at + 8], "little")
        at += 10
        if n * kind.itemsize < OWN:
            got = np.frombuffer(raw, np.uint8, n * kind.itemsize, at)
            at += len(got)
        else:
            begin, end = end + 4, end + 4 + int.from_bytes(blob[end : end + 4], "little")
            got = np.frombuffer(_CODEC.decompress(blob[begin:end], n * kind.itemsize, asbytes=True), np.uint8)
        return (got if kind.itemsize == 1 else np.ascontiguousarray(got.reshape(kind.itemsize, n).T).reshape(-1)).view(kind), more

    while at < size:
        a, more = one()
        if more:
            a = a.astype(np.int64)
            a[a == 255] += one()[0].astype(np.int64)
        out.append(a)
    return out


def _planes(values: np.ndarray, width: int) -> list[np.ndarray]:
    """The lowest bytes of the values, byte by byte, as like bytes compress well."""
    return list(np.ascontiguousarray(values.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :width].T))


def _joined(planes: list[np.ndarray]) -> np.ndarray:
    out = np.zeros((len(planes[0]), 8), np.uint8)
    for k, p in enumerate(planes):
        out[:, k] = p
    return out.view("<u8").reshape(-1)


def spelling_cells(raw: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(class code of the three classes before and the class, byte, first letter of each word) of all letters and word ends."""
    size = ends - starts + 1
    first = np.cumsum(size) - size
    word = np.repeat(np.arange(len(size)), size)
    inside = np.arange(int(size.sum())) - first[word]
    closing = inside == size[word] - 1
    byte = LOWER[raw[np.minimum(starts[word] + inside, len(raw) - 1)]]
    cls = np.where(closing, CLOSE, CLASS[byte]).astype(np.int64)
    code = cls.copy()
    for d in (1, 2, 3):
        before = np.full(len(cls), CLOSE, np.int64)
        before[d:] = np.where(inside[d:] >= d, cls[:-d], CLOSE)
        code |= before << (5 * d)
    return code, np.where(closing, ord("a"), byte), first


class Spelling:
    """log10 of the probability of a word's letters and its end; the probabilities of all words sum to one."""

    def __init__(self, cells: np.ndarray, n_cells: np.ndarray, bytes_: np.ndarray):
        count = np.zeros(CLASSES**4)
        count[cells] = n_cells
        live = np.arange(CLASSES) < OTHER + 1
        p = live / live.sum()
        for d in range(4):  # from no class before to three
            n = count.reshape(-1, CLASSES**d, CLASSES).sum(0)
            p = (n + 4.0 * np.tile(p, (CLASSES if d else 1, 1))) / (n.sum(1, keepdims=True) + 4.0)
        with np.errstate(divide="ignore"):
            self.table = np.log10(p).reshape(-1).astype(np.float32)
        self.byte = np.zeros(256)
        for k in (ASCII, OTHER):
            members = np.flatnonzero((CLASS == k) & (LOWER == np.arange(256)))
            self.byte[members] = np.log10((bytes_[members] + 0.5) / (bytes_[members].sum() + 0.5 * len(members)))

    def score(self, raw: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        if not len(starts):
            return np.zeros(0)
        code, byte, first = spelling_cells(raw, starts, ends)
        return np.add.reduceat(self.table[code] + self.byte[byte], first)


def _frames(chunk_bytes: int):
    """Chunks of rows, compressed; and, without a chunk, what the distinct training words of a slice say of spelling."""
    schema = pa.schema([("chunk", pa.int64()), ("payload", pa.binary()), ("tokens", pa.int64()), ("cell", pa.int64()), ("n", pa.int64())])

    def flush(parts):
        t = pa.Table.from_batches(parts).combine_chunks()
        train = ~t["held_out"].to_numpy(zero_copy_only=False).astype(bool)
        cells, letters = np.zeros(CLASSES**4, np.int64), np.zeros(256, np.int64)
        seq, sizes, spans = [], [], []
        for lo, hi, raw, offsets in byte_slices(t["text"]):
            starts, ends, at = word_bounds(raw, offsets)
            h = word_hashes(raw, starts, ends) >> _U(16)  # 48 bits name a word
            count = np.diff(at)
            tokens = np.full(len(h) + hi - lo, END)
            place = np.arange(len(h)) + np.repeat(np.arange(hi - lo), count)
            tokens[place] = h
            spans.append((sum(map(len, seq)), place, raw, starts, ends))
            seq.append(tokens)
            sizes.append(count + 1)
        seq, sizes = np.concatenate(seq), np.concatenate(sizes)
        codes, words = pd.factorize(seq)  # numbered by first appearance
        often = np.bincount(codes, minlength=len(words))
        n = np.bincount(codes, weights=np.repeat(train, sizes), minlength=len(words)).astype(np.int64)
        first = np.empty(len(words), np.int64)
        first[codes[::-1]] = np.arange(len(codes))[::-1]
        # spelling learns from the words of training rows; others may have to be spelled, and their letters come along
        foreign, lengths, letters_of = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)], [np.zeros(0, np.uint8)]
        for k, (before, place, raw, starts, ends) in enumerate(spans):
            mine = np.flatnonzero((first >= before) & (first < (spans[k + 1][0] if k + 1 < len(spans) else len(seq))) & (words != END))
            j = np.searchsorted(place, first[mine] - before)
            s, e, known = starts[j], ends[j], n[mine] > 0
            if known.any():
                code, byte, _ = spelling_cells(raw, s[known], e[known])
                cells += np.bincount(code, minlength=len(cells))
                letters += np.bincount(byte, minlength=256)
            s, size = s[~known], (e - s)[~known]
            foreign.append(mine[~known])
            lengths.append(size)
            letters_of.append(raw[np.repeat(s - (np.cumsum(size) - size), size) + np.arange(int(size.sum()))])
        # frequent words get low numbers; words that occur once come last, in order, and share a number
        by = np.argsort(-often, kind="stable")
        low = np.empty(len(by), np.int64)
        low[by] = np.arange(len(by))
        many = int((often > 1).sum())
        size, payload = _packed(
            sizes.astype(np.int64), *_planes(np.minimum(low, many)[codes], 4), _short(words[by], 6), n[by], train.astype(np.uint8),
            t["id"].fill_null(0).to_numpy().view(np.uint64), t["id"].is_null().to_numpy(zero_copy_only=False).astype(np.uint8),
            low[np.concatenate(foreign)].astype(np.uint32), np.concatenate(lengths), np.concatenate(letters_of), np.array([many]))
        chunk = int.from_bytes(uuid.uuid4().bytes[:8], "little", signed=True)  # fixed once the frames are written
        yield pa.RecordBatch.from_arrays([pa.array([chunk]), pa.array([size.to_bytes(8, "little") + payload], pa.binary()), pa.array([len(seq)]), pa.nulls(1, pa.int64()), pa.nulls(1, pa.int64())], schema=schema)
        at, by = np.flatnonzero(cells), np.flatnonzero(letters)
        n = len(at) + len(by)
        yield pa.RecordBatch.from_arrays([pa.nulls(n, pa.int64()), pa.nulls(n, pa.binary()), pa.nulls(n, pa.int64()), pa.array(np.concatenate([at, -1 - by])), pa.array(np.concatenate([cells[at], letters[by]]))], schema=schema)

    @frugal
    def run(batches):
        parts, held = [], 0
        for b in batches:
            for lo, hi, raw, _ in byte_slices(b.column(2), chunk_bytes // 4):
                parts.append(b.slice(lo, hi - lo))
                held += len(raw)
                if held >= chunk_bytes:
                    yield from flush(parts)
                    parts, held = [], 0
        if parts:
            yield from flush(parts)

    return run


class Chunk:
    """The tokens of one chunk, and what is known of them so far."""

    def __init__(self, payload: bytes):
        got = _unpacked(int.from_bytes(payload[:8], "little"), payload[8:])
        sizes, codes, words = got[0], _joined(got[1:5]).astype(np.int64), _wide(got[5], 6)
        trained, train, ids, null, foreign, lengths, self.letters, many = got[6:]
        many = int(many[0])
        once = np.flatnonzero(codes == many)
        codes[once] = many + np.arange(len(once))
        by = np.argsort(words)  # distinct tokens are numbered by their hashes
        rank = np.empty(len(by), np.int64)
        rank[by] = np.arange(len(by))
        self.words, self.trained, self.foreign, self.word = words[by], trained[by], rank[foreign], rank[codes]
        self.seq = self.words[self.word]
        self.n_rows = len(sizes)
        self.row = np.repeat(np.arange(self.n_rows), sizes)
        self.held_out = train == 0
        self.ids = pa.array(ids.view(np.int64), mask=null > 0)
        self.train = (train > 0)[self.row]
        self.first = np.zeros(len(self.seq), bool)
        self.first[np.cumsum(sizes) - sizes] = True
        self.letter_ends = np.cumsum(lengths)
        self.letter_starts = self.letter_ends - lengths

    def shifted(self, values: np.ndarray, start) -> np.ndarray:
        """Each token's value of the token before it in its text."""
        out = np.empty_like(values)
        out[1:] = values[:-1]
        out[self.first] = start
        return out

    def pairs(self, context: np.ndarray, number: np.ndarray, chosen: np.ndarray, occurs: np.ndarray, parts: int, limit: int):
        """Distinct (context, token) pairs of the chosen tokens, by part, then context: (part, context, token, cut, first places, index of each chosen token's, or -1).

        context: hash of each token's context; number: the same contexts as whole numbers, which sort faster.
        """
        at = np.flatnonzero(chosen)
        key = number[at] * len(self.words) + self.word[at]
        order = np.argsort(key)
        at, key = at[order], key[order]
        new = np.ones(len(at), bool)
        new[1:] = key[1:] != key[:-1]
        first = at[new]
        cut = occurs[first] >= limit
        salt = np.where(cut, self.seq[first] % np.maximum(1, occurs[first] // limit + 1).astype(np.uint64), 0)
        part = ((mix(context[first] ^ _U(_P)) + salt.astype(np.uint64)) % _U(parts)).astype(np.int64)
        by_part = np.argsort(part, kind="stable")
        rank = np.empty(len(by_part), np.int64)
        rank[by_part] = np.arange(len(by_part))
        index = np.full(len(self.seq), -1)
        index[at] = rank[np.cumsum(new) - 1]
        first = first[by_part]
        return part[by_part], context[first], self.seq[first], cut[by_part], first, index


def _short(values: np.ndarray, width: int) -> np.ndarray:
    """The lowest bytes of each value, byte by byte."""
    return np.ascontiguousarray(values.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :width].T).reshape(-1)


def _wide(raw: np.ndarray, width: int) -> np.ndarray:
    out = np.zeros((len(raw) // width, 8), np.uint8)
    out[:, :width] = raw.reshape(width, -1).T
    return out.view("<u8").reshape(-1)


def _steps(values: np.ndarray) -> np.ndarray:
    """48-bit values as differences, which are small where the values ascend."""
    return _short(np.diff(values, prepend=_U(0)), 6)


def _walked(raw: np.ndarray) -> np.ndarray:
    return np.cumsum(_wide(raw, 6), dtype=np.uint64) & _NAME


class Names:
    """The frequent words that messages write as their place in this list, the most frequent first. The start mark is the first of all."""

    def __init__(self, words: np.ndarray):
        self.words = np.concatenate([np.array([START]), words[words != START]])[:NAMED].astype(np.uint64)
        self.order = np.argsort(self.words)
        self.ascending = self.words[self.order]

    def places(self, words: np.ndarray) -> np.ndarray:
        """The place of each word, or -1."""
        at = np.minimum(np.searchsorted(self.ascending, words), len(self.ascending) - 1)
        return np.where(self.ascending[at] == words, self.order[at], -1).astype(np.int32)


def word_needs(chunk: int, c: Chunk, parts: int):
    part = (mix(c.words) % _U(parts)).astype(np.int64)
    order = np.argsort(part, kind="stable")
    words, n, part = c.words[order], c.trained[order], part[order]
    for p, lo, hi in _slices(part):
        yield p, chunk, *_packed(_steps(words[lo:hi]), n[lo:hi])


def _slices(part: np.ndarray):
    if not len(part):
        return []
    starts = np.flatnonzero(np.append(True, part[1:] != part[:-1]))
    return list(zip(part[starts].tolist(), starts.tolist(), [*starts[1:].tolist(), len(part)], strict=True))


def _heads(part: np.ndarray, context: np.ndarray) -> np.ndarray:
    """Where a part's next context begins."""
    return np.flatnonzero(np.append(True, (context[1:] != context[:-1]) | (part[1:] != part[:-1]))[: len(part)])


def pair_needs(chunk: int, c: Chunk, level: int, context, number, chosen, occurs, logp, parts: int, limit: int, names: Names):
    part, ctx, w, cut, first, index = c.pairs(context, number, chosen, occurs, parts, limit)
    mine = np.flatnonzero(chosen)
    n = np.bincount(index[mine], weights=c.train[mine], minlength=len(part)).astype(np.int64)
    code = np.clip(np.round(logp[first] * (-8 / np.log10(2))), 0, 255).astype(np.uint8)  # an eighth of a bit
    width = np.searchsorted(WIDE, occurs[first], "right").astype(np.uint8)  # 0, 1 or 2
    head = _heads(part, ctx)
    size = np.diff(np.append(head, len(part)))
    place = before = names.places(c.words)[c.word]
    words = np.empty((level, len(head)), np.int32)  # the context's words, the nearest first
    for d in range(level):
        before = c.shifted(before, 0)
        words[d] = before[first[head]]
    place, listed = place[first], (words >= 0).all(0)
    ctx, words = ctx[head] & _NAME, words.astype(np.uint16)
    flags = cut[head].astype(np.uint8) + 2 * width[head] + 8 * listed.astype(np.uint8)
    bounds = np.searchsorted(head, [x for _, lo, hi in _slices(part) for x in (lo, hi)]).reshape(-1, 2)
    for (p, lo, hi), (a, z) in zip(_slices(part), bounds.tolist(), strict=True):
        # within a part 48 bits tell contexts apart, and 24, 32 or 48 bits the followers of one
        there = place[lo:hi] >= 0
        yield p, chunk, *_packed(size[a:z], flags[a:z], *words[:, a:z][:, listed[a:z]], _steps(ctx[a:z][~listed[a:z]]), np.packbits(there), place[lo:hi][there].astype(np.uint16),
                                 *[_short(w[lo:hi][(width[lo:hi] == k) & ~there], b) for k, b in enumerate(WIDTHS)], n[lo:hi], code[lo:hi])


def add_words(t: pa.Table, most: int):
    """A part of the root: counts of its words over all chunks, and its most frequent words."""
    got = [_unpacked(s, b) for s, b in zip(t["size"].to_pylist(), t["blob"].to_pylist(), strict=True)]
    words, at = np.unique(np.concatenate([_walked(g[0]) for g in got]), return_inverse=True)
    n = np.zeros(len(words), np.int64)
    np.add.at(n, at, np.concatenate([g[1] for g in got]))
    blobs = [_packed(x) for x in np.split(n[at], np.cumsum([len(g[1]) for g in got])[:-1])]
    top = np.argsort(-n, kind="stable")[: min(most, int((n > 0).sum()))]
    return blobs, [(0, words[top], n[top])], (int(n.sum()), int((n > 0).sum()), int((n == 1).sum()))


def add_pairs(t: pa.Table, level: int, names: Names):
    """A part of a level: the count of every pair asked for, and each context's number of followers, or 0 if the context is no state.

    Of a context that is cut in pieces no part knows that: it tells (context, codes, totals, how many followers have these) instead, which
    is all that the test asks of them.
    """
    ctx, w, n, code, cut, sizes = [], [], [], [], [], []
    for s, b in zip(t["size"].to_pylist(), t["blob"].to_pylist(), strict=True):
        size, flags, *got = _unpacked(s, b)
        near, (other, there, places, *short, mine, bits) = got[:level], got[level:]
        head, listed = np.empty(len(size), np.uint64), flags > 7
        head[~listed] = _walked(other)
        head[listed] = longer([names.words[x] for x in near]) & _NAME
        flags = np.repeat(flags, size)
        width, there = flags >> 1 & 3, np.unpackbits(there, count=len(mine)).astype(bool)
        word = np.empty(len(mine), np.uint64)
        word[there] = names.words[places] & _LOW[width[there]]
        for k, (x, low) in enumerate(zip(short, WIDTHS, strict=True)):
            word[(width == k) & ~there] = _wide(x, low)
        ctx.append(np.repeat(head, size)), cut.append(flags & 1), w.append(word), n.append(mine), code.append(bits)
        sizes.append(size)
    ctx, w, n, code, cut = (np.concatenate(x) for x in (ctx, w, n, code, cut))
    order = np.lexsort((w, ctx))
    ctx, w, n, code, cut = ctx[order], w[order], n[order].astype(np.int64), code[order], cut[order]
    new_ctx = np.append(True, ctx[1:] != ctx[:-1])
    new = new_ctx | np.append(True, w[1:] != w[:-1])
    total = np.add.reduceat(n, np.flatnonzero(new))
    state_of = np.cumsum(new_ctx[new]) - 1
    occurs = np.bincount(state_of, weights=total)
    followers = np.bincount(state_of, weights=total > 0)
    parent = np.exp2(code[new] / -8)
    weight = PRIOR * followers[state_of]
    told = total > 0
    apart = np.zeros(len(total))  # log of the token's probability under the state, over that under the parent
    apart[told] = np.log((total[told] / parent[told] + weight[told]) / (occurs[state_of] + weight)[told])
    keep = np.bincount(state_of, weights=total * apart) >= MIN_GAIN
    pieces = cut[new_ctx] > 0
    followers = np.where(keep & ~pieces, followers, 0).astype(np.int64)
    out = np.empty((2, len(order)), np.int64)
    out[0, order] = total[np.cumsum(new) - 1]
    out[1, order] = followers[np.cumsum(new_ctx) - 1]
    bounds = np.cumsum([0, *map(np.sum, sizes)])
    blobs = [_packed(out[0, lo:hi], out[1, lo:hi][np.cumsum(size) - size]) for lo, hi, size in zip(bounds[:-1], bounds[1:], sizes, strict=True)]
    told &= pieces[state_of]
    like = np.stack([state_of[told], code[new][told].astype(np.int64), total[told]])
    like = like[:, np.lexsort(like[::-1])]
    heads = np.flatnonzero(np.append(True, (like[:, 1:] != like[:, :-1]).any(0))[: like.shape[1]])
    like, times = like[:, heads], np.diff(np.append(heads, like.shape[1]))
    said = [(name, like[1, lo:hi].astype(np.uint8), like[2, lo:hi], times[lo:hi]) for name, (_, lo, hi) in zip(ctx[new_ctx][np.unique(like[0])].tolist(), _slices(like[0]), strict=True)]
    return blobs, said


def gained(code: np.ndarray, total: np.ndarray, times: np.ndarray) -> tuple[int, float]:
    """(followers, nats saved) of a context, times many of whose followers have this code of the parent's probability and this count."""
    followers, occurs = int(times.sum()), int((total * times).sum())
    weight = PRIOR * followers
    return followers, float((times * total * np.log((total / np.exp2(code / -8) + weight) / (occurs + weight))).sum())


def add_pieces(t: pa.Table) -> pa.Table:
    """The contexts that are cut in pieces, with the followers of those that are states."""
    found: dict[int, list] = {}
    for s, b in zip(t["size"].to_pylist(), t["blob"].to_pylist(), strict=True):
        name, *told = _unpacked(s, b)
        found.setdefault(int(name[0]), []).append(told)
    tested = {name: gained(*(np.concatenate(x) for x in zip(*told, strict=True))) for name, told in found.items()}
    return pa.table({"context": pa.array(list(tested), pa.int64()), "followers": pa.array([n if gain >= MIN_GAIN else 0 for n, gain in tested.values()], pa.int64())})


def _added(level: int, most: int = 0, root=None):
    def run(t: pa.Table) -> pa.Table:
        if level == 0:
            blobs, pieces, said = add_words(t, most)
        else:
            (blobs, pieces), said = add_pairs(t, level, root.value.names), (None,) * 3
        k = len(blobs)
        once = [[v] + [None] * (k + len(pieces) - 1) for v in said]  # what the part says of itself stands in its first row
        blobs += [_packed(np.array([name], np.uint64), *told) for name, *told in pieces]  # rows without a chunk, by context
        chunk, part = ([*t[c].to_pylist(), *own] for c, own in (("chunk", [None] * len(pieces)), ("part", [x[0] & 0x7FFFFFFF for x in pieces])))
        release_memory()
        return pa.table({"chunk": pa.array(chunk, pa.int64()), "level": pa.array([level] * len(blobs), pa.int32()), "part": pa.array(part, pa.int32()), "size": [s for s, _ in blobs], "blob": [b for _, b in blobs],
                         **{name: pa.array(v, kind) for name, v, kind in zip(("tokens", "types", "once"), once, (pa.int64(), pa.int64(), pa.int64()), strict=True)}})

    return run


class Root:
    """Totals of the root, spelling, and the words that messages name."""

    def __init__(self, tokens: int, types: int, once: int, spelling: Spelling, hot: int = NEVER, cut: int = CUT, names: Names | None = None):
        self.tokens, self.types, self.spelling, self.hot, self.cut, self.names = tokens, types, spelling, hot, cut, names
        self.unseen = (once + 0.5) / (tokens + 1)  # by the types seen once
        self.floor = np.log10(tokens + 0.5 * (types + 1))

    def log_probability(self, c: Chunk, count: np.ndarray) -> np.ndarray:
        """log10 of the root's probability of each distinct token, by its count."""
        out = np.full(len(count), np.log10(self.unseen))  # without a training row the end is the first unseen word
        known = count > 0
        out[known] = np.log10((1 - self.unseen) * count[known] / max(self.tokens, 1))
        new = ~known[c.foreign]
        out[c.foreign[new]] += self.spelling.score(c.letters, c.letter_starts[new], c.letter_ends[new])
        return out


TINY = -250.0  # log10 of what is carried on as a logarithm


def longer(words: list[np.ndarray]) -> np.ndarray:
    """Hash of the context of these words, the nearest first."""
    context, *more = words
    for w in more:
        with np.errstate(over="ignore"):
            context = mix(context * _U(_P) ^ w)
    return context


def climb(c: Chunk, answers: dict[int, list[np.ndarray]], root: Root, parts: int, summed: dict[int, tuple]):
    """summed: by level, the contexts that are cut in pieces, ascending, and their followers. Goes down the tree as far as the answers reach: (context, its number, tokens whose context may be a state there, occurrences of their contexts, log10 probabilities so far, counts)."""
    part = (mix(c.words) % _U(parts)).astype(np.int64)
    of_word = np.empty(len(c.words), np.int64)
    of_word[np.argsort(part, kind="stable")] = answers[0][0]
    by_word = root.log_probability(c, of_word)
    count, p = of_word[c.word], (10.0 ** np.maximum(by_word, TINY))[c.word]
    # a long unseen word's probability is too small to write down: such a token follows no context, and its logarithms are added
    tiny = np.flatnonzero((by_word < TINY)[c.word])
    low = by_word[c.word[tiny]]
    context = previous = c.shifted(c.seq, START)
    number = c.shifted(c.word, len(c.words))
    occurs = c.shifted(count, of_word[0])  # the least word is the end, which every text has: it counts the training texts
    chosen = occurs > 0
    level = 1
    while level in answers and level <= DEPTH:
        part, ctx, *_, index = c.pairs(context, number, chosen, occurs, parts, root.cut)
        n, weight = np.zeros(len(c.seq), np.int64), np.zeros(len(c.seq))
        if len(part):
            got, head = index[chosen], _heads(part, ctx)
            n[chosen] = answers[level][0][got]
            weight[chosen] = PRIOR * np.repeat(answers[level][1], np.diff(np.append(head, len(part))))[got]
        del part, ctx
        wide = np.flatnonzero(chosen & (occurs >= root.cut))
        if len(wide):
            names, followers = summed[level]
            weight[wide] = PRIOR * followers[np.searchsorted(names, context[wide] & _NAME)]
        hot = np.flatnonzero(chosen & (occurs >= root.hot))
        weight[hot] = PRIOR * occurs[hot] ** 0.75
        state = weight > 0
        total = np.where(state, occurs + weight, 1.0)
        p = np.where(state, (n + weight * p) / total, p)
        low += np.where(state[tiny], np.log10(np.where(state[tiny], weight[tiny], 1.0) / total[tiny]), 0.0)
        # a context one token longer occurs as often as its last token followed the rest
        occurs = c.shifted(n, 0)
        chosen = state & (previous != START) & (occurs >= MIN_COUNT)
        number = c.shifted(index, 0)
        previous = c.shifted(previous, START)
        context = longer([context, previous])
        level += 1
    logp = np.log10(p)
    logp[tiny] = low
    return context, number, chosen, occurs, logp, count


def _answers(t: pa.Table) -> dict[int, list[np.ndarray]]:
    t = t.sort_by([("level", "ascending"), ("part", "ascending")])
    found: dict[int, list] = {}
    for level, size, blob in zip(t["level"].to_pylist(), t["size"].to_pylist(), t["blob"].to_pylist(), strict=True):
        found.setdefault(level, []).append(_unpacked(size, blob))
    return {k: [np.concatenate(x) for x in zip(*v, strict=True)] for k, v in found.items()}


def _asking(root, parts: int, level: int, summed):
    def run(frames: pa.Table, answers: pa.Table) -> pa.Table:
        rows = []
        for chunk, payload in zip(frames["chunk"].to_pylist(), frames["payload"].to_pylist(), strict=True):
            c, known = Chunk(payload), _answers(answers)
            if not len(c.seq):
                continue
            for k in range(1, level):
                known.setdefault(k, [np.zeros(0, np.int64)] * 2)
            context, number, chosen, occurs, logp, _ = climb(c, known, root.value, parts, summed.value)
            rows += pair_needs(chunk, c, level, context, number, chosen, occurs, logp, parts, root.value.cut, root.value.names)
        cols = list(zip(*rows, strict=True)) or [[]] * 4
        release_memory()
        return pa.table({n: pa.array(list(v), t) for n, v, t in zip(("part", "chunk", "size", "blob"), cols, (pa.int32(), pa.int64(), pa.int64(), pa.binary()), strict=True)})

    return run


def _scoring(root, parts: int, summed):
    def run(frames: pa.Table, answers: pa.Table) -> pa.Table:
        out = []
        for payload in frames["payload"].to_pylist():
            c, known, model = Chunk(payload), _answers(answers), root.value
            for k in range(1, DEPTH + 1):
                known.setdefault(k, [np.zeros(0, np.int64)] * 2)
            *_, logp, count = climb(c, known, model, parts, summed.value)
            total = lambda x: np.bincount(c.row, weights=x, minlength=c.n_rows)  # noqa: E731, B023
            out.append(pa.table({
                "id": c.ids, "held_out": c.held_out, "n_tokens": np.bincount(c.row, minlength=c.n_rows), "n_known": total(count > 0).astype(np.int64),
                "train_tokens": np.full(c.n_rows, model.tokens, np.int64), "base_score": total(np.log10(count + 0.5) - model.floor), "score": total(logp)}))
        release_memory()
        return pa.concat_tables(out)

    return run


@contextmanager
def _tidy(spark):
    """What is written inside leaves no shuffle files behind; otherwise they stay until the driver happens to collect its garbage."""
    key = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(key, None)
    spark.conf.set(key, "true")
    try:
        yield
    finally:
        spark.conf.set(key, before) if before is not None else spark.conf.unset(key)


def language_model_scores(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", chunk_bytes: int = CHUNK_BYTES, part_keys: int = PART_KEYS, hot: int = NEVER, cut: int = CUT, named: int = NAMED) -> DataFrame:
    """(id, held_out, n_tokens, n_known, train_tokens, base_score, score) per row.

    Rows whose crc32 of the id as text is 1 modulo 5 are held out; a null id is hashed as the empty text
    and trains. Null text counts as empty: one end token. Repeated rows are scored each and train
    each. Texts of any length are scored whole.
    chunk_bytes, part_keys, cut and named (words that messages name, at most NAMED) are sizes of work and change no result. hot is none: contexts that occur so often are states without a test
    and their followers are estimated, which is done only if asked for. An empty table gives an empty one; without a training row every token is spelled.
    Other columns are ignored.
    """
    spark = docs.sparkSession
    docs, _, (doc, text) = neutral(docs, id_col, text_col)
    src = docs.select(F.col(doc).cast("long").alias("id"), F.coalesce(F.col(text), F.lit("")).alias("text"))
    src = src.select("id", (F.crc32(F.coalesce(F.col("id").cast("string"), F.lit(""))) % 5 == 1).alias("held_out"), "text")
    # bucketed by chunk, so that no level moves the frames again: only the answers are shuffled to them
    name, buckets = f"grove_lm_{uuid.uuid4().hex}", int(spark.conf.get("spark.sql.shuffle.partitions"))
    framed = src.mapInArrow(_frames(chunk_bytes), "chunk long, payload binary, tokens long, cell long, n long")
    framed.write.bucketBy(buckets, "chunk").option("path", new_path(spark, "lm-frames")).saveAsTable(name)
    table = spark.table(name)
    frames = table.where("payload is not null").select("chunk", "payload")
    spelled = table.where("cell is not null").groupBy("cell").agg(F.sum("n").alias("n")).toArrow()  # at most CLASSES ** 4 + 256 rows
    parts = max(1, -(-int(table.agg(F.sum("tokens")).first()[0] or 0) // part_keys))

    @frugal
    def ask_words(batches):
        for b in batches:
            for chunk, payload in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                rows = list(word_needs(chunk, Chunk(payload), parts))
                yield pa.RecordBatch.from_arrays([pa.array(list(v), t) for v, t in zip(list(zip(*rows, strict=True)) or [[]] * 4, (pa.int32(), pa.int64(), pa.int64(), pa.binary()), strict=True)], ["part", "chunk", "size", "blob"])

    with _tidy(spark):
        known = materialise(frames.mapInArrow(ask_words, _NEED).groupBy("part").applyInArrow(_added(0, -(-named // parts)), _ANSWER), "lm-level0")
    sums = known.agg(*[F.sum(c).alias(c) for c in ("tokens", "types", "once")]).first()
    cell, n = spelled["cell"].to_numpy(), spelled["n"].to_numpy()
    letters = np.zeros(256)
    letters[-1 - cell[cell < 0]] = n[cell < 0]
    told = known.where("chunk is null").select("size", "blob").toArrow()  # a row a part, with NAMED words together (beyond NAMED parts a word each)
    told = [_unpacked(s, b)[1:] for s, b in zip(told["size"].to_pylist(), told["blob"].to_pylist(), strict=True)]
    frequent, times = (np.concatenate([np.zeros(0, kind), *x]) for kind, x in zip((np.uint64, np.int64), list(zip(*told, strict=True)) or [()] * 2, strict=True))
    names = Names(frequent[np.lexsort((frequent, -times))][:named])
    root = Root(*(int(x or 0) for x in sums), Spelling(cell[cell >= 0], n[cell >= 0], letters), hot, cut, names)
    root = spark.sparkContext.broadcast(root)  # 4 MB of spelling and 1.6 MB of names at most, whatever the input
    columns = ("chunk", "level", "part", "size", "blob")
    known, wide = known.where("chunk is not null").select(*columns), {}
    summed = spark.sparkContext.broadcast(wide)
    for level in range(1, DEPTH + 1):
        needs = frames.groupBy("chunk").cogroup(known.groupBy("chunk")).applyInArrow(_asking(root, parts, level, summed), _NEED)
        with _tidy(spark):
            added = materialise(needs.groupBy("part").applyInArrow(_added(level, root=root), _ANSWER).select(*columns), f"lm-level{level}")
        known = known.union(added.where("chunk is not null"))
        # as many rows as contexts occur ``cut`` times: at most a ``cut``-th of the tokens
        pieces = added.where("chunk is null").select("part", "size", "blob").groupBy("part").applyInArrow(add_pieces, "context long, followers long").sort("context").toArrow()
        wide = {**wide, level: (pieces["context"].to_numpy().astype(np.uint64), pieces["followers"].to_numpy())}
        summed = spark.sparkContext.broadcast(wide)
    out = frames.groupBy("chunk").cogroup(known.groupBy("chunk")).applyInArrow(
        _scoring(root, parts, summed), "id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double")
    return out.withColumnRenamed("id", id_col)
