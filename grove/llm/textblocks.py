"""Vectorised words and shingles over Arrow string columns.

A whole batch of texts is one byte buffer, so word boundaries, word hashes and
shingle hashes come from array operations over that buffer, never from a Python
loop over words. Words are ``[^\\x20\\x09-\\x0D]+`` after lower-casing A-Z.
Hashes are 64-bit; two different shingles share one with probability 2**-64.
"""

from __future__ import annotations

import ctypes
import functools
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

SLICE_BYTES = 2 << 20
_U = np.uint64
_IS_SPACE = np.zeros(256, bool)
_IS_SPACE[[9, 10, 11, 12, 13, 32]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
_BYTE = np.random.default_rng(20240917).integers(1, 2**63, 256, dtype=np.uint64) | _U(1)
_BYTE_LOWER = _BYTE[LOWER]
_BYTE_LOWER[_IS_SPACE] = 0
_P, _Q = 0x9E3779B97F4A7C15, 0xD6E8FEB86659FD93
_powers = np.array([1], dtype=np.uint64)


def _power_table(n: int) -> np.ndarray:
    global _powers
    if len(_powers) < n:
        size = max(64, 1 << (n - 1).bit_length())
        with np.errstate(over="ignore"):
            _powers = np.concatenate([[_U(1)], np.cumprod(np.full(size - 1, _P, dtype=np.uint64), dtype=np.uint64)])
    return _powers


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (xor-shift and multiply)."""
    with np.errstate(over="ignore"):
        x = (x ^ (x >> _U(30))) * _U(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> _U(27))) * _U(0x94D049BB133111EB)
        return x ^ (x >> _U(31))


def release_memory() -> None:
    """Hands free memory back: Python workers are reused, and what they hold counts as their executor's."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # a C library without it
        pass


def frugal(run):
    """Wraps a function over batches so that a worker hands memory back when its task ends."""

    @functools.wraps(run)
    def wrapped(batches):
        try:
            yield from run(batches)
        finally:
            release_memory()

    return wrapped


def byte_slices(column: pa.Array, limit: int = SLICE_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, last row + 1, bytes, offsets) for runs of rows of about ``limit`` bytes; nulls are empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = pc.fill_null(column, "")
    n = len(column)
    if not n:
        return
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, off, data = column.buffers()
    offsets = np.frombuffer(off, np.int64 if wide else np.int32)[column.offset : column.offset + n + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    lo = 0
    while lo < n:
        hi = min(n, max(lo + 1, int(np.searchsorted(offsets, offsets[lo] + limit, "right")) - 1))
        yield lo, hi, raw[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]
        lo = hi


def word_bounds(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of all words, and the index of each row's first word (with an end entry)."""
    if not len(raw):
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(offsets), np.int64)
    space = _IS_SPACE[raw]
    first = np.empty(len(raw), bool)
    first[0] = True
    first[1:] = space[:-1]
    first[offsets[:-1][offsets[:-1] < len(raw)]] = True
    last = np.empty(len(raw), bool)
    last[-1] = True
    last[:-1] = first[1:] | space[1:]
    starts, ends = np.flatnonzero(first & ~space), np.flatnonzero(last & ~space) + 1
    return starts, ends, np.searchsorted(starts, offsets)


def word_hashes(raw: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A 64-bit hash of each lower-cased word."""
    if not len(starts):
        return np.zeros(0, np.uint64)
    base = int(starts[0])
    span = np.diff(np.append(starts, len(raw)))
    place = np.arange(base, len(raw)) - np.repeat(starts, span)
    with np.errstate(over="ignore"):
        value = _BYTE_LOWER[raw[base:]] * _power_table(int(span.max()) + 1)[place]
        total = np.add.reduceat(value, starts - base)
        return mix(total + (ends - starts).astype(np.uint64) * _U(_Q))


def window_hashes(words: np.ndarray, k: int) -> np.ndarray:
    """Hash of words i .. i+k-1 for every i (windows may cross rows: the caller masks those)."""
    n = len(words) - k + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    with np.errstate(over="ignore"):
        total, q = np.full(n, (_P * k) % 2**64, np.uint64), 1
        for j in range(k):
            total += words[j : j + n] * _U(q)
            q = (q * _Q) % 2**64
        return mix(total)


def shingle_sets(column: pa.Array, k: int = 5) -> Iterator[tuple[int, np.ndarray]]:
    """(row, sorted distinct shingle hashes) of each text; fewer than k words make one shingle, none make none."""
    for lo, hi, raw, offsets in byte_slices(column):
        starts, ends, at = word_bounds(raw, offsets)
        words = word_hashes(raw, starts, ends)
        full = window_hashes(words, k)
        for row in range(hi - lo):
            a, b = int(at[row]), int(at[row + 1])
            if b - a >= k:
                yield lo + row, np.unique(full[a : b - k + 1])
            elif b > a:
                yield lo + row, window_hashes(words[a:b], b - a)
            else:
                yield lo + row, full[:0]
