"""Vectorised text kernels on Arrow string columns: word bounds, word hashes, shingles.

All work on UTF-8 bytes, a few MB at a time, whatever the length of a text.
A null text counts as empty.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

U64 = np.uint64
_BASE = 0x9E3779B97F4A7C15 | 1
_INV = pow(_BASE, -1, 1 << 64)
_PIECE = 1 << 19

LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32

#: Bytes of words between white space: all but \x20 and \x09 to \x0D.
SPACED = np.ones(256, bool)
SPACED[[9, 10, 11, 12, 13, 32]] = False

#: Bytes of words of letters, digits and non-ASCII characters (after lower-casing).
ALNUM = np.zeros(256, bool)
ALNUM[48:58] = ALNUM[97:123] = ALNUM[128:] = True

NOT_NEWLINE = np.ones(256, bool)
NOT_NEWLINE[10] = False


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: every input bit reaches every output bit."""
    x = x ^ (x >> U64(30))
    x = x * U64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> U64(27))
    x = x * U64(0x94D049BB133111EB)
    return x ^ (x >> U64(31))


def flatten(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of all texts and the n + 1 offsets of the texts."""
    column = column.fill_null("")
    if len(column) == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    kind = np.int64 if pa.types.is_large_string(column.type) else np.int32
    _, where, data = column.buffers()
    off = np.frombuffer(where, kind)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8)[off[0] : off[-1]] if data else np.zeros(0, np.uint8)
    return raw, off - off[0]


def slices(off: np.ndarray, most: int = 1 << 21) -> Iterator[tuple[int, int]]:
    """Runs of whole texts of at most ``most`` bytes; a longer text is a run of its own."""
    i, n = 0, len(off) - 1
    while i < n:
        j = max(i + 1, int(np.searchsorted(off, off[i] + most, "right")) - 1)
        yield i, min(j, n)
        i = j


def word_bounds(data: np.ndarray, off: np.ndarray, table: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start and end of each maximal run of ``table`` bytes inside one text, and the words before each text."""
    if data.size == 0:
        none = np.zeros(0, np.int64)
        return none, none, np.zeros(len(off), np.int64)
    inside = table[data]
    before = np.empty_like(inside)
    before[0], before[1:] = False, inside[:-1]
    before[off[:-1][off[:-1] < data.size]] = False
    after = np.empty_like(inside)
    after[-1], after[:-1] = False, inside[1:]
    last = off[1:] - 1
    after[last[last >= 0]] = False
    starts = np.flatnonzero(inside & ~before)
    return starts, np.flatnonzero(inside & ~after) + 1, np.searchsorted(starts, off)


_powers: tuple[np.ndarray, np.ndarray] = (np.ones(1, U64), np.ones(1, U64))


def _power_tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    global _powers
    if len(_powers[0]) < n:
        size = max(n, _PIECE + 1)

        def table(base: int) -> np.ndarray:
            steps = np.full(size, base, U64)
            steps[0] = 1
            return np.cumprod(steps)

        _powers = (table(_BASE), table(_INV))
    return _powers


def run_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A 64-bit hash of each run of bytes: a polynomial in a fixed odd base, then mixed."""
    out = np.empty(len(starts), U64)
    i = 0
    while i < len(starts):
        base = starts[i]
        j = max(i + 1, int(np.searchsorted(ends, base + _PIECE, "right")))
        span = int(ends[j - 1] - base)
        up, down = _power_tables(span + 1)
        sums = np.zeros(span + 1, U64)
        np.cumsum((data[base : base + span].astype(U64) + U64(1)) * up[:span], out=sums[1:])
        a, b = starts[i:j] - base, ends[i:j] - base
        out[i:j] = (sums[b] - sums[a]) * down[a] + (b - a).astype(U64) * U64(0xD6E8FEB86659FD93)
        i = j
    return mix(out)


def window_hashes(words: np.ndarray, k: int) -> np.ndarray:
    """Hash of every k words in a row (text borders are the caller's concern)."""
    n = len(words) - k + 1
    if n <= 0:
        return np.zeros(0, U64)
    total = np.full(n, k * 0x8CB92BA72F3D8DD7 % (1 << 64), U64)
    for j in range(k):
        total = mix(total) + words[j : j + n] * U64(2 * j + 3)
    return mix(total)


def window_starts(woff: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Positions of all k-word windows that lie inside one text, and the windows before each text."""
    count = np.maximum(np.diff(woff) - k + 1, 0)
    before = np.concatenate(([0], np.cumsum(count)))
    return np.repeat(woff[:-1] - before[:-1], count) + np.arange(before[-1]), before


def words_of(raw: np.ndarray, off: np.ndarray, table: np.ndarray = SPACED, lower: bool = True) -> tuple[np.ndarray, np.ndarray]:
    """Hash of each word, and the words before each text."""
    data = LOWER[raw] if lower else raw
    starts, ends, woff = word_bounds(data, off, table)
    return run_hashes(data, starts, ends), woff
