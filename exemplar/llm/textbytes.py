"""Vectorised work on the bytes of many texts at once."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

U = np.uint64
#: White space that ends a word: blank and tab to carriage return.
SPACE = np.zeros(256, bool)
SPACE[[32, 9, 10, 11, 12, 13]] = True
#: Texts are worked on in pieces of about so many bytes, which bounds the memory of a task.
CHUNK = 1 << 20


def random_words(n: int, seed: int) -> np.ndarray:
    return np.random.Generator(np.random.PCG64(seed)).integers(0, 2**64, n, dtype=np.uint64)


_LETTERS = random_words(256, 11)
_FOLDED = _LETTERS.copy()
_FOLDED[65:91] = _LETTERS[97:123]
_BASE = U(0x9E3779B97F4A7C15)
_INVERSE = U(pow(0x9E3779B97F4A7C15, -1, 2**64))
_powers: dict[str, np.ndarray] = {}


def _power(kind: str, base: np.uint64, n: int) -> np.ndarray:
    """base ** 0 .. base ** (n - 1) modulo 2 ** 64."""
    have = _powers.get(kind)
    if have is None or len(have) < n:
        size = 1 << max(16, int(n - 1).bit_length())
        have = np.full(size, base, np.uint64)
        have[0] = 1
        have = np.multiply.accumulate(have)
        _powers[kind] = have
    return have[:n]


def mix(h: np.ndarray) -> np.ndarray:
    """Spread every bit of 64-bit words over the whole word."""
    h = h ^ (h >> U(33))
    h *= U(0xFF51AFD7ED558CCD)
    h ^= h >> U(33)
    h *= U(0xC4CEB9FE1A85EC53)
    return h ^ (h >> U(33))


class Prefix:
    """Prefix sums from which the hash of any range of ``data`` follows in constant time."""

    def __init__(self, data: np.ndarray, fold: bool = False, letters: np.ndarray | None = None):
        n = len(data)
        table = letters if letters is not None else _FOLDED if fold else _LETTERS
        self.sums = np.empty(n + 1, np.uint64)
        self.sums[0] = 0
        np.cumsum(table[data] * _power("up", _BASE, n), out=self.sums[1:])
        self.down = _power("down", _INVERSE, n + 1)

    def of(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return (self.sums[end] - self.sums[start]) * self.down[start]


def text_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of a string or binary column, one after another, and the bounds of each text; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    kind = pa.large_binary()
    flat = column.cast(kind) if column.type != kind else column
    if flat.null_count:
        flat = flat.fill_null(b"")
    n = len(flat)
    if not n:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    bounds = np.frombuffer(flat.buffers()[1], np.int64)[flat.offset : flat.offset + n + 1]
    data = np.frombuffer(flat.buffers()[2] or b"", np.uint8)[bounds[0] : bounds[-1]]
    return data, bounds - bounds[0]


def pieces(bounds: np.ndarray, size: int = CHUNK) -> Iterator[tuple[int, int]]:
    """Ranges of texts of about ``size`` bytes; a longer text comes alone."""
    i, n = 0, len(bounds) - 1
    while i < n:
        j = max(i + 1, int(np.searchsorted(bounds, bounds[i] + size, "right")) - 1)
        yield i, min(j, n)
        i = min(j, n)


def ranges(starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """All integers of the ranges that begin at ``starts``, one range after another."""
    lengths = lengths.astype(np.int64)
    total = int(lengths.sum())
    if not total:
        return np.zeros(0, np.int64)
    ends = np.cumsum(lengths)
    return np.arange(total) + np.repeat(starts.astype(np.int64) - (ends - lengths), lengths)


def words(data: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of all words, and the number of words before each text and in all."""
    gap = SPACE[data]
    first = ~gap
    before = np.ones(len(data), bool)
    before[1:] = gap[:-1]
    last = np.ones(len(data), bool)
    last[:-1] = gap[1:]
    cut = bounds[:-1][np.diff(bounds) > 0]
    before[cut] = True
    last[cut[cut > 0] - 1] = True
    start = np.flatnonzero(first & before)
    end = np.flatnonzero(first & last) + 1
    return start, end, np.searchsorted(start, bounds)


_STEP = random_words(16, 12) | U(1)


def shingles(data: np.ndarray, bounds: np.ndarray, k: int = 5) -> list[np.ndarray]:
    """Each text's distinct hashed shingles of ``k`` words, sorted; A-Z count as a-z.

    With fewer words the whole sequence is one shingle; without words the set is empty.
    """
    start, end, at = words(data, bounds)
    hashed = mix(Prefix(data, fold=True).of(start, end) + (end - start).astype(np.uint64))
    n = len(hashed)
    total = np.zeros(max(0, n - k + 1), np.uint64)
    for j in range(k):
        total += hashed[j : n - k + 1 + j] * _STEP[j] if n >= k else total
    total = mix(total)
    out = []
    for a, b in zip(at[:-1].tolist(), at[1:].tolist()):
        if b - a >= k:
            s = np.sort(total[a : b - k + 1])
            keep = np.ones(len(s), bool)
            np.not_equal(s[1:], s[:-1], out=keep[1:])
            out.append(s[keep])
        elif b > a:
            out.append(mix(np.array([(hashed[a:b] * _STEP[: b - a]).sum() + U(b - a)], np.uint64)))
        else:
            out.append(np.zeros(0, np.uint64))
    return out
