"""Vectorised text hashing shared by the operators that work on Arrow batches.

Everything here takes the two buffers of an Arrow string column (bytes and
offsets) and answers with numpy arrays; no Python object is made per word.
Words are maximal runs of bytes other than ``0x20`` and ``0x09``-``0x0D``.
Hashes are 64-bit and depend on content alone, so every task of a job, and
every retry of a task, derives the same values.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

U64 = np.uint64
BASE = U64(0x9E3779B97F4A7C15 | 1)
INVERSE = U64(pow(int(BASE), -1, 1 << 64))
SPACE = np.zeros(256, dtype=bool)
SPACE[[0x20, *range(0x09, 0x0E)]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[ord("A") : ord("Z") + 1] += 32
KEEP = np.arange(256, dtype=np.uint8)
#: Bytes of text handled at once: the arrays derived from them stay under about 100 MB.
CHUNK_BYTES = 1 << 20

_powers = (np.ones(1, dtype=U64), np.ones(1, dtype=U64))


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """BASE**i and its inverses for i < n; kept for the next chunk."""
    global _powers
    if len(_powers[0]) < n:
        size = max(n, CHUNK_BYTES + 65536)
        grown = []
        for x in (BASE, INVERSE):
            a = np.full(size, x, dtype=U64)
            a[0] = U64(1)
            grown.append(np.cumprod(a, dtype=U64))
        _powers = (grown[0], grown[1])
    return _powers[0][:n], _powers[1][:n]


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser: spreads every input bit over all output bits."""
    x = x ^ (x >> U64(30))
    x *= U64(0xBF58476D1CE4E5B9)
    x ^= x >> U64(27)
    x *= U64(0x94D049BB133111EB)
    x ^= x >> U64(31)
    return x


def string_buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and int64 offsets of a string column; nulls become empty."""
    if column.null_count:
        column = column.fill_null("")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    if len(column) == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, offs, data = column.buffers()
    offsets = np.frombuffer(offs, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return raw[offsets[0] : offsets[-1]], offsets - offsets[0]


def chunks(column: pa.Array, limit: int = CHUNK_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, end row, bytes, offsets) for runs of rows of about ``limit`` bytes; a longer row comes alone."""
    raw, offsets = string_buffers(column)
    i, n = 0, len(offsets) - 1
    while i < n:
        j = max(i + 1, int(np.searchsorted(offsets, offsets[i] + limit, "right")) - 1)
        yield i, j, raw[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i]
        i = j


class Words:
    """Words of a chunk: byte spans, 64-bit hashes, and for each row the first and end index (``first``)."""

    def __init__(self, raw: np.ndarray, offsets: np.ndarray, lower: bool = False):
        n = len(raw)
        word = ~SPACE[raw]
        starts, ends = word.copy(), word.copy()
        if n:
            starts[1:] &= ~word[:-1]
            ends[:-1] &= ~word[1:]
            inner = offsets[1:-1]
            inner = inner[(inner > 0) & (inner < n)]
            starts[inner] |= word[inner]
            ends[inner - 1] |= word[inner - 1]
        self.start = np.flatnonzero(starts)
        self.end = np.flatnonzero(ends) + 1
        self.first = np.searchsorted(self.start, offsets)
        if n:
            power, inverse = powers(n)
            total = np.zeros(n + 1, dtype=U64)
            np.cumsum(((LOWER if lower else KEEP)[raw].astype(U64) + U64(1)) * power, out=total[1:])
            self.hash = mix((total[self.end] - total[self.start]) * inverse[self.start] + (self.end - self.start).astype(U64) * U64(0x632BE59BD9B4E019))
        else:
            self.hash = np.zeros(0, dtype=U64)


def grams(h: np.ndarray, k: int) -> np.ndarray:
    """Hashes of all runs of k hashes (``len(h) - k + 1`` of them), wherever rows end."""
    n = len(h) - k + 1
    if n <= 0:
        return np.zeros(0, dtype=U64)
    power, inverse = powers(len(h))
    total = np.zeros(len(h) + 1, dtype=U64)
    np.cumsum(h * power, out=total[1:])
    return mix((total[k:] - total[:-k]) * inverse[:n] + U64(k))


def window_minimum(g: np.ndarray, w: int) -> np.ndarray:
    """Index of the leftmost smallest of each w consecutive values."""
    n = len(g) - w + 1
    if n <= 0:
        return np.zeros(0, dtype=np.int64)
    value, index, span = g, np.arange(len(g), dtype=np.int64), 1
    while span < w:
        step = min(span, w - span)
        m = len(value) - step
        right = value[step:] < value[:m]
        index = np.where(right, index[step:], index[:m])
        value = np.where(right, value[step:], value[:m])
        span += step
    return index


def runs(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Start and end of each run of equal values in a sorted array."""
    if not len(keys):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    start = np.flatnonzero(np.r_[True, keys[1:] != keys[:-1]])
    return start, np.r_[start[1:], len(keys)]
