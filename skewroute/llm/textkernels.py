"""Array kernels over Arrow string columns: words, hashes and shingles without Python objects.

A column's texts lie one after the other in a byte buffer. Words are found by
array comparisons on that buffer and hashed by differences of running sums of
a polynomial in 64-bit arithmetic (its base is odd, hence invertible, so a
word's hash does not depend on its place), mixed with the word's length.
Work goes in blocks of about a megabyte; a text longer than that is cut at
white space, so memory stays bounded by the block and the longest word.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa

BLOCK = 1 << 20
_MASK = (1 << 64) - 1
_BASE = 0x9E3779B97F4A7C15 | 1

_SPACE = np.zeros(256, dtype=bool)
_SPACE[[0x20, *range(0x09, 0x0E)]] = True


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit numbers that spreads every bit."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


@cache
def byte_codes(lower: bool) -> np.ndarray:
    """A 64-bit code for each byte; with ``lower``, A-Z have those of a-z."""
    codes = mix64(np.arange(1, 257, dtype=np.uint64) * np.uint64(_BASE))
    if lower:
        codes[65:91] = codes[97:123]
    return codes


@cache
def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    inverse = pow(_BASE, -1, 1 << 64)
    out = []
    for b in (_BASE, inverse):
        p = np.empty(n, dtype=np.uint64)
        p[0] = 1
        have = 1
        while have < n:
            more = min(have, n - have)
            p[have : have + more] = p[:more] * np.uint64(pow(b, have, 1 << 64))
            have += more
        out.append(p)
    return out[0], out[1]


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the base and of its inverse, at least ``n`` of them."""
    size = BLOCK
    while size < n:
        size *= 2
    return _powers(size)


def buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string or binary column; null texts are empty."""
    if column.null_count:
        column = pa.compute.fill_null(column, b"" if pa.types.is_binary(column.type) else "")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    raw = column.buffers()
    at = np.frombuffer(raw[1], dtype=np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    data = np.frombuffer(raw[2], dtype=np.uint8) if raw[2] is not None else np.zeros(0, np.uint8)
    return data, at


def _pieces(data: np.ndarray, at: np.ndarray) -> Iterator[tuple[int, int, np.ndarray]]:
    """(first text, number of texts, offsets): runs of whole texts of about a block; longer texts come alone."""
    i, n = 0, len(at) - 1
    while i < n:
        j = max(i + 1, int(np.searchsorted(at, at[i] + BLOCK, side="right")) - 1)
        yield i, j - i, at[i : j + 1]
        i = j


def _words_of(data: np.ndarray, at: np.ndarray, lower: bool) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the words between at[0] and at[-1], and how many each text has."""
    buf = data[at[0] : at[-1]]
    rel = at - at[0]
    if not len(buf):
        return np.zeros(0, np.uint64), np.zeros(len(at) - 1, np.int64)
    inside = ~_SPACE[buf]
    begin = inside.copy()
    begin[1:] &= ~inside[:-1]
    edge = rel[:-1][rel[:-1] < len(buf)]
    begin[edge] = inside[edge]
    stop = inside.copy()
    stop[:-1] &= ~inside[1:]
    last = rel[1:][rel[1:] > 0] - 1
    stop[last] = inside[last]
    s, e = np.flatnonzero(begin), np.flatnonzero(stop) + 1
    up, down = powers(len(buf))
    total = np.empty(len(buf) + 1, dtype=np.uint64)
    total[0] = 0
    np.cumsum(byte_codes(lower)[buf] * up[: len(buf)], out=total[1:])
    h = mix64((total[e] - total[s]) * down[s] + (e - s).astype(np.uint64))
    bound = np.searchsorted(s, rel)
    return h, np.diff(bound)


def words(column: pa.Array, lower: bool = False) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(first text, words of each text, their hashes) for runs of texts, in order."""
    data, at = buffers(column)
    for first, n, part in _pieces(data, at):
        if n > 1 or part[1] - part[0] <= 2 * BLOCK:
            h, counts = _words_of(data, part, lower)
            yield first, counts, h
            continue
        held, lo, end = [], int(part[0]), int(part[1])
        while lo < end:
            hi = min(end, lo + BLOCK)
            while hi < end and not _SPACE[data[hi]]:  # on to the next white space
                nxt = np.flatnonzero(_SPACE[data[hi : min(end, hi + BLOCK)]])
                hi = hi + int(nxt[0]) if len(nxt) else min(end, hi + BLOCK)
            held.append(_words_of(data, np.array([lo, hi]), lower)[0])
            lo = hi
        h = np.concatenate(held)
        yield first, np.array([len(h)]), h


def shingles(h: np.ndarray, counts: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of runs of ``n`` words that stay within a text, and how many each text has.

    A text with fewer words, but some, has one: its whole sequence.
    """
    total = len(h)
    made = np.where(counts >= n, counts - n + 1, (counts > 0).astype(np.int64))
    if not total:
        return np.zeros(0, np.uint64), made
    # position weights keep the order; the length sets short sequences apart
    weight = [mix64(np.array([7 + 2 * i], np.uint64))[0] | np.uint64(1) for i in range(n)]
    end = np.cumsum(counts)
    begin = end - counts
    first = np.repeat(begin, made) + (np.arange(made.sum()) - np.repeat(np.cumsum(made) - made, made))
    size = np.minimum(np.repeat(counts, made), n)
    out = np.zeros(len(first), np.uint64)
    for i in range(n):
        take = np.minimum(first + i, total - 1)
        part = mix64(h[take] * weight[i])
        out += part if size.min(initial=n) >= n else np.where(i < size, part, np.uint64(0))
    return mix64(out + size.astype(np.uint64)), made


def text_blocks(batch: pa.RecordBatch, column: int, most: int = 8 * BLOCK) -> Iterator[pa.RecordBatch]:
    """A batch in slices of about ``most`` text bytes (or one row)."""
    at = buffers(batch.column(column))[1]
    i, n = 0, batch.num_rows
    while i < n:
        j = max(i + 1, int(np.searchsorted(at, at[i] + most, side="right")) - 1)
        yield batch.slice(i, j - i)
        i = j
