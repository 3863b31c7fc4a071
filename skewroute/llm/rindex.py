"""A run-length index of a collection of byte strings.

The collection's generalised Burrows-Wheeler transform is kept as runs, with
suffix array samples at the two ends of each run; each string ends in a
terminator of its own, smaller than any byte and ordered by the strings. What
stays after building is the text and a few numbers a run; on repetitive
collections the runs are few. (Building sorts the suffixes, by doubling, and
drops their order.)

Patterns are counted by backward search and located from the samples. Their
matching statistics are streamed: from its last byte to its first, a pattern
follows the last-to-first mapping while the transform has its next byte, and
else jumps to the nearest run of that byte above or below, whichever run-end
sample agrees with the pattern for longer. Each step thus knows a place of the
collection and for how many bytes it agrees with what follows in the pattern,
which no other place surpasses. All patterns are streamed at once as arrays.

Suffixes are ordered first by as many bytes as fit a number beside the position
(bytes are renumbered, so that few distinct ones take few bits), then by pairs of
ranks. Numbers that hold their position are sorted by value, which is many times
faster than sorting positions by key.
"""

from __future__ import annotations

import numpy as np


def _order(key: np.ndarray, bits: int) -> np.ndarray:
    """Positions in the order of their keys (of that many bits), ties by position."""
    n = len(key)
    width = max(1, (n - 1).bit_length())
    if bits + width > 63:
        return np.argsort(key, kind="stable")
    both = (key << width) | np.arange(n)
    both.sort()
    return both & ((1 << width) - 1)


def _words(data: np.ndarray) -> np.ndarray:
    """The eight bytes from each position on, as numbers (zeros past the end)."""
    held = np.concatenate([data.astype(np.uint8), np.zeros(16, np.uint8)])
    return np.ndarray((len(data) + 8,), dtype="<u8", buffer=held, strides=(1,))


def agreement(a: np.ndarray, i: np.ndarray, b: np.ndarray, j: np.ndarray, most: np.ndarray) -> np.ndarray:
    """For how many bytes, ``most`` at most, the words ``a`` from i on and ``b`` from j on agree."""
    out = np.zeros(len(i), np.int64)
    open_ = np.flatnonzero(most > 0)
    while len(open_):
        k = out[open_]
        x = a[i[open_] + k] ^ b[j[open_] + k]
        same = np.where(x == 0, 8, np.bitwise_count((x & (~x + np.uint64(1))) - np.uint64(1)) >> 3).astype(np.int64)
        out[open_] += same
        open_ = open_[(same == 8) & (out[open_] < most[open_])]
    return np.minimum(out, most)


def _ranked(keys: np.ndarray, order: np.ndarray, strings: int) -> np.ndarray:
    new = np.ones(len(keys), dtype=np.int64)
    new[1:] = keys[1:] != keys[:-1]
    out = np.empty(len(keys), dtype=np.int64)
    out[order] = np.cumsum(new) + strings
    return out


def _sorted_suffixes(text: np.ndarray, end: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """Suffixes of the terminated strings in order; equal ones in the order of their strings."""
    n, k = len(text), len(sizes)
    stop = np.repeat(end, sizes + 1)
    at = np.arange(n)
    dense = np.zeros(257, dtype=np.int64)  # packed starts: bytes past the terminator count as 0
    used = np.flatnonzero(np.bincount(text, minlength=257)[1:]) + 1
    dense[used] = np.arange(1, len(used) + 1)
    code = dense[text]
    bits = max(1, int(len(used)).bit_length())
    symbols = max(1, (63 - max(1, (n - 1).bit_length())) // bits)
    packed = np.zeros(n, dtype=np.int64)
    for i in range(symbols):
        p = at + i
        packed = (packed << bits) | np.where(p < stop, code[np.minimum(p, n - 1)], 0)
    order = _order(packed, bits * symbols)
    # Terminators rank among themselves by string, which breaks every tie.
    ranks = _ranked(packed[order], order, k)
    ranks[end] = np.arange(k)
    step, longest = symbols, int(sizes.max(initial=0))
    width = int(n + k + 1).bit_length()
    while step < longest:
        key = (ranks << width) | ranks[np.minimum(at + step, stop)]
        order = _order(key, 2 * width)
        ranks = _ranked(key[order], order, k)
        ranks[end] = np.arange(k)
        step *= 2
    return order  # ties go by position, which leaves equal suffixes in the order of their strings


class RunLengthIndex:
    def __init__(self, data: np.ndarray, sizes: np.ndarray):
        """``data`` holds the strings one after the other, ``sizes`` their lengths."""
        sizes = np.asarray(sizes, dtype=np.int64)
        self.length = n = int(sizes.sum()) + len(sizes)
        self.end = np.cumsum(sizes + 1) - 1  # where the terminators are
        text = np.zeros(n, dtype=np.int64)
        inside = np.ones(n, bool)
        inside[self.end] = False
        text[inside] = data.astype(np.int64) + 1
        sa = _sorted_suffixes(text, self.end, sizes)
        # Runs of the transform, samples at their ends, and where each run's rows map to.
        before = np.where(sa > 0, text[sa - 1], 0)
        head = np.ones(n, bool)
        head[1:] = (before[1:] != before[:-1]) | (before[1:] == 0)
        self.run_start = np.flatnonzero(head)
        self.run_char = before[self.run_start]
        self.run_len = np.diff(np.append(self.run_start, n))
        self.first_sample = sa[self.run_start]
        self.last_sample = sa[self.run_start + self.run_len - 1]
        # Rows of suffixes that begin with c come in the order of the runs of c.
        by_char = np.argsort(self.run_char, kind="stable")
        self.run_into = np.empty(len(by_char), dtype=np.int64)
        self.run_into[by_char] = np.cumsum(self.run_len[by_char]) - self.run_len[by_char]
        self.below = np.concatenate([[0], np.cumsum(np.bincount(self.run_char, weights=self.run_len, minlength=257))]).astype(np.int64)
        self._runs_of = self.run_char[by_char] * (len(by_char) + 1) + by_char  # sorted: the runs of each byte in order
        self._words = _words(np.where(text > 0, text - 1, 0))

    @property
    def runs(self) -> int:
        return len(self.run_start)

    def _rank(self, c: int, row: int) -> int:
        """How many of the first ``row`` characters of the transform are ``c``."""
        own = np.flatnonzero(self.run_char == c)
        i = int(np.searchsorted(self.run_start[own], row))
        if not i:
            return 0
        last = own[i - 1]
        return int(self.run_into[last] - self.below[c] + min(self.run_len[last], row - self.run_start[last]))

    def interval(self, pattern: bytes) -> tuple[int, int]:
        """Rows of the suffixes that begin with the pattern, by backward search."""
        lo, hi = 0, self.length
        for b in reversed(pattern):
            c = b + 1
            lo, hi = self.below[c] + self._rank(c, lo), self.below[c] + self._rank(c, hi)
            if lo >= hi:
                return 0, 0
        return int(lo), int(hi)

    def count(self, pattern: bytes) -> int:
        lo, hi = self.interval(pattern)
        return hi - lo

    def locate(self, pattern: bytes) -> list[tuple[int, int]]:
        """(string, offset) of each occurrence: rows are walked back to a sampled row."""
        lo, hi = self.interval(pattern)
        out = []
        for row in range(lo, hi):
            steps = 0
            while True:
                q = int(np.searchsorted(self.run_start, row, side="right")) - 1
                at = self.first_sample[q] if row == self.run_start[q] else self.last_sample[q] if row == self.run_start[q] + self.run_len[q] - 1 else -1
                if at >= 0:
                    break
                row, steps = int(self.run_into[q] + row - self.run_start[q]), steps + 1
            out.append(self.place(int(at) + steps))
        return sorted(out)

    def place(self, position: int) -> tuple[int, int]:
        """(string, offset) of a position of the collection."""
        s = int(np.searchsorted(self.end, position))
        return s, position - (int(self.end[s - 1]) + 1 if s else 0)

    def matching_statistics(self, data: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """For each position of the patterns: the length of the longest match that begins there, and where in the collection one is.

        ``data`` holds the patterns one after the other; a place is a position of
        the terminated strings, -1 where nothing matches.
        """
        sizes = np.asarray(sizes, dtype=np.int64)
        length, place = np.zeros(len(data), np.int64), np.full(len(data), -1, np.int64)
        order = np.argsort(-sizes, kind="stable")  # patterns that are still open come first
        stop = np.cumsum(sizes)[order]
        size = sizes[order]
        row, pos, have = (np.zeros(len(size), np.int64) for _ in range(3))
        pos += self.first_sample[0] if self.runs else 0
        words, kinds = _words(data), self.runs + 1
        for step in range(1, int(size.max(initial=0)) + 1):
            k = int(np.searchsorted(-size, -step, side="right"))
            i = stop[:k] - step
            c = data[i].astype(np.int64) + 1
            r, p, m = row[:k], pos[:k], have[:k]
            q = np.searchsorted(self.run_start, r, side="right") - 1
            follows = self.run_char[q] == c
            p, m = p - 1, m + 1
            jump = np.flatnonzero(~follows)
            if len(jump):
                goal = c[jump] * kinds + q[jump]
                after = np.searchsorted(self._runs_of, goal)
                best = np.zeros(len(jump), np.int64)
                for side in (-1, 0):  # the last row of the run above, the first one of the run below
                    own = np.clip(after + side, 0, self.runs - 1)
                    run = self._runs_of[own] - c[jump] * kinds
                    is_ = np.flatnonzero((run >= 0) & (run < kinds) & (after + side == own))
                    run = run[is_]
                    at = (self.last_sample if side else self.first_sample)[run] - 1
                    most = np.minimum(m[jump[is_]], self.end[np.searchsorted(self.end, at)] - at)
                    agree = agreement(self._words, at, words, i[jump[is_]], most)
                    up = agree > best[is_]
                    to, run = jump[is_[up]], run[up]
                    best[is_[up]] = agree[up]
                    p[to], q[to] = at[up], run
                    r[to] = self.run_start[run] + (self.run_len[run] - 1 if side else 0)
                m[jump] = best
                none = jump[best == 0]  # a byte that the collection has not
            row[:k] = self.run_into[q] + r - self.run_start[q]
            if len(jump) and len(none):
                row[none], p[none] = 0, self.first_sample[0]
            pos[:k], have[:k] = p, m
            length[i] = m
            place[i] = np.where(m > 0, p, -1)
        return length, place
