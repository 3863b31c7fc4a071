"""Heavy keys: exact, by a bounded counter summary, merged, or by native sketches.

The counter summary holds ceil(1 / epsilon) counters. An arrival of a key that is
not monitored takes over the smallest counter and inherits its count as error.
Sums of counters equal the tuples seen; for each entry count - err <= f <= count;
the smallest counter is at most epsilon m; every key above epsilon m is monitored.
Summaries merge: a key absent from a full side may have had up to its smallest
counter there. Values depend on the order of merges, the bounds do not.
"""

from __future__ import annotations

import heapq
import math
from collections.abc import Iterable, Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from skewroute.functions.hashing import UniversalHash, draw_universal

SUMMARY = "key bigint, est bigint, err bigint"


class SpaceSaving:
    def __init__(self, epsilon: float):
        self.capacity = math.ceil(1 / epsilon)
        self.epsilon = epsilon
        self.total = 0
        self.operations = 0  # heap moves, for the cost measure
        self._seq = 0
        self._at: dict[int, list] = {}  # key -> [count, err, seq]
        self._heap: list[tuple[int, int, int]] = []  # lazy: (count, seq, key)

    def update(self, key: int, w: int = 1) -> None:
        """One arrival (or w of them at once)."""
        self.total += w
        e = self._at.get(key)
        if e is not None:
            e[0] += w
        elif len(self._at) < self.capacity:
            self._seq += 1
            e = self._at[key] = [w, 0, self._seq]
        else:
            count = self._evict()
            self._seq += 1
            e = self._at[key] = [count + w, count, self._seq]
        heapq.heappush(self._heap, (e[0], e[2], key))
        self.operations += max(1, len(self._heap).bit_length())
        if len(self._heap) > 8 * self.capacity + 64:
            self._heap = [(c, s, k) for k, (c, _, s) in self._at.items()]
            heapq.heapify(self._heap)

    def _evict(self) -> int:
        while True:
            count, seq, key = heapq.heappop(self._heap)
            e = self._at.get(key)
            if e is not None and e[0] == count and e[2] == seq:
                del self._at[key]
                return count

    def update_counts(self, pairs: Iterable[tuple[int, int]]) -> None:
        """A chunk's histogram at once."""
        for key, w in pairs:
            self.update(int(key), int(w))

    def min_count(self) -> int:
        return min((e[0] for e in self._at.values()), default=0) if len(self._at) == self.capacity else 0

    def entries(self) -> list[tuple[int, int, int]]:
        """(key, count, err), largest count first."""
        return sorted(((k, c, e) for k, (c, e, _) in self._at.items()), key=lambda x: (-x[1], x[0]))

    def guaranteed(self) -> dict[int, int]:
        return {k: c - e for k, c, e in self.entries()}

    def query(self, theta: float, m: int | None = None) -> list[tuple[int, int, int]]:
        m = self.total if m is None else m
        return [x for x in self.entries() if x[1] >= theta * m]

    @classmethod
    def of(cls, epsilon: float, entries: Iterable[tuple[int, int, int]], total: int) -> SpaceSaving:
        out = cls(epsilon)
        out.total = total
        for key, count, err in sorted(entries, key=lambda x: (-x[1], x[0]))[: out.capacity]:
            out._seq += 1
            out._at[key] = [count, err, out._seq]
            heapq.heappush(out._heap, (count, out._seq, key))
        return out


def merge(a: SpaceSaving, b: SpaceSaving) -> SpaceSaving:
    """One summary of both streams."""
    low_a, low_b = a.min_count(), b.min_count()
    in_a, in_b = ({k: (c, e) for k, c, e in x.entries()} for x in (a, b))
    both = []
    for key in in_a.keys() | in_b.keys():
        (ca, ea), (cb, eb) = in_a.get(key, (low_a, low_a)), in_b.get(key, (low_b, low_b))
        both.append((key, ca + cb, ea + eb))
    return SpaceSaving.of(a.epsilon, both, a.total + b.total)


def exact_heavy(histogram: DataFrame, theta: float, m: int) -> DataFrame:
    """(key, f) of keys with f >= theta m."""
    return histogram.where(F.col("f") >= F.lit(theta) * F.lit(m))


def learn(keys: DataFrame, epsilon: float, order: Column | None = None) -> SpaceSaving:
    """A summary of a column ``key``.

    With ``order``, tuple by tuple in that order in one task (for a short prefix).
    Without, each task summarises its part batch by batch and the summaries,
    ceil(1 / epsilon) rows each, are merged in a tree: one scan, no shuffle of rows.
    """
    if order is not None:
        ordered = keys.orderBy(order).select("key").coalesce(1)

        def one_by_one(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            s = SpaceSaving(epsilon)
            for b in batches:
                for key in b["key"].to_numpy().tolist():
                    s.update(key)
            yield _rows(s, 0)

        return _collected(ordered.mapInPandas(one_by_one, _PART), epsilon)

    def by_batch(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        s = SpaceSaving(epsilon)
        for b in batches:
            counts = b["key"].value_counts(sort=False)
            # Frequent ones first, so that rare ones contend for the small counters.
            s.update_counts(sorted(counts.items(), key=lambda x: (-x[1], x[0])))
        yield _rows(s, 0)

    parts = keys.select("key").mapInPandas(by_batch, _PART)
    n = parts.rdd.getNumPartitions() if keys.isStreaming is False else 1
    while n > 16:  # a tree of merges; the driver gets sixteen summaries at most
        n = max(16, n // 16)
        parts = parts.repartition(n).mapInPandas(_merger(epsilon), _PART)
    return _collected(parts, epsilon)


_PART = "total bigint, keys array<bigint>, counts array<bigint>, errs array<bigint>"


def _rows(s: SpaceSaving, _: int) -> pd.DataFrame:
    e = s.entries()
    return pd.DataFrame({"total": [s.total], "keys": [[x[0] for x in e]], "counts": [[x[1] for x in e]], "errs": [[x[2] for x in e]]})


def _unrow(r, epsilon: float) -> SpaceSaving:
    return SpaceSaving.of(epsilon, zip(map(int, r["keys"]), map(int, r["counts"]), map(int, r["errs"]), strict=True), int(r["total"]))


def _merger(epsilon: float):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        out = SpaceSaving(epsilon)
        for b in batches:
            for _, r in b.iterrows():
                out = merge(out, _unrow(r, epsilon))
        yield _rows(out, 0)

    return run


def _collected(parts: DataFrame, epsilon: float) -> SpaceSaving:
    out = SpaceSaving(epsilon)
    for r in parts.collect():
        out = merge(out, _unrow(r, epsilon)) if out.total else _unrow(r, epsilon)
    return out


def native_topk(keys: DataFrame, theta: float, epsilon: float) -> list[tuple[int, int, int]]:
    """Heavy keys by the engine's own frequent-item sketch, in the JVM; errors are not told (0)."""
    k = max(1, math.ceil(1 / theta))
    tracked = max(64, 1 << math.ceil(math.log2(4 / epsilon)))
    row = keys.agg(F.expr(f"approx_top_k(key, {k}, {tracked})").alias("top"), F.count(F.lit(1)).alias("m")).first()
    return [(x["item"], x["count"], 0) for x in row["top"] or [] if x["count"] >= theta * row["m"]]


def cms_estimate(keys: DataFrame, epsilon: float, confidence: float = 0.99, seed: int = 7) -> Column:
    """The engine's own count-min sketch of the keys (an aggregate; read it with any count-min reader)."""
    return F.count_min_sketch("key", F.lit(epsilon), F.lit(confidence), F.lit(seed))


def count_min(keys: DataFrame, epsilon: float, confidence: float = 0.99, seed: int = 7) -> tuple[DataFrame, list[UniversalHash]]:
    """(line, cell, n) of a count-min sketch, and its hashes: e / epsilon cells in ln(1 / (1 - confidence)) lines.

    A cell's count is at least that of each key in it; tasks send their cells' sums.
    """
    width, depth = math.ceil(math.e / epsilon), math.ceil(math.log(1 / (1 - confidence)))
    hashes = [draw_universal(seed + i, width) for i in range(depth)]
    cell = F.array(*[F.struct(F.lit(i).cast("long").alias("line"), h.column(F.col("key")).alias("cell")) for i, h in enumerate(hashes)])
    counted = keys.where(F.col("key").isNotNull()).select(F.explode(cell).alias("x")).groupBy("x.line", "x.cell").agg(F.count(F.lit(1)).alias("n"))
    return counted, hashes


def count_min_read(sketch: DataFrame, hashes: list[UniversalHash], keys: DataFrame) -> DataFrame:
    """(key, est) of some keys: the smallest of their cells, at least the true count and with the given confidence at most epsilon m above."""
    cell = F.array(*[F.struct(F.lit(i).cast("long").alias("line"), h.column(F.col("key")).alias("cell")) for i, h in enumerate(hashes)])
    asked = keys.select("key").distinct().select("key", F.explode(cell).alias("x")).select("key", "x.line", "x.cell")
    return asked.join(sketch, ["line", "cell"], "left").groupBy("key").agg(F.min(F.coalesce("n", F.lit(0))).alias("est"))
