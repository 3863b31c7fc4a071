"""Arrays of fixed size that are built over all rows of a table: sums and membership bits.

Each task fills an array of its own and gives it in blocks; blocks are combined
by a grouped pass. The result's size is a constant, so it may be broadcast at
any size of the table. A full bitmap prunes nothing, but loses nothing either.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import DataFrame

from skewroute.llm.textkernels import mix64

BITS = 24
NO_ID = -(2**62)  # stands for a null number


def merged(parts: DataFrame, dtype, into, combine, count: int) -> np.ndarray:
    """One array from partial ones in blocks (block, v), combined a block a group as they come."""

    def merge(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = None
        for b in batches:
            for v in b.column("v"):
                x = np.frombuffer(v.as_py(), dtype=dtype).astype(into)
                total = x if total is None else combine(total, x)
        yield pa.RecordBatch.from_arrays([pa.array([key[0].as_py()], pa.int32()), pa.array([total.tobytes()], pa.binary())], ["block", "v"])

    rows = {r["block"]: np.frombuffer(r["v"], dtype=into) for r in parts.groupBy("block").applyInArrow(merge, "block int, v binary").collect()}
    return np.concatenate([rows[i] for i in range(count)]) if rows else np.zeros(0, into)


def blocks(x: np.ndarray, n: int = 64) -> pa.RecordBatch:
    size = len(x) // n
    return pa.RecordBatch.from_arrays([pa.array(np.arange(n, dtype=np.int32)), pa.array([x[i * size : (i + 1) * size].tobytes() for i in range(n)], pa.binary())], ["block", "v"])


class Bitmap:
    """Which of 2^bits slots numbers fall in."""

    def __init__(self, packed: np.ndarray, bits: int):
        self.packed, self.bits = packed, bits

    def slots(self, keys: np.ndarray) -> np.ndarray:
        return (mix64(keys.view(np.uint64)) >> np.uint64(64 - self.bits)).astype(np.int64)

    def has(self, keys: np.ndarray) -> np.ndarray:
        s = self.slots(keys)
        return (self.packed[s >> 3] >> (s & 7).astype(np.uint8)) & 1 > 0


def key_bitmap(rows: DataFrame, bits: int = BITS, key: Callable[[pa.RecordBatch], np.ndarray] | None = None) -> Bitmap:
    """The slots of the numbers in a one-column table, or of what ``key`` makes of a batch."""
    empty = Bitmap(np.zeros(1 << (bits - 3), np.uint8), bits)
    key = key or (lambda b: np.asarray(pa.compute.fill_null(b.column(0), NO_ID)))

    def mark(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        on = np.zeros(1 << (bits - 3), np.uint8)
        any_ = False
        for b in batches:
            if b.num_rows:
                any_ = True
                s = empty.slots(key(b))
                np.bitwise_or.at(on, s >> 3, (1 << (s & 7)).astype(np.uint8))
        if any_:
            yield blocks(on, 16)

    packed = merged(rows.mapInArrow(mark, "block int, v binary"), np.uint8, np.uint8, np.bitwise_or, 16)
    return Bitmap(packed, bits) if len(packed) else empty
