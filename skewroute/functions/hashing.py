"""A 2-universal hash family as Catalyst arithmetic.

h(x) = ((a x + b) mod P) mod buckets with a in 1..P-1 and b in 0..P-1. The key is
reduced mod P first, so the product stays below 2^62 for P = 2^31 - 1. Domains
beyond P use the wide member with P = 2^61 - 1 on decimals. Buckets count from 0
(the range's notation differs in places of the literature). The router's hash and
the plain hash that it is compared with share (a, b) and differ in range only.
"""

from __future__ import annotations

import random
from dataclasses import dataclass, replace

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

NARROW = 2**31 - 1
WIDE = 2**61 - 1


@dataclass(frozen=True)
class UniversalHash:
    a: int
    b: int
    buckets: int
    p: int = NARROW

    def with_buckets(self, buckets: int) -> UniversalHash:
        return replace(self, buckets=buckets)

    def column(self, key: Column) -> Column:
        if self.p == NARROW:
            x = F.pmod(key.cast("long"), F.lit(self.p))
            return F.pmod(F.pmod(x * F.lit(self.a) + F.lit(self.b), F.lit(self.p)), F.lit(self.buckets)).cast("long")
        d = lambda v: F.lit(v).cast("decimal(19,0)")
        x = F.pmod(key.cast("decimal(19,0)"), d(self.p)).cast("decimal(19,0)")
        return F.pmod(F.pmod(x * d(self.a) + d(self.b), d(self.p)).cast("decimal(19,0)"), d(self.buckets)).cast("long")

    def value(self, key: int) -> int:
        return (self.a * (key % self.p) + self.b) % self.p % self.buckets

    def sql(self, expr: str) -> str:
        kind = "BIGINT" if self.p == NARROW else "HUGEINT"
        return f"CAST((((CAST({expr} AS {kind}) % {self.p}) * {self.a} + {self.b}) % {self.p}) % {self.buckets} AS BIGINT)"


def register_sql(spark: SparkSession, name: str = "universal_hash") -> None:
    """A SQL function (key, a, b, buckets) of the narrow family; the analyzer inlines it into the caller's plan."""
    spark.sql(
        f"CREATE OR REPLACE TEMPORARY FUNCTION {name}(x BIGINT, a BIGINT, b BIGINT, buckets BIGINT) RETURNS BIGINT "
        f"RETURN pmod(pmod(pmod(x, {NARROW}L) * a + b, {NARROW}L), buckets)"
    )


_PRIMES = 0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5
_FULL = (1 << 64) - 1


def xxhash64_long(x: int, seed: int = 42) -> int:
    """What ``xxhash64`` gives for one BIGINT column, as a signed number: the public 64-bit algorithm on eight bytes (its primes are fixed values)."""
    p1, p2, p3, p4, p5 = _PRIMES
    turn = lambda v, r: (v << r | v >> 64 - r) & _FULL
    h = (seed + p5 + 8) & _FULL
    h ^= turn((x & _FULL) * p2 & _FULL, 31) * p1 & _FULL
    h = (turn(h, 27) * p1 + p4) & _FULL
    h = (h ^ h >> 33) * p2 & _FULL
    h = (h ^ h >> 29) * p3 & _FULL
    h ^= h >> 32
    return h - (1 << 64) if h >> 63 else h


def draw_universal(seed: int, buckets: int, wide: bool = False) -> UniversalHash:
    """A member of the family, drawn by a seed."""
    rng, p = random.Random(seed), WIDE if wide else NARROW
    return UniversalHash(rng.randrange(1, p), rng.randrange(p), buckets, p)
