"""What a key of frequency f, or a bucket of volume v with d distinct keys, costs.

The quadratic cost of an instance is the sum of f^2 over its keys. Squaring a
bucket's volume overstates that (its keys do not meet); v^2 / d corrects it.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def linear(v: Column, d: Column | None = None) -> Column:
    return v


def quadratic_naive(v: Column, d: Column | None = None) -> Column:
    return v * v


def quadratic_distinct(v: Column, d: Column | None = None) -> Column:
    if d is None:
        return v * v
    return F.when(d > 0, v * v / d).otherwise(F.lit(0.0))


def quadratic_exact(f: Column) -> Column:
    return f * f


KINDS = {"linear": linear, "quadratic_naive": quadratic_naive, "quadratic_distinct": quadratic_distinct}


def of_number(kind: str, v: float, d: float = 1) -> float:
    """The same on plain numbers, for the scheduler on the driver."""
    return {"linear": v, "quadratic_naive": v * v, "quadratic_distinct": v * v / d if d else 0}[kind]
