"""Synthetic key streams drawn from the rows of a table.

``zipf_keys`` maps a row's id by fixed arithmetic to a number in [0, 1) and that
to a rank through the distribution function: the same in SQL, but a
low-discrepancy sequence rather than a random sample. ``zipf_sample`` is the random
one, for claims about random order.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from skewroute.functions.hashing import NARROW, UniversalHash

DOMAIN = 10_000
SLOTS = 1024
#: Fixed coefficients of the row hash.
DRAW = UniversalHash(1_103_515_245, 12_345, NARROW)
DRAW2 = UniversalHash(1_664_525, 1_013_904_223, NARROW)


def unit(id_col: str, h: UniversalHash = DRAW) -> Column:
    return h.column(F.col(id_col)) / F.lit(float(NARROW))


def distribution(n: int, alpha: float) -> list[float]:
    """The distribution function of a Zipf law, by rank."""
    mass, out = 0.0, []
    weights = [i**-alpha for i in range(1, n + 1)]
    total = sum(weights)
    for w in weights:
        mass += w
        out.append(mass / total)
    out[-1] = 1.0
    return out


def zipf_keys(df: DataFrame, id_col: str, alpha: float, n: int = DOMAIN) -> DataFrame:
    """(pos, key): a range join into the distribution, made an equi join by slots."""
    cdf = distribution(n, alpha)
    rows, low = [], 0.0
    for rank, high in enumerate(cdf, 1):
        for s in range(int(low * SLOTS), min(int(high * SLOTS), SLOTS - 1) + 1):
            rows.append((s, low, high, rank))
        low = high
    steps = F.broadcast(df.sparkSession.createDataFrame(rows, "slot int, low double, high double, key long"))  # n + SLOTS rows
    drawn = df.select(F.col(id_col).cast("long").alias("pos"), unit(id_col).alias("u"))
    drawn = drawn.withColumn("slot", F.floor(F.col("u") * SLOTS).cast("int"))
    return drawn.join(steps, "slot").where("u >= low and u < high").select("pos", "key")


def zipf_sql(table: str, id_col: str, alpha: float, n: int = DOMAIN) -> str:
    cdf = distribution(n, alpha)
    points = ", ".join(f"CAST({x!r} AS DOUBLE)" for x in cdf[:-1])
    # The number of distribution values that are <= u, found by bisection in the list.
    return f"""
SELECT d.pos, s.key FROM (SELECT CAST({id_col} AS BIGINT) AS pos, {DRAW.sql(id_col)} / {float(NARROW)!r}::DOUBLE AS u FROM {table}) d
ASOF JOIN (SELECT 0.0::DOUBLE AS low, 1::BIGINT AS key UNION ALL SELECT unnest([{points}]) AS low, unnest(range(2, {n + 1}))::BIGINT AS key) s ON d.u >= s.low"""


def uniform_keys(df: DataFrame, id_col: str, n: int = DOMAIN) -> DataFrame:
    return df.select(F.col(id_col).cast("long").alias("pos"), (F.floor(unit(id_col) * n) + 1).cast("long").alias("key"))


def uniform_sql(table: str, id_col: str, n: int = DOMAIN) -> str:
    return f"SELECT CAST({id_col} AS BIGINT) AS pos, CAST(floor({DRAW.sql(id_col)} / {float(NARROW)!r}::DOUBLE * {n}) + 1 AS BIGINT) AS key FROM {table}"


def normal_keys(df: DataFrame, id_col: str, mean: float = 5000, deviation: float = 500, n: int = DOMAIN) -> DataFrame:
    """Two hashes of the id through the Box-Muller transform, clipped to 1..n."""
    r = F.sqrt(-2 * F.log((DRAW.column(F.col(id_col)) + 1) / F.lit(float(NARROW + 1))))
    z = r * F.cos(2 * F.pi() * unit(id_col, DRAW2))
    key = F.least(F.greatest(F.round(z * deviation + mean), F.lit(1)), F.lit(n)).cast("long")
    return df.select(F.col(id_col).cast("long").alias("pos"), key.alias("key"))


def normal_sql(table: str, id_col: str, mean: float = 5000, deviation: float = 500, n: int = DOMAIN) -> str:
    return f"""SELECT CAST({id_col} AS BIGINT) AS pos, CAST(least(greatest(round(sqrt(-2 * ln(({DRAW.sql(id_col)} + 1) / {float(NARROW + 1)!r}::DOUBLE)) * cos(2 * pi() * ({DRAW2.sql(id_col)} / {float(NARROW)!r}::DOUBLE)) * {deviation} + {mean}), 1), {n}) AS BIGINT) AS key FROM {table}"""


def zipf_sample(m: int, alpha: float, n: int = DOMAIN, seed: int = 42) -> np.ndarray:
    """m independent ranks."""
    u = np.random.default_rng(seed).random(m)
    return np.searchsorted(np.array(distribution(n, alpha)), u, side="right") + 1


def relabel(seed: int, n: int = DOMAIN, factor: int = 100) -> np.ndarray:
    """A random injective map of ranks 1..n into 1..factor n: entry i is the label of rank i + 1."""
    return np.random.default_rng(seed).choice(factor * n, size=n, replace=False) + 1
