"""One-pass stream statistics: distinct keys, frequency moments, a uniform sample."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def distinct(key: Column, error: float = 0.05) -> Column:
    return F.approx_count_distinct(key, error)


def moment(histogram: DataFrame, p: float) -> DataFrame:
    """The p-th frequency moment of a histogram (key, f)."""
    return histogram.agg(F.sum(F.pow(F.col("f").cast("double"), F.lit(p))).alias("moment"))


def reservoir(df: DataFrame, n: int, id_col: str, seed: int = 0) -> DataFrame:
    """A uniform sample of n rows: those with the smallest hashes, kept to n in every task before they meet."""
    return df.orderBy(F.xxhash64(F.col(id_col), F.lit(seed)), id_col).limit(n)
