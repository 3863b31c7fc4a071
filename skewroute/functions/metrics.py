"""Balance and accuracy measures.

With loads L over all k instances (idle ones count): imbalance is
100 (max L / mean L - 1) per cent; the load deviation is the population standard
deviation (the reading that fits the reported peak at k = 4 for a Zipf-2 stream);
the mean absolute deviation is a secondary measure.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def load_vector(df: DataFrame, instance: str, k: int, cost: Column | None = None) -> DataFrame:
    """(instance, load) with a row for each of the k instances."""
    load = F.count(F.lit(1)) if cost is None else F.sum(cost)
    have = df.groupBy(F.col(instance).cast("long").alias("instance")).agg(load.alias("load"))
    every = df.sparkSession.range(k).withColumnRenamed("id", "instance")
    return every.join(have, "instance", "left").select("instance", F.coalesce("load", F.lit(0)).alias("load"))


def imbalance(load: Column, k: Column | int) -> Column:
    """Of grouped loads, where idle instances may be missing."""
    k = F.lit(k) if isinstance(k, int) else k
    total = F.sum(load.cast("double"))
    return F.when(total > 0, 100 * (F.max(load).cast("double") * k / total - 1)).otherwise(F.lit(0.0))


def load_stddev(load: Column, k: Column | int) -> Column:
    k = F.lit(k) if isinstance(k, int) else k
    x = load.cast("double")
    return F.sqrt(F.greatest(k * F.sum(x * x) - F.sum(x) * F.sum(x), F.lit(0.0))) / k


def measured(loads: DataFrame, by: Sequence[str], k: str = "k", load: str = "load") -> DataFrame:
    """lambda and sigma of loads grouped by ``by`` (which includes the column ``k``)."""
    kk = F.max(k)
    return loads.groupBy(*by).agg(
        F.round(imbalance(F.col(load), kk), 6).alias("lambda"), F.round(load_stddev(F.col(load), kk), 6).alias("sigma")
    )


def load_mad(loads: Sequence[float]) -> float:
    mean = sum(loads) / len(loads)
    return sum(abs(x - mean) for x in loads) / len(loads)


def of_loads(loads: Sequence[float]) -> tuple[float, float]:
    """(imbalance, deviation) of a full vector of loads."""
    k, total = len(loads), float(sum(loads))
    if not total:
        return 0.0, 0.0
    mean = total / k
    return 100 * (max(loads) / mean - 1), (sum((x - mean) ** 2 for x in loads) / k) ** 0.5


def delta(of: float, best: float) -> float:
    """Excess over the best imbalance, as a ratio (imbalances are per cent)."""
    return (of - best) / 100


def summarise_runs(runs: DataFrame, by: Sequence[str]) -> DataFrame:
    """Mean and worst of both measures over runs."""
    return runs.groupBy(*by).agg(
        F.avg("lambda").alias("mean_lambda"), F.max("lambda").alias("worst_lambda"), F.avg("sigma").alias("mean_sigma"), F.max("sigma").alias("worst_sigma"), F.min("sigma").alias("least_sigma")
    )


def histogram(runs: DataFrame, column: str, by: Sequence[str], width: int = 200) -> DataFrame:
    """Runs by a measure rounded to a multiple of ``width``."""
    return runs.groupBy(*by, (F.round(F.col(column) / width) * width).cast("long").alias("value")).agg(F.count(F.lit(1)).alias("runs"))


def linear_fit(points: DataFrame, y: str, x: str, by: Sequence[str], least: int = 2) -> DataFrame:
    """Least-squares slope and intercept over x >= ``least`` (at k = 1 every curve starts at 0)."""
    return points.where(F.col(x) >= least).groupBy(*by).agg(F.regr_slope(y, x).alias("slope"), F.regr_intercept(y, x).alias("intercept"))


def summary_error(summary: DataFrame, exact: DataFrame) -> DataFrame:
    """(key, est, f, error) of monitored keys."""
    return summary.join(exact, "key").select("key", "est", "f", (F.col("est") - F.col("f")).alias("error"))


def within_summary_bound(est: Column, f: Column, epsilon: float, m: Column | int) -> Column:
    return (est >= f) & (est - f <= F.lit(epsilon) * (F.lit(m) if isinstance(m, int) else m))


def heavy_quality(found: DataFrame, truth: DataFrame) -> DataFrame:
    """Precision and recall of a set of heavy keys."""
    both = found.select("key", F.lit(1).alias("a")).join(truth.select("key", F.lit(1).alias("b")), "key", "full")
    hit = F.sum(F.when(F.col("a").isNotNull() & F.col("b").isNotNull(), 1).otherwise(0))
    return both.agg((hit / F.count("a")).alias("precision"), (hit / F.count("b")).alias("recall"))


def collision_rate(keys: DataFrame, bucket: Column) -> DataFrame:
    """Share of pairs of distinct keys that meet in a bucket, from bucket sizes (no pairs are made)."""
    n = F.count(F.lit(1))
    size = keys.distinct().groupBy(bucket.alias("bucket")).agg(n.alias("n"))
    total = F.sum("n")
    return size.agg((F.sum(F.col("n") * (F.col("n") - 1)) / (total * (total - 1))).alias("rate"))


def keys_moved(keys: DataFrame, old: Column, new: Column) -> DataFrame:
    """How many keys a change of model moves."""
    return keys.agg(F.count(F.lit(1)).alias("keys"), F.sum((old != new).cast("long")).alias("moved"))
