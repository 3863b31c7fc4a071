"""What the router is compared with: columns or maps from a key to an instance."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from skewroute.functions.hashing import UniversalHash
from skewroute.operators.scheduling import HEAVY, Item, greedy_schedule

#: Distinct keys that may come to the driver for an explicit map.
KEYS_ON_DRIVER = 1_000_000


def modulo(key: Column, k: int) -> Column:
    return F.pmod(key, F.lit(k)).cast("long")


def universal(key: Column, h: UniversalHash) -> Column:
    return h.column(key)


def single(key: Column) -> Column:
    return F.lit(0).cast("long")


def hash_mod(key: Column, k: int, how: str = "md5") -> Column:
    """A general hash, then modulo."""
    if how == "md5":
        x = F.conv(F.substring(F.md5(key.cast("string")), 1, 15), 16, 10).cast("long")
    else:
        x = {"xxhash64": F.xxhash64, "hash": F.hash, "crc32": lambda c: F.crc32(c.cast("string").cast("binary"))}[how](key).cast("long")
    return F.pmod(x, F.lit(k)).cast("long")


def spark_default(key: Column, k: int) -> Column:
    """Where Spark's own exchange puts a key."""
    return F.pmod(F.hash(key), F.lit(k)).cast("long")


def numbered(df: DataFrame, order: str, out: str = "rank", parts: int | None = None) -> DataFrame:
    """``df`` with its rows' numbers from 0 by an order, without a global sort in one task.

    Ranges of the order (from its quantiles) are numbered on their own and shifted
    by the rows of the ranges before; ties of the order stay within a range.
    """
    parts = parts or int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    bounds = sorted(set(df.select(F.percentile_approx(F.col(order), [i / parts for i in range(1, parts)], 1000)).first()[0] or [])) if parts > 1 else []
    at = F.lit(0)
    for b in bounds:
        at = at + (F.col(order) > F.lit(b)).cast("int")
    ranged = df.withColumn("_range", F.coalesce(at, F.lit(-1)))
    count = {r["_range"]: r["n"] for r in ranged.groupBy("_range").agg(F.count(F.lit(1)).alias("n")).collect()}
    before, total = [], 0
    for i in range(-1, len(bounds) + 1):
        before.append(total)
        total += count.get(i, 0)
    first = F.get(F.array(*[F.lit(x).cast("long") for x in before]), F.col("_range") + 1)
    number = F.row_number().over(W.partitionBy("_range").orderBy(order)) - 1 + first
    return ranged.withColumn(out, number).drop("_range")


def round_robin(df: DataFrame, k: int, order: str, out: str = "instance") -> DataFrame:
    """In turn by an order; breaks key grouping, a lower reference for balance."""
    return numbered(df, order, out).withColumn(out, F.pmod(F.col(out), F.lit(k)).cast("long"))


def random(k: int, seed: int = 0) -> Column:
    return F.floor(F.rand(seed) * k).cast("long")


def scheduled_map(histogram: DataFrame, k: int) -> tuple[dict[int, int], dict[str, int]]:
    """A greedy explicit map of all keys of a histogram (key, f), heaviest first.

    A map has a row a key, so it is refused beyond ``KEYS_ON_DRIVER`` keys: there
    ``scheduled_loads`` gives the loads of the same map, whatever the number of keys.
    """
    n = histogram.count()
    if n > KEYS_ON_DRIVER:
        raise ValueError(f"an explicit map of {n} keys; at most {KEYS_ON_DRIVER}")
    rows = histogram.collect()
    at, _ = greedy_schedule((Item(HEAVY, r["key"], r["f"]) for r in rows), k)
    return {key: j for (_, key), j in at.items()}, {"keys": n, "mapped": len(rows)}


def loads_by_size(sizes: Sequence[tuple[float, int]], k: int) -> list[float]:
    """Loads of the greedy schedule of (size, how many items have it): what ``greedy_schedule`` gives, sorted.

    Items of one size go in rounds: while the lightest instances lie within a size of
    each other, a round gives each of them one item.
    """
    loads = [0.0] * k if any(isinstance(s, float) for s, _ in sizes) else [0] * k
    for size, left in sorted(sizes, reverse=True):
        while left and size:
            loads.sort()
            low = next((j for j in range(k) if loads[j] - loads[0] > size), k)
            rounds = left // low
            if low < k:  # not beyond where the next instance joins them
                rounds = min(rounds, int((loads[low] - loads[low - 1]) // size))
            if rounds > 0:
                for j in range(low):
                    loads[j] += rounds * size
                left -= rounds * low
            else:
                loads[0] += size
                left -= 1
    return sorted(loads)


def scheduled_loads(histogram: DataFrame, ks: Sequence[int]) -> dict[int, list[float]]:
    """Loads of the greedy map of all keys of a histogram (key, f) for each k, exact for any number of keys.

    Loads depend on frequencies alone, and of m tuples at most sqrt(2 m) different
    frequencies can be: only these and their counts come to the driver.
    """
    sizes = [(r["f"], r["n"]) for r in histogram.groupBy("f").agg(F.count(F.lit(1)).alias("n")).collect()]
    return {k: loads_by_size(sizes, k) for k in ks}


def full_information(validation: DataFrame, k: int) -> dict[int, int]:
    """The greedy map of the exact validation histogram: what no online method knows."""
    return scheduled_map(validation.groupBy("key").agg(F.count(F.lit(1)).alias("f")), k)[0]


def with_map(df: DataFrame, at: dict[int, int], otherwise: Column, out: str = "instance") -> DataFrame:
    """Instances by an explicit map; keys that it lacks (unseen in learning) take the fallback."""
    own = df.sparkSession.createDataFrame(sorted(at.items()) or [], "map_key long, map_instance long")
    small = F.broadcast(own) if len(at) <= KEYS_ON_DRIVER // 10 else own
    return df.join(small, F.col("key") == F.col("map_key"), "left").withColumn(out, F.coalesce("map_instance", otherwise)).drop("map_key", "map_instance")


def explicit_map(training: DataFrame, df: DataFrame, k: int, out: str = "instance") -> DataFrame:
    """One-to-one map learned on a training part; unseen keys by modulo."""
    hist = training.groupBy("key").agg(F.count(F.lit(1)).alias("f"))
    return with_map(df, scheduled_map(hist, k)[0], modulo(F.col("key"), k), out)
