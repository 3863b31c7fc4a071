"""Stateful operators behind the router.

``place`` sends instance i to partition i with one exchange. Aggregates, windows,
grouped functions and joins that keep the instance among their keys then need no
exchange of their own. Adaptive execution may split a *partition* of a skewed
join, but it cannot keep a key's state together; the router can, for operators
that do not combine before the exchange. Where the hottest key exceeds 1 / k, no
key-preserving placement balances: ``split_join`` and ``salted_join`` are for that.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from skewroute.operators.router import RoutingModel


def place(df: DataFrame, model: RoutingModel, key: str = "key", instance: str = "instance") -> DataFrame:
    """Rows on the partition of their key's instance.

    The instance is an INT column here: only where the exchange is by the bare
    column do later operators recognise it as their own partitioning.
    """
    return model.transform(df, key, instance).withColumn(instance, F.col(instance).cast("int")).repartitionById(model.k, F.col(instance))


def group_agg(df: DataFrame, model: RoutingModel, by: list[str], aggs: list[Column], key: str = "key") -> DataFrame:
    """Aggregates by the real grouping columns ``by`` (the integer key only routes)."""
    return place(df, model, key).groupBy("instance", *by).agg(*aggs)


def group_apply(df: DataFrame, model: RoutingModel, by: list[str], fn: Callable, schema: str, key: str = "key") -> DataFrame:
    """A function of each group's rows, as a pandas frame."""
    return place(df, model, key).groupBy("instance", *by).applyInPandas(fn, schema)


def window(model: RoutingModel, df: DataFrame, by: list[str], order: list[Column], columns: dict[str, Callable[[W], Column]], key: str = "key") -> DataFrame:
    """Window columns over the real grouping columns, computed where the rows already are."""
    w = W.partitionBy("instance", *by).orderBy(*order)
    out = place(df, model, key)
    for name, fn in columns.items():
        out = out.withColumn(name, fn(w))
    return out


def join(left: DataFrame, right: DataFrame, model: RoutingModel, key: str = "key", how: str = "inner") -> DataFrame:
    """An equi join on the key, both sides placed by the same model (one exchange each)."""
    return place(left, model, key).hint("merge").join(place(right, model, key), ["instance", key], how)


def split_join(left: DataFrame, right: DataFrame, heavy: list[int], key: str = "key") -> DataFrame:
    """Heavy keys by broadcast of the other side's few rows, all others by shuffle.

    The broadcast part is the rows of at most 1 / theta keys on the side where
    keys are meant to be unique.
    """
    is_heavy = F.col(key).isin(heavy) if heavy else F.lit(False)
    hot = left.where(is_heavy).join(F.broadcast(right.where(is_heavy)), key)
    cold = left.where(~is_heavy | F.col(key).isNull()).join(right.where(~is_heavy), key)
    return hot.unionByName(cold)


def salted_join(left: DataFrame, right: DataFrame, salts: int, seed_column: str, key: str = "key") -> DataFrame:
    """Each row of the left goes to one of ``salts`` shares of its key, each row of the right to all."""
    a = left.withColumn("salt", F.pmod(F.hash(seed_column), F.lit(salts)))
    b = right.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return a.join(b, [key, "salt"]).drop("salt")


def physical_loads(placed: DataFrame) -> DataFrame:
    """(instance, load) by the partition that rows really are in."""
    return placed.groupBy(F.spark_partition_id().cast("long").alias("instance")).agg(F.count(F.lit(1)).alias("load"))
