"""Summaries and the scheduler as SQL-callable functions."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from skewroute.operators.heavy import SpaceSaving, merge
from skewroute.operators.scheduling import BUCKET, HEAVY, Item, greedy_schedule

ENTRIES = "array<struct<key:bigint,est:bigint,err:bigint>>"


def space_saving_agg(epsilon: float):
    """An aggregate: the counter summary of a group's keys."""

    @F.pandas_udf(ENTRIES)
    def summarise(keys: pd.Series) -> list:
        s = SpaceSaving(epsilon)
        s.update_counts(sorted(keys.dropna().value_counts().items(), key=lambda x: (-x[1], x[0])))
        return [{"key": k, "est": c, "err": e} for k, c, e in s.entries()]

    return summarise


def merge_summaries(epsilon: float):
    """An aggregate: one summary of a group of summaries (totals are the sums of their counters)."""

    @F.pandas_udf(ENTRIES)
    def merged(parts: pd.Series) -> list:
        out = SpaceSaving(epsilon)
        for p in parts:
            rows = [(int(x["key"]), int(x["est"]), int(x["err"])) for x in p]
            one = SpaceSaving.of(epsilon, rows, sum(c for _, c, _ in rows))
            out = merge(out, one) if out.total else one
        return [{"key": k, "est": c, "err": e} for k, c, e in out.entries()]

    return merged


@F.udtf(returnType="kind string, id bigint, load bigint, instance bigint")
class GreedySchedule:
    """A table function over items (kind, id, load) with a single partition: their placement on k instances."""

    def __init__(self):
        self.items: list[Item] = []
        self.k = 1

    def eval(self, row, k: int):
        self.items.append(Item(HEAVY if row["kind"] == "heavy" else BUCKET, int(row["id"]), int(row["load"])))
        self.k = k

    def terminate(self):
        at, _ = greedy_schedule(self.items, self.k)
        for x in self.items:
            yield "heavy" if x.kind == HEAVY else "bucket", x.id, int(x.load), at[x.kind, x.id]


def register(spark: SparkSession, epsilon: float = 0.05) -> None:
    """``space_saving``, ``merge_summaries`` and ``greedy_schedule`` for SQL."""
    spark.udf.register("space_saving", space_saving_agg(epsilon))
    spark.udf.register("merge_summaries", merge_summaries(epsilon))
    spark.udtf.register("greedy_schedule", GreedySchedule)
