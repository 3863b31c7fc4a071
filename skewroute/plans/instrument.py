"""What instances cost when they really run: CPU time, throughput, counted operations."""

from __future__ import annotations

import time
from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skewroute.operators.heavy import SpaceSaving


def walk(pdf: pd.DataFrame, steps: int = 50) -> int:
    """Work on rows one by one, in order, with a state by key: a job that cannot combine before the exchange."""
    seen: dict[int, int] = {}
    for key in pdf["key"].tolist():
        x = seen.get(key, 0)
        for _ in range(steps):
            x = (x * 31 + key) & 0xFFFFFFF
        seen[key] = x
    return len(seen)


def cpu_profile(placed: DataFrame, work: Callable[[pd.DataFrame], None], by: list[str]) -> DataFrame:
    """(*by, instance, rows, cpu_s): CPU seconds of each instance and period of rows with ``instance``.

    ``work`` is done on each group's rows in the worker, whose own clock counts.
    """
    kinds = dict(placed.dtypes)
    schema = ", ".join(f"{c} {kinds[c]}" for c in by) + ", instance int, rows long, cpu_s double"

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        t = time.process_time()
        work(pdf)
        row = {c: [pdf[c].iloc[0]] for c in [*by, "instance"]} | {"rows": [len(pdf)], "cpu_s": [time.process_time() - t]}
        return pd.DataFrame(row)

    return placed.groupBy("instance", *by).applyInPandas(run, schema)


def profile_summary(profile: DataFrame, by: list[str], width: float = 0.001) -> DataFrame:
    """Mean, least and most CPU seconds of the instances by period, rounded to a multiple of ``width``."""
    r = lambda c: (F.round(c / width) * width)
    return profile.groupBy(*by).agg(r(F.avg("cpu_s")).alias("mean"), r(F.min("cpu_s")).alias("least"), r(F.max("cpu_s")).alias("most"))


def tuples_a_second(val: DataFrame, instance, k: int, steps: int = 200, runs: int = 2) -> float:
    """Throughput of ``walk`` on k instances: rows over the time of the whole job, whose end is the fullest instance's."""
    n = val.count()
    placed = val.withColumn("instance", instance.cast("int")).repartitionById(k, F.col("instance"))

    def run(batches):
        for pdf in batches:
            yield pd.DataFrame({"keys": [walk(pdf, steps)]})

    best = float("inf")
    for _ in range(runs + 1):  # the first one warms up
        t = time.time()
        placed.mapInPandas(run, "keys long").write.format("noop").mode("overwrite").save()
        best = min(best, time.time() - t)
    return n / best


def throughput(query) -> float:
    """Rows a second over the batches of a streaming query that has run."""
    done = [p for p in query.recentProgress if p["numInputRows"]]
    rows, ms = sum(p["numInputRows"] for p in done), sum(p["durationMs"].get("triggerExecution", 0) for p in done)
    return 1000 * rows / ms if ms else 0.0


def op_counts(keys: list[int], epsilon: float) -> dict[str, int]:
    """Counted heap steps of learning a list of keys, against tuples and counters."""
    s = SpaceSaving(epsilon)
    for k in keys:
        s.update(k)
    return {"tuples": len(keys), "counters": s.capacity, "steps": s.operations}
