"""Windowed counts, late data, monitors and stateful operators on streams."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from skewroute.functions import metrics
from skewroute.operators.router import RoutingModel


def windowed(stream: DataFrame, ts: str, by: list[str], width: str, slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """Counts in tumbling or sliding windows; rows later than the watermark are dropped (``late_rows`` counts them)."""
    w = F.window(F.col(ts), width, slide) if slide else F.window(F.col(ts), width)
    return stream.withWatermark(ts, late).groupBy(w, *by).agg(F.count(F.lit(1)).alias("n"))


def sessions(stream: DataFrame, ts: str, by: list[str], gap: str, late: str = "1 hour") -> DataFrame:
    return stream.withWatermark(ts, late).groupBy(F.session_window(F.col(ts), gap), *by).agg(F.count(F.lit(1)).alias("n"))


def monitor(routed: DataFrame, ts: str, k: int, width: str, late: str = "1 hour") -> DataFrame:
    """Loads of the instances by window (``balance_of`` reads imbalance and alarm from them)."""
    return windowed(routed, ts, ["instance"], width, late=late).withColumn("k", F.lit(k))


def balance_of(loads: DataFrame, k: int, lambda_limit: float, by: str = "start") -> DataFrame:
    """(start, lambda, sigma, alarm) of the latest loads (start, instance, n) of each window."""
    return metrics.measured(loads.withColumn("k", F.lit(k)), [by], load="n").withColumn("alarm", F.col("lambda") > lambda_limit)


def late_rows(query) -> int:
    """Rows that the operators of a streaming query dropped because they came after the watermark."""
    return sum(op.get("numRowsDroppedByWatermark", 0) for p in query.recentProgress for op in p["stateOperators"])


def deduplicated(stream: DataFrame, keys: list[str], ts: str, late: str = "1 hour") -> DataFrame:
    return stream.withWatermark(ts, late).dropDuplicatesWithinWatermark(keys)


def slots(k: int, partitions: int | None = None) -> list[int]:
    """For each instance an integer that hash partitioning sends to the partition of that number.

    State stores want hash partitioning on the grouping columns, so the instance's
    number alone would not do.
    """
    from pyspark.sql import SparkSession

    spark = SparkSession.getActiveSession()
    n = partitions or k
    found: dict[int, int] = {}
    for r in spark.range(64 * n).select("id", F.pmod(F.hash("id"), F.lit(n)).alias("p")).collect():
        found.setdefault(r["p"], r["id"])
    return [found[i % n] for i in range(k)]


def with_slot(df: DataFrame, model: RoutingModel, partitions: int | None = None, key: str = "key") -> DataFrame:
    at = F.array(*[F.lit(x).cast("long") for x in slots(model.k, partitions)])
    return model.transform(df, key).withColumn("slot", F.element_at(at, (F.col("instance") + 1).cast("int")))


class CountByKey(StatefulProcessor):
    """Running counts of the keys of a slot, in a map state."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        one = lambda n: T.StructType([T.StructField(n, T.LongType())])
        self.counts = handle.getMapState("counts", one("key"), one("n"))

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timer_values) -> Iterator[pd.DataFrame]:
        new: dict[int, int] = {}
        for pdf in rows:
            for k, n in pdf["key"].value_counts().items():
                new[int(k)] = new.get(int(k), 0) + int(n)
        out = []
        for k, n in sorted(new.items()):
            if self.counts.containsKey((k,)):
                n += self.counts.getValue((k,))[0]
            self.counts.updateValue((k,), (n,))
            out.append((int(key[0]), k, n))
        yield pd.DataFrame(out, columns=["slot", "key", "n"])

    def close(self) -> None:
        pass


def stateful(stream: DataFrame, model: RoutingModel, processor: StatefulProcessor, schema: str, mode: str = "Update", partitions: int | None = None) -> DataFrame:
    """A stateful operator whose instances hold the keys that the model gives them."""
    return with_slot(stream, model, partitions).groupBy("slot").transformWithStateInPandas(processor, schema, mode, "None")


class Dwell(StatefulProcessor):
    """Seconds between a player's readings, told with the cell that was left."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.last = handle.getValueState("last", T.StructType([T.StructField("pos", T.LongType()), T.StructField("micros", T.LongType())]))

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timer_values) -> Iterator[pd.DataFrame]:
        t = pd.concat(list(rows)).sort_values(["micros", "pos"])
        last = self.last.get() if self.last.exists() else None
        out = []
        for pos, micros in zip(t["pos"].tolist(), t["micros"].tolist(), strict=True):
            if last is not None:
                out.append((int(key[0]), int(last[0]), (micros - last[1]) / 1e6))
            last = (pos, micros)
        self.last.update((int(last[0]), int(last[1])))
        yield pd.DataFrame(out, columns=["user_id", "pos", "gap"])

    def close(self) -> None:
        pass


def dwell(stream: DataFrame) -> DataFrame:
    """(user_id, pos, gap) of a stream with user_id, pos and micros."""
    return stream.groupBy("user_id").transformWithStateInPandas(Dwell(), "user_id long, pos long, gap double", "Append", "None")
