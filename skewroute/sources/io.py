"""Tables, streams and sinks."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read(spark: SparkSession, path: str, format: str, schema: str | None = None, **options) -> DataFrame:
    """Any format that Spark reads; text formats should be given their schema."""
    r = spark.read.format(format).options(**options)
    return (r.schema(schema) if schema else r).load(path)


def values(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


def replay(spark: SparkSession, df: DataFrame, order: str, files: int, folder: str) -> DataFrame:
    """A file stream that replays a table in order, one of ``files`` slices a batch.

    ``folder`` must be one that all executors share.
    """
    path = f"{folder.rstrip('/')}/replay-{uuid.uuid4().hex}"
    bounds = df.select(F.percentile_approx(F.col(order), [i / files for i in range(1, files)], 10_000)).first()[0] if files > 1 else []
    for i in range(files):
        part = df
        if i > 0:
            part = part.where(F.col(order) > F.lit(bounds[i - 1]))
        if i < files - 1:
            part = part.where(F.col(order) <= F.lit(bounds[i]))
        part.coalesce(1).sortWithinPartitions(order).write.mode("append").parquet(path)
    return spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(path)


def rate(spark: SparkSession, rows_per_second: int) -> DataFrame:
    return spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load()


def bus(spark: SparkSession, **options) -> DataFrame:
    """A message-bus stream (needs the connector on the session's class path)."""
    return spark.readStream.format("kafka").options(**options).load()


def write(df: DataFrame, path: str, instance: str | None = None, mode: str = "overwrite", format: str = "parquet") -> None:
    w = df.write.mode(mode).format(format)
    (w.partitionBy(instance) if instance else w).save(path)


def save_routed(df: DataFrame, path: str, sort: list[str], instance: str = "instance") -> None:
    """Files by instance, sorted: later reads of one instance prune to its folder."""
    df.sortWithinPartitions(*sort).write.mode("overwrite").partitionBy(instance).parquet(path)


def stream_write(df: DataFrame, checkpoint: str, format: str = "memory", mode: str = "append", name: str | None = None, path: str | None = None, for_each=None):
    """A started query that takes what is there and ends; ``for_each`` gets (batch, id)."""
    w = df.writeStream.outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True)
    if for_each is not None:
        return w.foreachBatch(for_each).start()
    if name:
        w = w.queryName(name)
    return w.format(format).start(path) if path else w.format(format).start()
