"""Plans and intermediate results: what a query will do, and where its lineage is cut."""

from __future__ import annotations

import re
from collections import Counter
from contextlib import contextmanager

from pyspark import StorageLevel
from pyspark.sql import DataFrame


def physical_plan(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def operators(df: DataFrame) -> Counter:
    """How often each physical operator is in the plan."""
    names = re.findall(r"^[\s:+\-]*(?:\*?\(\d+\)\s*)?([A-Z]\w+)", physical_plan(df), flags=re.M)
    return Counter(n for n in names if n != "AdaptiveSparkPlan")


def exchanges(df: DataFrame) -> int:
    return operators(df)["Exchange"]


@contextmanager
def cached(df: DataFrame, level: StorageLevel = StorageLevel.MEMORY_AND_DISK):
    """The rows kept while the block runs; blocks that an executor takes with it are computed again."""
    kept = df.persist(level)
    try:
        yield kept
    finally:
        kept.unpersist()


def checkpointed(df: DataFrame, eager: bool = True) -> DataFrame:
    """The rows from the shared checkpoint folder, without their lineage.

    The folder is that of ``spark.checkpoint.dir`` or one set on the context before.
    """
    sc = df.sparkSession.sparkContext
    if not sc._jsc.sc().getCheckpointDir().isDefined():
        where = df.sparkSession.conf.get("spark.checkpoint.dir", None)
        if not where:
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        sc.setCheckpointDir(where)
    return df.checkpoint(eager)
