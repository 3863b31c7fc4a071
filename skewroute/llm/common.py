"""Helpers shared by the operators: durable intermediate tables and column names."""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: White space of the word patterns: blank, tab, line feed, vertical tab, form feed, return.
WORD = r"[^\x20\x09-\x0D]+"

_made: list[tuple[SparkSession, str]] = []


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share (``spark.checkpoint.dir``).

    Where the session names none (single-machine tests), a temporary folder is
    used; in ``local`` mode driver and executors are one process.
    """
    where = spark.conf.get("spark.checkpoint.dir", None)
    if not where:
        if not spark.sparkContext.master.startswith("local["):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        where = tempfile.gettempdir() + "/skewroute-shared"
    return where.rstrip("/")


def fresh_path(spark: SparkSession, name: str) -> str:
    """A path under the shared folder that nothing else uses; removed when the driver ends."""
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    _made.append((spark, path))
    return path


def drop_path(spark: SparkSession, path: str) -> None:
    """Remove a folder in whatever store it lies."""
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


@atexit.register
def _clean() -> None:
    for spark, path in _made:
        try:
            drop_path(spark, path)
        except Exception:  # the session has ended; the folder's owner cleans up
            return


def materialize(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` once to the shared folder and go on from the files.

    Cuts lineage so that a lost executor costs a re-read, not a re-computation.
    """
    path = fresh_path(df.sparkSession, name)
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._written_to = path
    return out


def release(*tables: DataFrame) -> None:
    """Remove tables that ``materialize`` wrote and that nothing reads any more."""
    for t in tables:
        drop_path(t.sparkSession, t._written_to)


#: Labels that a join may broadcast.
HOT_LABELS = 50_000


def join_labels(rows: DataFrame, labels: DataFrame, key: list[str], weight: str) -> DataFrame:
    """Rows with the labels (one row a key) of their key, where there are any.

    ``weight`` tells how many rows a key has: those with more than one in
    ``HOT_LABELS`` of all, hence at most so many keys, are broadcast, others shuffled.
    """
    bound = max(1, (labels.agg(F.sum(weight)).first()[0] or 0) // HOT_LABELS)
    hot = F.broadcast(labels.where(F.col(weight) > bound))
    return rows.join(hot, key).unionByName(rows.join(hot.select(*key), key, "left_anti").join(labels.where(F.col(weight) <= bound), key))


def fresh(df: DataFrame, *names: str) -> list[str]:
    """Column names that ``df`` does not have yet, made from ``names``."""
    taken = {c.lower() for c in df.columns}
    out = []
    for n in names:
        while n.lower() in taken:
            n = "_" + n
        taken.add(n.lower())
        out.append(n)
    return out


def word_count(text: Column) -> Column:
    """Words (runs without white space) of a text; 0 for null."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
