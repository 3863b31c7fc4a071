"""Connected components of a graph given as a table of edges.

The edges are dealt to tasks, ``LOCAL`` to each, which solve what they have and
give a star for each component that they see. Where one task had all of them, that
is the result. Otherwise alternating large-star and small-star steps (each a join on
a per-node minimum) go on from the stars until nothing changes. The number of steps
grows with the logarithm of the number of nodes, not with the diameter. Each step's
edges are written to the shared folder and read again; no edges come to the driver,
only counts.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skewroute.llm.common import materialize, release

LOCAL = 1 << 19  # edges that one task solves


def stars(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(node, root): each node of the edges and the smallest node that it is connected to."""
    nodes, at = np.unique(np.concatenate([u, v]), return_inverse=True)
    a, b = at[: len(u)], at[len(u) :]
    label = np.arange(len(nodes))
    while len(a):
        x, y = label[a], label[b]
        apart = x != y
        a, b, x, y = a[apart], b[apart], x[apart], y[apart]
        np.minimum.at(label, np.maximum(x, y), np.minimum(x, y))  # a root below its smallest neighbour
        while (label[label] != label).any():
            label = label[label]
    return nodes, nodes[label]


def _solved(edges: DataFrame) -> DataFrame:
    """(node, root) by task."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [[np.asarray(c) for c in b.columns] for b in batches if b.num_rows]
        if held:
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in stars(*(np.concatenate(c) for c in zip(*held, strict=True)))], ["node", "root"])

    return edges.mapInArrow(run, "node bigint, root bigint")


def _to_minimum(edges: DataFrame) -> DataFrame:
    """(u, v) with v the smallest of u and its neighbours, for each neighbour of u."""
    low = edges.groupBy("u").agg(F.min("v").alias("m")).withColumn("m", F.least("u", "m"))
    return edges.join(low, "u")


def _state(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64("u", "v")), F.sum(F.xxhash64("v", "u").cast("decimal(38,0)"))).first())


def components(edges: DataFrame) -> DataFrame:
    """(node, root): each node of the edges (u, v) and the smallest node that it is connected to."""
    e = materialize(edges.select("u", "v").where("u <> v"), "graph")
    tasks = -(-e.count() // LOCAL)
    if tasks <= 1:
        return _solved(e.repartition(1))
    old, e = e, materialize(_solved(e.repartition(tasks)).where("node <> root").select(F.col("node").alias("u"), F.col("root").alias("v")).distinct(), "graph")
    release(old)
    before = None
    while (now := _state(e)) != before and now[0]:
        before = now
        both = e.union(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        large = _to_minimum(both).where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        large = large.where("u <> v").distinct()
        # Towards the smaller side: every smaller neighbour of u, and u itself, get u's smallest.
        small = _to_minimum(large.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")))
        pairs = small.select(F.explode(F.array("u", "v")).alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        old, e = e, materialize(pairs, "graph")
        release(old)
    return e.select(F.col("u").alias("node"), F.col("v").alias("root")).union(e.select(F.col("v").alias("node"), F.col("v").alias("root"))).groupBy("node").agg(F.min("root").alias("root"))
