"""Exact top-k inner products by a Voronoi join.

Vectors are quantised to whole numbers, so scores are exact. Vectors that are
equal become one with its k + 1 smallest ids: more can never be among the k
answers of a query, and a vector that a third of all rows share costs one entry.

1. About sqrt(n) distinct vectors (at most ``MAX_PIVOTS``), those with the
   smallest hashes, are pivots and span the cells.
2. Each distinct vector goes to its nearest pivot p at distance d. A cell is
   summed up by its size, its largest distance and the k + 1 smallest distances
   of different ids, each id counted at its nearest vector only.
3. For a query q and a vector x of cell p: q.x lies within |q| d of q.p (Cauchy-
   Schwarz). The summaries thus yield k + 1 different ids with scores that q
   surely reaches; the smallest of these is its threshold t (k + 1: one of them
   may be q's own). Only vectors with d >= (t - q.p) / |q| can matter to q.
4. Query cells are joined to at most ``MAX_GROUPS`` groups. The smallest such
   distance over a group's queries, per cell, is all that decides which data is
   sent there: the thresholds are one number for each group and cell, a table
   of bounded size.
5. A block is some cells, or a share of a large cell. A group's data is dealt by
   block, and each of its queries goes to those blocks alone that hold a cell
   with vectors beyond its own distance. They meet in one matrix product; the
   k + 1 best ids of each block are merged.

Defined results: vectors that are null or hold a null or non-finite component
take no part; shorter vectors, empty ones too, count as padded with zeros; rows
with a null id take no part; rows that share an id are one candidate and one
query, at the best score of their vectors; a query never meets rows of its own
id; with fewer than k others, all are returned. Whole numbers of any finite
double are exact (beyond 2^53 by unbounded integers); a score outside a long is
ranked by its value, up to 10^38, and reported as the long nearest to it.

Scale: data is shuffled once as distinct vectors and once as replicas. No task
holds more than a block of data and ``SLOT_QUERIES`` or so queries of a group.
"""

from __future__ import annotations

import sys
from collections.abc import Iterator
from decimal import Decimal

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from skewroute.llm.common import materialize

MAX_GROUPS = 64
BLOCK_ROWS = 16_384
MAX_PIVOTS = 4096
SLOT_QUERIES = 8192
_LARGEST = 10**38 - 1  # of a decimal(38, 0)


def quantise(df: DataFrame, id_col: str, vec_col: str, scale: int = 256) -> DataFrame:
    """(id, v): vectors of whole numbers, as doubles (any double from 2^52 on is whole), of the rows that take part."""
    x = F.col(vec_col)
    fine = F.forall(x, lambda c: c.isNotNull() & ~F.isnan(c.cast("double")) & (F.abs(c.cast("double")) < F.lit(float("inf"))))
    most = F.lit(sys.float_info.max)
    scaled = F.transform(x, lambda c: F.greatest(F.least(c.cast("double") * scale, most), -most))
    whole = F.transform(scaled, lambda c: F.when(F.abs(c) < 2.0**52, F.floor(c).cast("double")).otherwise(c))
    return df.where(F.col(id_col).isNotNull() & x.isNotNull() & fine).select(F.col(id_col).cast("long").alias("id"), whole.alias("v"))


def distinct_vectors(rows: DataFrame, keep: int) -> DataFrame:
    """(v, ids): each vector once, with its ``keep`` smallest ids in order."""
    key = [F.xxhash64("v"), F.col("v")]
    unique = rows.groupBy(*[k.alias(n) for k, n in zip(key, ("h", "v"), strict=True)], "id").agg(F.count(F.lit(1)).alias("n"))
    few = unique.withColumn("r", F.row_number().over(W.partitionBy("h", "v").orderBy("id"))).where(F.col("r") <= keep)
    return few.groupBy("h", "v").agg(F.sort_array(F.collect_list("id")).alias("ids")).select("v", "ids")


def _matrix(column: pa.Array, dim: int) -> np.ndarray:
    """Rows of a list column as one matrix, padded with zeros."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    out = np.zeros((len(column), dim))
    sizes = np.asarray(pa.compute.list_value_length(column))
    flat = np.asarray(column.flatten())
    rows = np.repeat(np.arange(len(column)), sizes)
    start = np.cumsum(sizes) - sizes
    out[rows, np.arange(len(flat)) - np.repeat(start, sizes)] = flat
    return out


def _scores(q: np.ndarray, x: np.ndarray) -> np.ndarray:
    """Exact products of whole numbers: by doubles where these cannot round, else by unbounded integers."""
    safe = (2.0**53 / max(1, q.shape[1])) ** 0.5  # two vectors within this have an exact product
    far_q, far_x = np.abs(q).max(1, initial=0) > safe, np.abs(x).max(1, initial=0) > safe
    with np.errstate(over="ignore", invalid="ignore"):
        s = q @ x.T
    if not (far_q.any() or far_x.any()):
        return s.astype(np.int64)
    s[far_q], s[:, far_x] = 0, 0
    out = s.astype(np.int64).astype(object)
    whole = lambda m: [[int(v) for v in row] for row in m]
    product = lambda a, b: [[sum(u * v for u, v in zip(i, j, strict=True)) for j in b] for i in a]
    if far_q.any():
        out[far_q] = np.array(product(whole(q[far_q]), whole(x)), dtype=object)
    if far_x.any():
        out[:, far_x] = np.array(product(whole(q), whole(x[far_x])), dtype=object)
    return out


def _decimals(s: np.ndarray) -> pa.Array:
    if s.dtype != object:
        return pa.array(s.astype(np.int64)).cast(pa.decimal128(38, 0))
    return pa.array([Decimal(max(-_LARGEST, min(_LARGEST, int(v)))) for v in s], pa.decimal128(38, 0))


def _nearest(x: np.ndarray, pivots: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Cell and distance of each vector; distances beyond a double's range are infinite, which keeps the vector everywhere."""
    with np.errstate(over="ignore", invalid="ignore"):
        d2 = np.nan_to_num((x * x).sum(1)[:, None] + (pivots * pivots).sum(1)[None] - 2 * x @ pivots.T, nan=np.inf)
        cell = d2.argmin(1)
        return cell, np.nan_to_num(np.sqrt(((x - pivots[cell]) ** 2).sum(1)), nan=np.inf, posinf=np.inf)


def group_cells(pivots: np.ndarray, counts: np.ndarray, per_group: int, max_groups: int = MAX_GROUPS) -> tuple[np.ndarray, int]:
    """Group of each query cell: seeds far apart, then each cell to a near group with room."""
    total = int(counts.sum())
    n = max(1, min(max_groups, -(-total // per_group), len(pivots)))

    def distance(i: int) -> np.ndarray:
        with np.errstate(over="ignore", invalid="ignore"):
            return np.nan_to_num(np.sqrt(((pivots - pivots[i]) ** 2).sum(1)), nan=np.inf)

    seeds = [int(counts.argmax())]
    dist = [distance(seeds[0])]
    while len(seeds) < n:
        seeds.append(int(np.min(dist, axis=0).argmax()))
        dist.append(distance(seeds[-1]))
    dist = np.array(dist)
    room = np.full(n, total / n)
    group = np.zeros(len(pivots), dtype=np.int64)
    for c in np.argsort(-counts, kind="stable"):
        near = np.argsort(dist[:, c], kind="stable")
        g = next((g for g in near if room[g] >= counts[c] / 2), int(room.argmax()))
        group[c] = g
        room[g] -= counts[c]
    return group, n


def blocks_of(counts: np.ndarray, block_rows: int) -> tuple[np.ndarray, np.ndarray, int]:
    """(first block, number of blocks) of each cell, and how many blocks there are: cells are joined or split to about that many rows."""
    first, shares = np.zeros(len(counts), np.int64), np.ones(len(counts), np.int64)
    block, used = 0, 0
    for c, n in enumerate(counts.tolist()):
        if used and used + n > block_rows:
            block, used = block + 1, 0
        first[c], shares[c] = block, max(1, -(-n // block_rows))
        if shares[c] > 1:
            block, used = block + int(shares[c]), 0
        else:
            used += n
    return first, shares, block + 1


def thresholds(q: np.ndarray, pivots: np.ndarray, near: list[np.ndarray], keep: int) -> np.ndarray:
    """For each query and cell, the distance from which on the cell's vectors may be among its best."""
    with np.errstate(all="ignore"):
        norm = np.sqrt((q * q).sum(1))
        at = q @ pivots.T
        sure = np.concatenate([at[:, [j]] - norm[:, None] * d[None] for j, d in enumerate(near) if len(d)], axis=1)
        slack = 1e-6 * (1 + np.abs(at).max(1) + norm * max((d.max() for d in near if len(d)), default=0.0))
        t = np.partition(sure, sure.shape[1] - keep, axis=1)[:, sure.shape[1] - keep] if sure.shape[1] >= keep else np.full(len(q), -np.inf)
        need = (t[:, None] - slack[:, None] - at) / norm[:, None]
    return np.where((norm[:, None] > 0) & np.isfinite(need), need, -np.inf)


def best_ids(s: np.ndarray, ids: np.ndarray, of: np.ndarray, keep: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(query, id, score) of the ``keep`` best different ids of each row of scores; entry i is an id of vector of[i]."""
    distinct = len(np.unique(ids)) == len(ids)
    who, which, score = [], [], []
    for i, row in enumerate(s):
        # Where no id repeats, the keep best vectors hold the keep best ids.
        near = np.flatnonzero(row >= np.partition(row, len(row) - keep)[len(row) - keep]) if distinct and len(row) > keep else np.arange(len(row))
        chosen = np.zeros(len(row), bool)
        chosen[near] = True
        mine = np.flatnonzero(chosen[of])
        value = row[of[mine]]
        order = mine[np.lexsort((ids[mine], -value))] if value.dtype != object else mine[sorted(range(len(mine)), key=lambda j: (-value[j], ids[mine[j]]))]
        if not distinct:
            _, first = np.unique(ids[order], return_index=True)
            order = order[np.sort(first)]
        order = order[:keep]
        who.append(np.full(len(order), i))
        which.append(ids[order])
        score.append(row[of[order]])
    return np.concatenate(who), np.concatenate(which), np.concatenate(score)


def voronoi_top_k(data: DataFrame, queries: DataFrame, k: int = 5, *, id_col: str = "vec_id", vec_col: str = "embedding", pivots: int | None = None, queries_per_group: int = 256, block_rows: int = BLOCK_ROWS) -> DataFrame:
    """(query_id, rank, id, score): the k best of ``data`` for each row of ``queries``; ``pivots``: about sqrt(n) if not given."""
    spark, keep = data.sparkSession, k + 1
    nothing = spark.createDataFrame([], "query_id long, rank int, vec_id long, score long")
    asked = quantise(queries, id_col, vec_col)
    distinct = materialize(distinct_vectors(quantise(data, id_col, vec_col), keep), "knn-vectors")
    dim, n_data = distinct.agg(F.max(F.size("v")), F.count(F.lit(1))).first()
    pivots = pivots or max(16, min(MAX_PIVOTS, int(n_data**0.5)))
    chosen = distinct.orderBy(F.xxhash64("v"), "v").limit(pivots).select("v").collect()
    if not chosen:
        return nothing
    at = np.zeros((len(chosen), dim))
    for i, r in enumerate(chosen):
        at[i, : len(r[0])] = r[0]

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for lo in range(0, b.num_rows, 1024):
                part = b.slice(lo, 1024)
                cell, dist = _nearest(_matrix(part.column(0), dim), at)
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(cell, pa.int32()), pa.array(dist)], ["v", "ids", "cell", "dist"])

    cells = materialize(distinct.mapInArrow(place, "v array<double>, ids array<bigint>, cell int, dist double"), "knn-cells")
    # The summaries: an id at its nearest vector, and of a cell at most keep ids.
    nearest = cells.select(F.explode("ids").alias("id"), "cell", "dist").groupBy("id").agg(F.min(F.struct("dist", "cell")).alias("x")).select("x.cell", "x.dist")
    closest = nearest.withColumn("r", F.row_number().over(W.partitionBy("cell").orderBy("dist"))).where(F.col("r") <= keep)
    near: list[list[float]] = [[] for _ in chosen]
    for c, d, _ in closest.collect():
        near[c].append(d)
    summary = [np.sort(np.array(x)) for x in near]
    sizes, widest = np.zeros(len(at), np.int64), np.full(len(at), -np.inf)
    for c, n, d in cells.groupBy("cell").agg(F.count(F.lit(1)), F.max("dist")).collect():
        sizes[c], widest[c] = n, d

    own = asked.groupBy(F.xxhash64("v").alias("h"), "v").agg(F.min("id").alias("qid")).select("v", F.array("qid").alias("ids"))
    placed = materialize(own.mapInArrow(place, "v array<double>, ids array<bigint>, cell int, dist double"), "knn-queries")
    counts = np.zeros(len(at), dtype=np.int64)
    for c, n in placed.groupBy("cell").count().collect():
        counts[c] = n
    if not counts.sum():
        return nothing
    group, n_groups = group_cells(at, counts, queries_per_group)
    shares = -(-int(counts.sum()) // (n_groups * SLOT_QUERIES))  # a group's queries are dealt to so many slots of a block
    first, parts, blocks = blocks_of(sizes, block_rows)

    def needs(b: pa.RecordBatch) -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray]]:
        for lo in range(0, b.num_rows, 128):
            part = b.slice(lo, 128)
            yield part, group[np.asarray(part.column(2))], thresholds(_matrix(part.column(0), dim), at, summary, keep)

    def judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        least = np.full((n_groups, len(at)), np.inf)
        for b in batches:
            for _, g, need in needs(b):
                np.minimum.at(least, g, need)
        yield pa.RecordBatch.from_arrays([pa.array(np.repeat(np.arange(n_groups), len(at))), pa.array(np.tile(np.arange(len(at)), n_groups)), pa.array(least.ravel())], ["g", "cell", "least"])

    least = np.full((n_groups, len(at)), np.inf)
    for g, c, x in placed.mapInArrow(judge, "g bigint, cell bigint, least double").groupBy("g", "cell").agg(F.min("least")).collect():
        least[g, c] = x

    def shuffled(ids: np.ndarray) -> np.ndarray:
        return (ids.astype(np.int64).view(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(33)).astype(np.int64)

    def replicate(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            cell, dist = np.asarray(b.column(2)), np.asarray(b.column(3))
            block = first[cell] + shuffled(np.asarray(pa.compute.list_element(b.column(1), 0))) % parts[cell]
            for g in range(n_groups):
                rows = np.flatnonzero(dist >= least[g, cell])
                for share in range(shares if len(rows) else 0):
                    take = pa.array(rows)
                    yield pa.RecordBatch.from_arrays([pa.array((g * shares + share) * blocks + block[rows]), b.column(0).take(take), b.column(1).take(take)], ["slot", "v", "ids"])

    def route(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for part, g, need in needs(b):
                ids = np.asarray(pa.compute.list_element(part.column(1), 0))
                wanted = np.zeros((len(ids), blocks + 1), np.int64)
                row, cell = np.nonzero(need <= widest[None])
                np.add.at(wanted, (row, first[cell]), 1)
                np.add.at(wanted, (row, first[cell] + parts[cell]), -1)
                row, block = np.nonzero(np.cumsum(wanted, axis=1)[:, :-1] > 0)
                slot = (g[row] * shares + shuffled(ids[row]) % shares) * blocks + block
                yield pa.RecordBatch.from_arrays([pa.array(slot), part.column(0).take(pa.array(row)), pa.array(ids[row])], ["slot", "v", "qid"])

    sent = cells.mapInArrow(replicate, "slot bigint, v array<double>, ids array<bigint>")
    met = placed.mapInArrow(route, "slot bigint, v array<double>, qid bigint")

    def solve(left: pa.Table, right: pa.Table) -> pa.Table:
        out = [[], [], []]
        if left.num_rows and right.num_rows:
            lists = right.column("ids").combine_chunks()
            x = _matrix(right.column("v"), dim)
            of = np.repeat(np.arange(len(x)), np.asarray(pa.compute.list_value_length(lists)))
            flat, qids = np.asarray(lists.flatten()), np.asarray(left.column("qid"))
            for lo in range(0, left.num_rows, 256):
                who, which, score = best_ids(_scores(_matrix(left.column("v").slice(lo, 256), dim), x), flat, of, keep)
                for held, v in zip(out, (pa.array(qids[lo + who]), pa.array(which), _decimals(score)), strict=True):
                    held.append(v)
        types = (pa.int64(), pa.int64(), pa.decimal128(38, 0))
        return pa.table([pa.chunked_array(v, t) for v, t in zip(out, types, strict=True)], ["qid", "id", "score"])

    found = met.groupBy("slot").cogroup(sent.groupBy("slot")).applyInArrow(solve, "qid bigint, id bigint, score decimal(38,0)")
    found = found.groupBy("qid", "id").agg(F.max("score").alias("score"))
    by_score = [F.col("score").desc(), F.col("id")]
    top = found.withColumn("r", F.row_number().over(W.partitionBy("qid").orderBy(*by_score))).where(F.col("r") <= keep).select("qid", "id", "score")
    # From distinct query vectors back to the rows that hold them.
    named = asked.groupBy(F.xxhash64("v").alias("h"), "v", "id").agg(F.count(F.lit(1)).alias("n"))
    key = placed.select(F.xxhash64("v").alias("h"), "v", F.col("ids")[0].alias("qid"))
    asking = named.join(key, ["h", "v"]).select(F.col("id").alias("query_id"), "qid")
    pairs = asking.join(top, "qid").where(F.col("id") != F.col("query_id")).groupBy("query_id", "id").agg(F.max("score").alias("score"))
    rank = F.row_number().over(W.partitionBy("query_id").orderBy(*by_score))
    edge = lambda v: F.lit(Decimal(v)).cast("decimal(38,0)")
    score = F.greatest(F.least(F.col("score"), edge(2**63 - 1)), edge(-(2**63))).cast("long")
    return pairs.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", F.col("id").alias("vec_id"), score.alias("score"))


KNN_SQL = """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(256 * CAST(x AS DOUBLE)) AS BIGINT)) AS q FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
), s AS (
  SELECT a.vec_id AS query_id, b.vec_id, CAST(coalesce(list_sum(list_transform(list_zip(a.q, b.q), lambda p: p[1] * p[2])), 0) AS BIGINT) AS score
  FROM v a, v b WHERE a.vec_id % 50 = 0 AND a.vec_id <> b.vec_id
), r AS (
  SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s
)
SELECT query_id, CAST(rank AS INTEGER) AS rank, vec_id, score FROM r WHERE rank <= 5
"""
