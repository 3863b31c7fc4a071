"""Mixing sources to target weights, in DataFrame functions only.

Every document has a size in words. Sources, in code point order with null
last, carry cyclic weights and share ``share`` times the total size; no source
may be asked for more than ``cap`` times its own size, and what is cut there
goes to the others by weight until none is above (a water level). A document
is then emitted floor(rate) times, and once more with a probability equal to
the rate's fraction, decided by a hash of its id and a seed.

Defined results: a null text has size 0; a null source is a source of its own;
a source of size 0 has target 0 and takes nothing; null ids are hashed like
the word "null"; rows that repeat an id share one decision; an empty table
gives an empty result. Columns of the input that are not named as arguments do
not matter, whatever their names.

Scale: one aggregation of (source, size) with map-side combining; only the
per-source totals (one row a source) go through an ordered window. The decision
per document is a projection. The totals are broadcast only when their counted
number is within ``BROADCAST_ROWS``; beyond it the join shuffles (source, size)
rows and adaptive execution splits a hot source.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from skewroute.llm.common import fresh, materialize, word_count

WEIGHTS = (3, 1, 2)
BROADCAST_ROWS = 10_000


def unit_hash(key: Column, seed: int) -> Column:
    """A number in [0, 1) that depends on the key and the seed alone (52 bits of an md5)."""
    digest = F.md5(F.concat(F.coalesce(key.cast("string"), F.lit("null")), F.lit(f":{seed}")))
    return F.conv(F.substring(digest, 1, 13), 16, 10).cast("double") / F.lit(float(16**13))


def source_targets(sizes: DataFrame, source: str, size: str, weights=WEIGHTS, share: float = 1.5, cap: float = 2.0) -> DataFrame:
    """(source, source_size, target) from rows that hold a source and a size."""
    per = sizes.groupBy(F.col(source).alias("source")).agg(F.sum(size).cast("long").alias("source_size"))
    by_name = W.orderBy(F.col("source").asc_nulls_last())
    per = per.withColumn("rank", F.row_number().over(by_name) - 1)
    per = per.withColumn("weight", F.element_at(F.array(*[F.lit(int(w)) for w in weights]), (F.col("rank") % len(weights) + 1).cast("int")))
    per = per.withColumn("limit", F.lit(float(cap)) * F.col("source_size"))
    filled = W.orderBy(F.col("limit") / F.col("weight"), "rank").rowsBetween(W.unboundedPreceding, W.currentRow)
    every = W.partitionBy()
    level = (
        (F.lit(float(share)) * F.sum("source_size").over(every) - (F.sum("limit").over(filled) - F.col("limit")))
        / (F.sum("weight").over(every) - F.sum("weight").over(filled) + F.col("weight"))
    )
    # The level rises while sources fill up and never after: its largest value is the water level.
    per = per.withColumn("level", level).withColumn("level", F.max("level").over(every))
    return per.select("source", "source_size", F.least("limit", F.col("weight") * F.col("level")).alias("target"))


def mix(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", weights=WEIGHTS, share: float = 1.5, cap: float = 2.0, seed: int = 0) -> DataFrame:
    """All columns of ``docs`` plus a struct ``mix`` of size, source_size, target and copies.

    (The struct gets another name when ``docs`` has one called ``mix``.)
    """
    size, key, out = fresh(docs, "mix_size", "mix_source", "mix")
    sizes = docs.select(F.col(source_col).alias(key), word_count(F.col(text_col)).alias(size))
    per = materialize(source_targets(sizes, key, size, weights, share, cap), "mix-sources")
    right = per.select(F.struct("source", "source_size", "target").alias(out))
    if per.count() <= BROADCAST_ROWS:
        right = F.broadcast(right)
    joined = docs.withColumn(size, word_count(F.col(text_col))).join(right, F.col(source_col).eqNullSafe(F.col(f"{out}.source")), "left")
    rate = F.when(F.col(f"{out}.source_size") > 0, F.col(f"{out}.target") / F.col(f"{out}.source_size")).otherwise(F.lit(0.0))
    whole = F.floor(rate)
    copies = whole + (unit_hash(F.col(id_col), seed) < rate - whole).cast("long")
    return joined.withColumn(
        out,
        F.struct(F.col(size).alias("size"), F.col(f"{out}.source_size").alias("source_size"), F.col(f"{out}.target").alias("target"), copies.cast("long").alias("copies")),
    ).drop(size)


def emit(docs: DataFrame, **options) -> DataFrame:
    """The mixed corpus: each row of ``docs`` as often as the mix takes it, same columns."""
    mixed = mix(docs, **options)
    (name,) = [c for c in mixed.columns if c not in docs.columns]
    (n,) = fresh(mixed, "mix_copy")
    repeated = mixed.withColumn(n, F.explode(F.sequence(F.lit(1).cast("long"), F.greatest(F.col(f"{name}.copies"), F.lit(1)))))
    return repeated.where(F.col(f"{name}.copies") > 0).select(*docs.columns)


def mix_table(docs: DataFrame, **options) -> DataFrame:
    """One row a document: doc_id, size, source_size, target, taken, copies."""
    rows = docs.select("doc_id", "text", "source")
    m = F.col("mix")
    return mix(rows, **options).select(
        "doc_id", m["size"].alias("size"), m["source_size"].alias("source_size"), m["target"].alias("target"), (m["size"] * m["copies"]).alias("taken"), m["copies"].alias("copies")
    )


MIX_SQL = r"""
WITH sized AS (
  SELECT doc_id, source, CAST(coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0) AS BIGINT) AS size FROM documents
), per AS (
  SELECT source, CAST(sum(size) AS BIGINT) AS source_size, row_number() OVER (ORDER BY source ASC NULLS LAST) - 1 AS rank FROM sized GROUP BY source
), w AS (
  SELECT *, CASE rank % 3 WHEN 0 THEN 3 WHEN 1 THEN 1 ELSE 2 END AS weight, CAST(2.0 AS DOUBLE) * source_size AS cap FROM per
), lv AS (
  SELECT *, (CAST(1.5 AS DOUBLE) * sum(source_size) OVER () - (sum(cap) OVER f - cap)) / CAST(sum(weight) OVER () - sum(weight) OVER f + weight AS DOUBLE) AS lvl
  FROM w WINDOW f AS (ORDER BY cap / weight, rank ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)
), t AS (
  SELECT source, source_size, least(cap, weight * max(lvl) OVER ()) AS target FROM lv
), r AS (
  SELECT doc_id, size, source_size, target, CASE WHEN source_size > 0 THEN target / source_size ELSE 0 END AS rate,
    CAST(('0x' || substr(md5(coalesce(CAST(doc_id AS VARCHAR), 'null') || ':0'), 1, 13)) AS BIGINT) / 4503599627370496.0::DOUBLE AS u
  FROM sized JOIN t ON sized.source IS NOT DISTINCT FROM t.source
)
SELECT doc_id, size, source_size, target, size * copies AS taken, copies FROM (
  SELECT *, CAST(floor(rate) AS BIGINT) + CASE WHEN u < rate - floor(rate) THEN 1 ELSE 0 END AS copies FROM r
)
"""
