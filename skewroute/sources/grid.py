"""Position readings as grid cells, and how long each player stays in each.

``events`` stand in for a sensor trace: user = player, value (capped at 160) and
props.k (0..99) = position. A reading gives one tuple for each of four grids.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

# Rows and columns of the four grids.
GRIDS = ((2, 1), (4, 2), (8, 4), (16, 8))
CAP, WIDTH = 160, 100

WINDOWS = {"hour": 3600, "6h": 6 * 3600, "day": 24 * 3600, "all": 0}


def cells(events: DataFrame) -> DataFrame:
    """(pos, user_id, ts, g, r, c, key), four rows a reading."""
    x, y = F.least(F.greatest(F.col("value"), F.lit(0.0)), F.lit(float(CAP))), F.get_json_object("props", "$.k").cast("long")
    row = lambda n: F.least(F.floor(x / CAP * n), F.lit(n - 1)).cast("long")
    col = lambda n: F.least(F.floor(y * n / WIDTH), F.lit(n - 1)).cast("long")
    four = F.array(*[F.struct(F.lit(g).cast("long").alias("g"), row(r).alias("r"), col(c).alias("c")) for g, (r, c) in enumerate(GRIDS)])
    rows = events.select(F.col("event_id").cast("long").alias("pos"), "user_id", "ts", F.explode(four).alias("cell"))
    return rows.select("pos", "user_id", "ts", "cell.g", "cell.r", "cell.c", ((F.col("cell.g") * 16 + F.col("cell.r")) * 8 + F.col("cell.c") + 1).alias("key"))


CELLS_SQL = f"""
SELECT pos, user_id, ts, g, r, c, (g * 16 + r) * 8 + c + 1 AS key FROM (
  SELECT CAST(event_id AS BIGINT) AS pos, user_id, ts, CAST(g AS BIGINT) AS g,
    CAST(least(floor(least(greatest(value, 0.0), {float(CAP)}) / {CAP} * rn), rn - 1) AS BIGINT) AS r,
    CAST(least(floor(CAST(json_extract_string(props, '$.k') AS BIGINT) * cn / {WIDTH}), cn - 1) AS BIGINT) AS c
  FROM events, (VALUES {", ".join(f"({g}, {r}, {c})" for g, (r, c) in enumerate(GRIDS))}) AS grids(g, rn, cn)
)"""


def dwell(events: DataFrame, window: str) -> DataFrame:
    """(user_id, g, r, c, window_start, seconds): time until the player's next reading, by cell.

    The next reading may lie in another cell, so the gap is taken per player
    before rows are grouped by cell.
    """
    order = W.partitionBy("user_id").orderBy("ts", "event_id")
    gap = (F.unix_micros(F.lead("ts").over(order).cast("timestamp")) - F.unix_micros(F.col("ts").cast("timestamp"))) / 1e6
    rows = cells(events.select("event_id", "user_id", "ts", "value", "props"))
    gaps = events.select(F.col("event_id").cast("long").alias("pos"), gap.alias("gap"))
    size = WINDOWS[window]
    start = F.floor(F.unix_seconds(F.col("ts").cast("timestamp")) / size) * size if size else F.lit(0)
    return rows.join(gaps, "pos").where("gap is not null").groupBy("user_id", "g", "r", "c", start.cast("long").alias("window_start")).agg(F.round(F.sum("gap"), 3).alias("seconds"))


def dwell_sql(window: str) -> str:
    size = WINDOWS[window]
    start = f"CAST(floor(epoch(ts) / {size}) AS BIGINT) * {size}" if size else "CAST(0 AS BIGINT)"
    return f"""
WITH gaps AS (SELECT CAST(event_id AS BIGINT) AS pos, (epoch_us(lead(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id)) - epoch_us(ts)) / 1e6 AS gap FROM events)
SELECT user_id, g, r, c, {start} AS window_start, round(sum(gap), 3) AS seconds
FROM ({CELLS_SQL}) JOIN gaps USING (pos) WHERE gap IS NOT NULL GROUP BY ALL"""
