"""Stateful jobs behind the router, which must equal the same jobs without it."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from skewroute.functions.keys import key_of
from skewroute.operators import baselines, routed
from skewroute.operators.router import RouterParams, SkewRouter, learn_sample
from skewroute.operators.scheduling import schedule_sql
from skewroute.plans.balance import FIXED, Config, _source_sql, _split, evaluate, evaluate_sql, learned_models
from skewroute.sources import grid
from skewroute.sources.io import table
from skewroute.sources.keysets import KEYSETS

QUERIES: dict = {}


def _router(df, k=4, theta=0.01, mu=10.0, mode="exact"):
    return SkewRouter(RouterParams(k, theta, mu=mu), FIXED).fit(df.select("key"), mode)


def routed_part_revenue(s, d):
    df = table(s, d, "lineitem").select("l_partkey", (F.col("l_extendedprice") * (1 - F.col("l_discount"))).cast("decimal(18,4)").alias("r"), key_of("l_partkey").alias("key"))
    out = routed.group_agg(df, _router(df), ["l_partkey"], [F.sum("r").alias("r"), F.count(F.lit(1)).alias("n")])
    return out.select("l_partkey", F.col("r").cast("double").alias("revenue"), "n")


QUERIES["routed_part_revenue"] = (routed_part_revenue, "SELECT l_partkey, CAST(sum(CAST(l_extendedprice * (1 - l_discount) AS DECIMAL(18, 4))) AS DOUBLE) AS revenue, count(*) AS n FROM lineitem GROUP BY l_partkey")


def _words(docs):
    return docs.select(F.explode(F.split(F.lower("text"), r"\s+")).alias("word")).where("word <> ''")


def routed_wordcount(s, d):
    """Words are counted first, so that a word is one row, and learning and routing look at words, not occurrences."""
    docs = table(s, d, "documents")
    counted = lambda x: _words(x).groupBy("word").agg(F.count(F.lit(1)).alias("n")).select("word", "n", key_of("word", how="md5_60").alias("key"))
    model = _router(counted(learn_sample(docs, 0.1)), mode="parallel")
    return routed.group_agg(counted(docs), model, ["word"], [F.sum("n").alias("n")]).select("word", "n")


QUERIES["routed_wordcount"] = (routed_wordcount, r"SELECT word, count(*) AS n FROM (SELECT unnest(string_split_regex(lower(text), '\s+')) AS word FROM documents) WHERE word <> '' GROUP BY word")

GAP = 6 * 3600


def _sessions(pdf: pd.DataFrame) -> pd.DataFrame:
    t = pdf.sort_values(["ts", "event_id"])
    new = t["ts"].diff().dt.total_seconds().fillna(GAP + 1) > GAP
    g = t.assign(session=new.cumsum()).groupby("session").agg(events=("event_id", "size"), total=("value", "sum")).reset_index()
    return pd.DataFrame({"user_id": pdf["user_id"].iloc[0], "session": g["session"].astype("int64"), "events": g["events"].astype("int64"), "total": g["total"].round(6)})


def routed_sessions(s, d):
    df = table(s, d, "events").select("event_id", "user_id", "ts", "value", key_of("user_id").alias("key"))
    return routed.group_apply(df, _router(df), ["user_id"], _sessions, "user_id long, session long, events long, total double")


SESSIONS_SQL = f"""SELECT user_id, session, count(*) AS events, round(sum(value), 6) AS total FROM (
  SELECT *, CAST(sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS BIGINT) AS session FROM (
    SELECT *, CASE WHEN epoch(ts) - epoch(lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id)) <= {GAP} THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, session"""
QUERIES["routed_sessions"] = (routed_sessions, SESSIONS_SQL)


def routed_conversations(s, d):
    df = table(s, d, "conversations").select("conv_id", "turn", "role", "text", key_of("conv_id").alias("key"))
    talk = F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("turn", "role", "text"))), lambda x: F.concat_ws(": ", x["role"], x["text"])), "\n")
    return routed.group_agg(df, _router(df), ["conv_id"], [F.md5(talk).alias("digest"), F.count(F.lit(1)).alias("turns")]).select("conv_id", "digest", "turns")


QUERIES["routed_conversations"] = (routed_conversations, "SELECT conv_id, md5(string_agg(concat_ws(': ', role, text), chr(10) ORDER BY turn, role, text)) AS digest, count(*) AS turns FROM conversations GROUP BY conv_id")


def routed_window(s, d):
    df = table(s, d, "events").select("event_id", "user_id", "ts", "value", key_of("user_id").alias("key"))
    out = routed.window(_router(df), df, ["user_id"], [F.col("ts"), F.col("event_id")], {"n": lambda w: F.row_number().over(w), "running": lambda w: F.round(F.sum("value").over(w.rowsBetween(W.unboundedPreceding, W.currentRow)), 6)})
    return out.select("event_id", F.col("n").cast("long").alias("n"), "running")


QUERIES["routed_window"] = (routed_window, "SELECT event_id, row_number() OVER w AS n, round(sum(value) OVER (w ROWS UNBOUNDED PRECEDING), 6) AS running FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")


def _sides(s, d):
    left = table(s, d, "lineitem").select("l_orderkey", "l_linenumber", "l_quantity", key_of("l_partkey").alias("key"))
    return left, table(s, d, "part").select(key_of("p_partkey").alias("key"), "p_brand")


_JOIN = "SELECT p_brand, count(*) AS n, CAST(sum(l_quantity) AS BIGINT) AS q FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY p_brand"
_brand = lambda j: j.groupBy("p_brand").agg(F.count(F.lit(1)).alias("n"), F.sum("l_quantity").cast("long").alias("q"))


def routed_join(s, d):
    left, right = _sides(s, d)
    return _brand(routed.join(left, right, _router(left)))


def split_join(s, d):
    left, right = _sides(s, d)
    top = [r["key"] for r in left.groupBy("key").count().orderBy(F.desc("count"), "key").limit(10).collect()]
    return _brand(routed.split_join(left, right, top))


def salted_join(s, d):
    left, right = _sides(s, d)
    return _brand(routed.salted_join(left, right, 4, "l_orderkey"))


for _f in (routed_join, split_join, salted_join):
    QUERIES[_f.__name__] = (_f, _JOIN)


TRACE = [Config(k) for k in range(1, 11)]


def trace_physical(s, d):
    """Rows that really lie in each instance's partition, modulo and router, for every k of the trace's experiment."""
    frame = KEYSETS["grid"].frame(s, d)
    cut = _split(frame, 500)
    val = frame.where(F.col("pos") >= cut)
    out = None
    for c, m in zip(TRACE, learned_models(frame, TRACE, cut), strict=True):
        by_modulo = val.withColumn("instance", baselines.modulo(F.col("key"), c.k).cast("int")).repartitionById(c.k, F.col("instance"))
        for algo, placed in (("modulo", by_modulo), ("router", routed.place(val, m))):
            one = routed.physical_loads(placed).select(F.lit(algo).alias("algo"), F.lit(c.k).cast("long").alias("k"), F.col("instance").cast("long").alias("instance"), "load")
            out = one if out is None else out.unionByName(one)
    return out


QUERIES["trace_physical_vs_simulated"] = (
    trace_physical,
    f"""WITH RECURSIVE {_source_sql(KEYSETS['grid'], TRACE, 500)},{schedule_sql('items', 'spots')}
    SELECT 'modulo' AS algo, k, key % k AS instance, CAST(sum(f) AS BIGINT) AS load FROM val, cfg GROUP BY ALL
    UNION ALL SELECT 'router', v.k, coalesce(h.instance, b.instance), CAST(sum(v.f) AS BIGINT) FROM (SELECT key, f, c, k, {FIXED.sql("key").replace("% 1 AS", "% nb AS")} AS b FROM val, cfg) v
    LEFT JOIN spots h ON h.c = v.c AND h.kind = 0 AND h.id = v.key LEFT JOIN spots b ON b.c = v.c AND b.kind = 1 AND b.id = v.b GROUP BY ALL""",
)
QUERIES["trace_split_balance"] = (
    lambda s, d: evaluate(s, d, "grid", TRACE, ("router",), share=500).select("k", "lambda", "sigma"),
    evaluate_sql("grid", TRACE, ("router",), select='k, "lambda", sigma', share=500),
)
QUERIES["grid_cell_frequencies"] = (lambda s, d: grid.cells(table(s, d, "events")).groupBy("g", "r", "c").agg(F.count(F.lit(1)).alias("f")), f"SELECT g, r, c, count(*) AS f FROM ({grid.CELLS_SQL}) GROUP BY ALL")
for _w in grid.WINDOWS:
    QUERIES[f"grid_dwell_{_w}"] = ((lambda w: lambda s, d: grid.dwell(table(s, d, "events"), w))(_w), grid.dwell_sql(_w))
