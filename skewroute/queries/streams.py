"""Streams that replay a table; what they give at the end equals the batch result."""

from __future__ import annotations

import tempfile
import uuid
from dataclasses import replace
from functools import partial

from pyspark.sql import functions as F

from skewroute.functions.keys import key_of
from skewroute.operators.router import RouterParams, SkewRouter
from skewroute.operators.scheduling import schedule_sql
from skewroute.plans.balance import FIXED, Config, _source_sql, learned_models
from skewroute.sources import io
from skewroute.sources.io import table
from skewroute.sources.keysets import KEYSETS
from skewroute.streaming import online, windows

QUERIES: dict = {}


def _folder(s):
    where = s.conf.get("spark.checkpoint.dir", None)
    if not where:
        if not s.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        where = f"file://{tempfile.gettempdir()}/skewroute-streams"  # one machine: driver and executors are one process
    return f"{where.rstrip('/')}/s{uuid.uuid4().hex}"


def _drained(s, stream, mode, out):
    """The rows of a finished query, from a parquet sink or (for other modes) a batch sink."""
    path = _folder(s)
    if mode == "append":
        io.stream_write(stream, f"{path}/c", "parquet", path=f"{path}/o").awaitTermination()
        return s.read.schema(stream.schema).parquet(f"{path}/o")

    def keep(rows, batch):
        rows.withColumn("batch", F.lit(batch)).write.mode("overwrite").parquet(f"{path}/o/b={batch}")

    io.stream_write(stream, f"{path}/c", mode=mode, for_each=keep).awaitTermination()
    return s.read.parquet(f"{path}/o").drop("b")


def stream_windows(s, d):
    ev = table(s, d, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "event_type")
    stream = io.replay(s, ev, "event_id", 4, _folder(s))
    got = _drained(s, windows.windowed(stream, "ts", ["event_type"], "1 day", late="2 days"), "update", None)
    return got.groupBy(F.unix_seconds("window.start").alias("start"), "event_type").agg(F.max("n").alias("n"))


QUERIES["stream_windows"] = (stream_windows, "SELECT CAST(floor(epoch(ts) / 86400) * 86400 AS BIGINT) AS start, event_type, count(*) AS n FROM events GROUP BY ALL")


def stream_routed(s, d):
    """A stream routed by a model that was built before."""
    frame = KEYSETS["grid"].frame(s, d)
    (m,) = learned_models(frame, [Config(4)], frame.agg(F.max("pos")).first()[0] + 1)
    stream = io.replay(s, frame, "pos", 3, _folder(s))
    return _drained(s, m.transform(stream), "append", None).groupBy("instance").agg(F.count(F.lit(1)).alias("load"))


QUERIES["stream_routed"] = (
    stream_routed,
    f"""WITH RECURSIVE {_source_sql(KEYSETS['grid'], [Config(4)], 1000)},{schedule_sql('items', 'spots')}
    SELECT coalesce(h.instance, b.instance) AS instance, count(*) AS load FROM src LEFT JOIN spots h ON h.kind = 0 AND h.id = src.key
    LEFT JOIN spots b ON b.kind = 1 AND b.id = {FIXED.with_buckets(8).sql('src.key')} GROUP BY 1""",
)


ONLINE = Config(4, 0.01, 10)


def stream_online(s, d, policy="train_only"):
    """Learn on the first 60 % of a stream, route the rest (or, "buffer", all of it).

    The summary has room for every user, so that its counts are exact and SQL can follow.
    """
    ev = table(s, d, "events").select("event_id", key_of("user_id").alias("key"))
    m = ev.count() * 6 // 10
    path = _folder(s)
    params = RouterParams(ONLINE.k, ONLINE.theta, epsilon=0.00005, mu=ONLINE.mu)
    r = online.OnlineRouter(params, m, "event_id", lambda rows, b: rows.write.mode("overwrite").parquet(f"{path}/o/b={b}"), policy, folder=f"{path}/m")
    r.router = SkewRouter(params, FIXED)
    r.attach(io.replay(s, ev, "event_id", 5, path), f"{path}/c").awaitTermination()
    return s.read.parquet(f"{path}/o").select("event_id", "key", "instance")


_USERS = "SELECT row_number() OVER (ORDER BY event_id) - 1 AS pos, CAST(user_id AS BIGINT) + 1 AS key, event_id FROM events"


def _online_sql(where):
    source = _source_sql(replace(KEYSETS["user"], sql=_USERS), [ONLINE]).replace("(800 * (max(pos) + 1) + 999) // 1000", "count(*) * 6 // 10")
    return f"""WITH RECURSIVE {source},{schedule_sql('items', 'spots')}
    SELECT src.event_id, src.key, coalesce(h.instance, b.instance) AS instance FROM src LEFT JOIN spots h ON h.kind = 0 AND h.id = src.key
    LEFT JOIN spots b ON b.kind = 1 AND b.id = {FIXED.with_buckets(ONLINE.buckets).sql('src.key')} {where}"""


QUERIES["stream_online_rest"] = (stream_online, _online_sql("WHERE pos >= (SELECT cut FROM edge)"))
QUERIES["stream_online_all"] = (partial(stream_online, policy="buffer"), _online_sql(""))


def stream_dedup(s, d):
    ev = table(s, d, "events").select(F.col("ts").cast("timestamp").alias("ts"), "user_id", F.to_date("ts").alias("day")).withColumn("id", F.monotonically_increasing_id())
    stream = io.replay(s, ev, "id", 3, _folder(s))
    return _drained(s, windows.deduplicated(stream, ["user_id", "day"], "ts", "90 days"), "append", None).select("user_id", "day")


QUERIES["stream_dedup"] = (stream_dedup, "SELECT DISTINCT user_id, CAST(ts AS DATE) AS day FROM events")


def stream_static_join(s, d):
    """A stream joined with the routing table, kept as a table."""
    frame = KEYSETS["lang"].frame(s, d)
    (m,) = learned_models(frame, [Config(2)], frame.agg(F.max("pos")).first()[0] + 1)
    heavy = s.createDataFrame(sorted(m.heavy.items()), "key long, instance long")
    stream = io.replay(s, frame, "pos", 2, _folder(s))
    return _drained(s, stream.join(F.broadcast(heavy), "key"), "append", None).groupBy("key").agg(F.count(F.lit(1)).alias("n"))


QUERIES["stream_static_join"] = (stream_static_join, f"SELECT key, count(*) AS n FROM ({KEYSETS['lang'].sql}) GROUP BY key HAVING count(*) >= 0.1 * (SELECT count(*) FROM documents)")


def _state_store(s):
    s.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")


def stream_stateful(s, d):
    """Counts of keys held by the instance that the model names."""
    _state_store(s)
    ev = table(s, d, "events").select("event_id", key_of("user_id").alias("key"))
    (m,) = learned_models(ev.withColumnRenamed("event_id", "pos"), [Config(4, 0.01, 10)], 10**12, FIXED)
    stream = io.replay(s, ev, "event_id", 3, _folder(s))
    got = _drained(s, windows.stateful(stream, m, windows.CountByKey(), "slot long, key long, n long"), "update", None)
    return got.groupBy("key").agg(F.max("n").alias("n"))


QUERIES["stream_stateful_counts"] = (stream_stateful, "SELECT CAST(user_id AS BIGINT) + 1 AS key, count(*) AS n FROM events GROUP BY 1")


def stream_dwell(s, d):
    _state_store(s)
    ev = table(s, d, "events").select(F.col("user_id").cast("long").alias("user_id"), F.col("event_id").cast("long").alias("pos"), F.unix_micros(F.col("ts").cast("timestamp")).alias("micros"))
    stream = io.replay(s, ev, "micros", 3, _folder(s))
    got = _drained(s, windows.dwell(stream), "append", None)
    return got.groupBy("user_id").agg(F.round(F.sum("gap"), 3).alias("seconds"), F.count(F.lit(1)).alias("n"))


QUERIES["stream_dwell"] = (stream_dwell, "SELECT user_id, round((epoch_us(max(ts)) - epoch_us(min(ts))) / 1e6, 3) AS seconds, count(*) - 1 AS n FROM events GROUP BY user_id HAVING count(*) > 1")


def stream_monitor(s, d):
    """Imbalance, deviation and alarm of the instances by day, from a routed stream."""
    ev = table(s, d, "events").select(F.col("event_id").cast("long").alias("pos"), F.col("ts").cast("timestamp").alias("ts"), key_of("user_id").alias("key"))
    (m,) = learned_models(ev.select("pos", "key"), [Config(3)], 10**12, FIXED)
    stream = m.transform(io.replay(s, ev, "pos", 3, _folder(s)))
    got = _drained(s, windows.monitor(stream, "ts", 3, "1 day", late="2 days"), "update", None)
    last = got.groupBy(F.unix_seconds("window.start").alias("start"), "instance").agg(F.max("n").alias("n"))
    return windows.balance_of(last, 3, 20.0)


QUERIES["stream_monitor"] = (
    stream_monitor,
    f"""WITH RECURSIVE {_source_sql(KEYSETS['user'], [Config(3)], 1000)},{schedule_sql('items', 'spots')},
    n AS (
      SELECT CAST(floor(epoch(ts) / 86400) * 86400 AS BIGINT) AS start, coalesce(h.instance, b.instance) AS instance, count(*)::DOUBLE AS load FROM (SELECT ts, CAST(user_id AS BIGINT) + 1 AS key FROM events) e
      LEFT JOIN spots h ON h.kind = 0 AND h.id = e.key LEFT JOIN spots b ON b.kind = 1 AND b.id = {FIXED.with_buckets(6).sql('e.key')} GROUP BY ALL
    )
    SELECT *, "lambda" > 20 AS alarm FROM (
      SELECT start, round(100 * (max(load) * 3 / sum(load) - 1), 6) AS "lambda", round(sqrt(greatest(3 * sum(load * load) - sum(load) * sum(load), 0)) / 3, 6) AS sigma FROM n GROUP BY start)""",
)


def stream_sessions(s, d):
    ev = table(s, d, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id")
    stream = io.replay(s, ev, "event_id", 3, _folder(s))
    got = _drained(s, windows.sessions(stream, "ts", ["user_id"], "6 hours", late="90 days").select(F.unix_micros("session_window.start").alias("start"), "user_id", "n"), "complete", None)
    last = got.groupBy("start", "user_id").agg(F.max_by("n", "batch").alias("n"), F.max("batch").alias("batch"))
    top = last.agg(F.max("batch")).first()[0]
    return last.where(F.col("batch") == F.lit(top)).select("start", "user_id", "n")


QUERIES["stream_sessions"] = (
    stream_sessions,
    """SELECT epoch_us(min(ts)) AS start, user_id, count(*) AS n FROM (
      SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS g FROM (
        SELECT *, CASE WHEN epoch_us(ts) - epoch_us(lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id)) < 21600000000 THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, g""",
)


def stream_join(s, d):
    """Clicks and purchases of a user within six hours, both sides streams."""
    ev = table(s, d, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type")
    a = io.replay(s, ev.where("event_type = 'click'"), "event_id", 2, _folder(s)).withWatermark("ts", "60 days").select(F.col("event_id").alias("a"), F.col("ts").alias("ta"), F.col("user_id").alias("ua"))
    b = io.replay(s, ev.where("event_type = 'purchase'"), "event_id", 2, _folder(s)).withWatermark("ts", "60 days").select(F.col("event_id").alias("b"), F.col("ts").alias("tb"), F.col("user_id").alias("ub"))
    return _drained(s, a.join(b, F.expr("ua = ub AND tb > ta AND tb <= ta + INTERVAL 6 HOURS")).select("a", "b"), "append", None)


QUERIES["stream_stream_join"] = (stream_join, "SELECT x.event_id AS a, y.event_id AS b FROM events x JOIN events y ON x.user_id = y.user_id AND y.ts > x.ts AND y.ts <= x.ts + INTERVAL 6 HOUR WHERE x.event_type = 'click' AND y.event_type = 'purchase'")
