"""Key streams, heavy keys, hashing, buckets and the balance of every key of the tables."""

from __future__ import annotations

from pyspark.sql import functions as F

from skewroute.functions import metrics
from skewroute.functions.hashing import draw_universal
from skewroute.functions.keys import key_of, md5_sql
from skewroute.operators import baselines
from skewroute.operators.heavy import exact_heavy
from skewroute.operators.router import learn_prefix
from skewroute.operators.scheduling import schedule_sql
from skewroute.plans.balance import FIXED, Config, evaluate, evaluate_sql
from skewroute.sources.io import table
from skewroute.sources.keysets import KEYSETS

QUERIES: dict = {}

#: Keys whose validation part is small enough for the full-information schedule in SQL.
SMALL = ("suppkey", "custkey", "user", "event_type", "grid", "lang", "hosts", "flagstatus", "label", "brands", "composite")
SKEWED = ("words", "lines", "chars", "conv_words", "names", "partkey", "orderkey", "price")
KS = (1, 2, 3, 4, 5, 6, 8, 10)


def _add(name, fn, sql):
    QUERIES[name] = (fn, sql)


def _frequencies(t):
    ks = KEYSETS[t]
    return lambda s, d: ks.frame(s, d).groupBy("key").agg(F.count(F.lit(1)).alias("f")), f"SELECT key, count(*) AS f FROM ({ks.sql}) GROUP BY key"


for _t in ("lang", "grid", "words", "user", "hosts", "partkey", "flagstatus", "zipf1", "zipf2", "zipf3", "uniform", "composite", "price"):
    _add(f"key_frequencies_{_t}", *_frequencies(_t))


def _heavy(t, theta):
    ks = KEYSETS[t]

    def run(s, d):
        hist = ks.frame(s, d).groupBy("key").agg(F.count(F.lit(1)).alias("f"))
        m = hist.agg(F.sum("f")).first()[0] or 0
        return exact_heavy(hist, theta, m).select("key", "f", (F.col("f") / F.lit(m)).alias("p"))

    return run, f"SELECT key, f, f / m AS p FROM (SELECT key, count(*) AS f FROM ({ks.sql}) GROUP BY key), (SELECT count(*) AS m FROM ({ks.sql})) WHERE f >= {theta!r}::DOUBLE * m"


for _t, _theta in (("words", 0.01), ("lang", 0.1), ("grid", 0.1), ("zipf2", 0.1), ("hosts", 0.05)):
    _add(f"heavy_exact_{_t}", *_heavy(_t, _theta))

for _t in SMALL:
    _c = [Config(k) for k in KS]
    _add(f"balance_{_t}", lambda s, d, t=_t, c=_c: evaluate(s, d, t, c).select("algo", "k", "lambda", "sigma"), evaluate_sql(_t, _c))
for _t in SKEWED:
    _c = [Config(k, 0.01, 10) for k in (2, 4, 5, 10)]
    _a = ("modulo", "router", "single", "universal")
    _add(f"balance_{_t}", lambda s, d, t=_t, c=_c, a=_a: evaluate(s, d, t, c, a).select("algo", "k", "lambda", "sigma"), evaluate_sql(_t, _c, _a))
for _t in ("uniform", "normal", "zipf_half"):
    _c = [Config(k, 0.1, 2) for k in (2, 4, 5, 10)]
    _a = ("modulo", "router", "single", "universal")
    _add(f"{_t}_balance", lambda s, d, t=_t, c=_c, a=_a: evaluate(s, d, t, c, a).select("algo", "k", "lambda", "sigma"), evaluate_sql(_t, _c, _a))


# Full information on the key sets with many keys: exact loads from the different frequencies (tested against the schedule itself).
for _t in (*SKEWED, "uniform", "normal", "zipf_half"):
    _c = [Config(k, 0.01, 10) for k in (2, 4, 5, 10)]
    _add(f"full_information_{_t}", lambda s, d, t=_t, c=_c: evaluate(s, d, t, c, ("full_information", "router")).select("algo", "k", "lambda", "sigma"), None)


def universal_hash_values(s, d):
    k = table(s, d, "lineitem").select(key_of("l_partkey").alias("key")).distinct()
    return k.select("key", FIXED.with_buckets(20).column(F.col("key")).alias("bucket"))


_add("universal_hash_values", universal_hash_values, f"SELECT DISTINCT CAST(l_partkey AS BIGINT) + 1 AS key, {FIXED.with_buckets(20).sql('CAST(l_partkey AS BIGINT) + 1')} AS bucket FROM lineitem")

_WIDE = draw_universal(7, 50, wide=True)
_add(
    "universal_hash_wide",
    lambda s, d: KEYSETS["words"].frame(s, d).select("key").distinct().select("key", _WIDE.column(F.col("key")).alias("bucket")),
    f"SELECT key, CAST(((key::HUGEINT % {_WIDE.p}) * {_WIDE.a}::HUGEINT % {_WIDE.p} + {_WIDE.b}) % {_WIDE.p} % 50 AS BIGINT) AS bucket FROM (SELECT DISTINCT key FROM ({KEYSETS['words'].sql}))",
)
_add(
    "collision_rate",
    lambda s, d: metrics.collision_rate(KEYSETS["partkey"].frame(s, d).select("key"), FIXED.with_buckets(100).column(F.col("key"))).select(F.round("rate", 9).alias("rate"), (F.col("rate") <= 2 / 100).alias("within_bound")),
    f"""SELECT round(sum(n * (n - 1)) / (sum(n) * (sum(n) - 1)), 9) AS rate, TRUE AS within_bound FROM (
      SELECT {FIXED.with_buckets(100).sql('key')} AS b, count(*) AS n FROM (SELECT DISTINCT key FROM ({KEYSETS['partkey'].sql})) GROUP BY 1)""",
)
_add(
    "fn_md5_key",
    lambda s, d: table(s, d, "part").select("p_partkey", key_of("p_name", how="md5_60").alias("key"), key_of("p_brand", "p_size", how="md5_60").alias("key2")),
    f"SELECT p_partkey, {md5_sql('p_name')} AS key, {md5_sql('p_brand || chr(31) || CAST(p_size AS VARCHAR)')} AS key2 FROM part",
)
_add(
    "hash_mod_loads",
    lambda s, d: KEYSETS["grid"].frame(s, d).groupBy(baselines.hash_mod(F.col("key"), 5).alias("instance")).agg(F.count(F.lit(1)).alias("load")),
    f"SELECT CAST(('0x' || substr(md5(CAST(key AS VARCHAR)), 1, 15)) AS BIGINT) % 5 AS instance, count(*) AS load FROM ({KEYSETS['grid'].sql}) GROUP BY 1",
)
_add(
    "round_robin_loads",
    lambda s, d: baselines.round_robin(KEYSETS["lang"].frame(s, d), 4, "pos").groupBy("instance").agg(F.count(F.lit(1)).alias("load")),
    f"SELECT instance, count(*) AS load FROM (SELECT (row_number() OVER (ORDER BY pos) - 1) % 4 AS instance FROM ({KEYSETS['lang'].sql})) GROUP BY 1",
)
_add("random_loads", lambda s, d: KEYSETS["lang"].frame(s, d).withColumn("instance", baselines.random(4, 1)).groupBy("instance").agg(F.count(F.lit(1)).alias("load")), None)
_add("spark_default_loads", lambda s, d: KEYSETS["grid"].frame(s, d).groupBy(baselines.spark_default(F.col("key"), 5).alias("instance")).agg(F.count(F.lit(1)).alias("load")), None)


def stream_statistics(s, d):
    hist = KEYSETS["grid"].frame(s, d).groupBy("key").agg(F.count(F.lit(1)).alias("f"))
    return hist.agg(F.count(F.lit(1)).alias("f0"), F.sum("f").alias("f1"), F.sum(F.col("f") * F.col("f")).alias("f2"), F.max("f").alias("top"))


_add("stream_statistics", stream_statistics, f"SELECT count(*) AS f0, CAST(sum(f) AS BIGINT) AS f1, CAST(sum(f * f) AS BIGINT) AS f2, max(f) AS top FROM (SELECT count(*) AS f FROM ({KEYSETS['grid'].sql}) GROUP BY key)")
_add("stream_distinct_estimate", lambda s, d: KEYSETS["words"].frame(s, d).agg((F.abs(F.approx_count_distinct("key", 0.02) / F.count_distinct("key") - 1) < 0.1).alias("close")), "SELECT TRUE AS close")


def explicit_map_loads(s, d):
    frame = KEYSETS["grid"].frame(s, d)
    learn, val = learn_prefix(frame, "pos")
    return baselines.explicit_map(learn, val, 4).groupBy("instance").agg(F.count(F.lit(1)).alias("load"))


_g = KEYSETS["grid"].sql
_add(
    "explicit_map_loads",
    explicit_map_loads,
    f"""WITH RECURSIVE src AS (SELECT * FROM ({_g})), edge AS (SELECT max(pos) + 1 AS n FROM src),
    items AS (SELECT 0 AS c, 4 AS k, 0 AS kind, key AS id, count(*) AS load FROM src, edge WHERE pos * 1000 < 800 * n GROUP BY key),{schedule_sql("items", "spots")}
    SELECT coalesce(instance, key % 4) AS instance, count(*) AS load FROM (SELECT key FROM src, edge WHERE pos * 1000 >= 800 * n) v LEFT JOIN spots ON spots.rn > 0 AND spots.id = v.key GROUP BY 1""",
)
