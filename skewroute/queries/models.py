"""Learning, building and theory: what models hold, and the bounds that go with them."""

from __future__ import annotations

from pyspark.sql import functions as F

from skewroute.functions import metrics, stats, theory, udfs
from skewroute.functions.hashing import draw_universal
from skewroute.operators import baselines, routed
from skewroute.operators.heavy import count_min, count_min_read, learn, native_topk
from skewroute.operators.router import RouterParams, SkewRouter, learn_prefix
from skewroute.operators.scheduling import schedule_sql
from skewroute.plans import instrument
from skewroute.plans.balance import FIXED, KEYSETS, Config, _source_sql, _split, evaluate, evaluate_sql, learned_models

QUERIES: dict = {}
GRID4 = [Config(4)]


def _model(s, d, keyset, config):
    frame = KEYSETS[keyset].frame(s, d)
    return learned_models(frame, [config], _split(frame))[0]


def schedule_table(s, d):
    return s.createDataFrame([(r["kind"], r["id"], r["load"], r["instance"]) for r in _model(s, d, "grid", GRID4[0]).table], "kind string, id long, load long, instance long")


QUERIES["schedule_table"] = (
    schedule_table,
    f"WITH RECURSIVE {_source_sql(KEYSETS['grid'], GRID4)},{schedule_sql('items', 'spots')} SELECT CASE kind WHEN 0 THEN 'heavy' ELSE 'bucket' END AS kind, id, load, instance FROM spots WHERE rn > 0",
)


def _buckets(t, config):
    def run(s, d):
        frame = KEYSETS[t].frame(s, d)
        cut = _split(frame)
        h = FIXED.with_buckets(config.buckets)
        learn_part = frame.where(F.col("pos") < cut)
        v = SkewRouter(RouterParams(config.k, config.theta, mu=config.mu), h).bucket_counts(learn_part)
        return s.range(config.buckets).withColumnRenamed("id", "bucket").join(v, "bucket", "left").select("bucket", F.coalesce("v", F.lit(0)).alias("v"))

    sql = f"WITH {_source_sql(KEYSETS[t], [config])} SELECT b AS bucket, CAST(coalesce(v, 0) AS BIGINT) AS v FROM (SELECT unnest(range(0, nb)) AS b FROM cfg) LEFT JOIN vol USING (b)"
    return run, sql


QUERIES["bucket_counts"] = _buckets("grid", Config(4))
QUERIES["bucket_counts_words"] = _buckets("words", Config(10, 0.01, 10))


def bucket_residuals(s, d):
    m = _model(s, d, "words", Config(10, 0.01, 10))
    return s.createDataFrame([(r["id"], r["load"]) for r in m.table if r["kind"] == "bucket"], "bucket long, v_sparse long")


QUERIES["bucket_residuals"] = (bucket_residuals, f"WITH {_source_sql(KEYSETS['words'], [Config(10, 0.01, 10)])} SELECT id AS bucket, load AS v_sparse FROM items WHERE kind = 1")


def route_rows(s, d):
    frame = KEYSETS["grid"].frame(s, d)
    cut = _split(frame)
    (m,) = learned_models(frame, GRID4, cut)
    return m.transform(frame.where(F.col("pos") >= cut)).select("pos", "key", "instance")


_ROUTE = f"""WITH RECURSIVE {_source_sql(KEYSETS['grid'], GRID4)},{schedule_sql('items', 'spots')}
SELECT v.pos, v.key, coalesce(h.instance, b.instance) AS instance FROM (SELECT * FROM src, cfg WHERE pos >= (SELECT cut FROM edge)) v
LEFT JOIN spots h ON h.kind = 0 AND h.id = v.key LEFT JOIN spots b ON b.kind = 1 AND b.id = {FIXED.with_buckets(8).sql('v.key')}"""
QUERIES["route_rows"] = (route_rows, _ROUTE)


def route_rows_broadcast(s, d):
    frame = KEYSETS["grid"].frame(s, d)
    cut = _split(frame)
    (m,) = learned_models(frame, GRID4, cut)
    return m.transform(frame.where(F.col("pos") >= cut), lookup="broadcast").select("pos", "key", "instance")


QUERIES["route_rows_broadcast"] = (route_rows_broadcast, _ROUTE)


def sql_route(s, d):
    frame = KEYSETS["grid"].frame(s, d)
    cut = _split(frame)
    (m,) = learned_models(frame, GRID4, cut)
    m.register_sql(s, "skew_route")
    frame.where(F.col("pos") >= cut).createOrReplaceTempView("skew_route_rows")
    return s.sql("SELECT pos, key, skew_route(key) AS instance FROM skew_route_rows")


QUERIES["sql_route"] = (sql_route, _ROUTE)


def _vector(t):
    def run(s, d):
        frame = KEYSETS[t].frame(s, d)
        cut = _split(frame)
        (m,) = learned_models(frame, [Config(8)], cut)
        return metrics.load_vector(m.transform(frame.where(F.col("pos") >= cut)), "instance", 8)

    sql = f"""WITH RECURSIVE {_source_sql(KEYSETS[t], [Config(8)])},{schedule_sql('items', 'spots')}
    SELECT CAST(i AS BIGINT) AS instance, CAST(coalesce(load, 0) AS BIGINT) AS load FROM range(0, 8) AS r(i) LEFT JOIN (
      SELECT coalesce(h.instance, b.instance) AS j, sum(f) AS load FROM val LEFT JOIN spots h ON h.kind = 0 AND h.id = val.key LEFT JOIN spots b ON b.kind = 1 AND b.id = {FIXED.with_buckets(16).sql('val.key')} GROUP BY 1) ON j = i"""
    return run, sql


for _t in ("grid", "lang"):
    QUERIES[f"load_vector_{_t}"] = _vector(_t)


def one_instance_per_key(s, d):
    out = None
    for t in ("grid", "lang", "hosts", "user"):
        frame = KEYSETS[t].frame(s, d)
        m = learned_models(frame, GRID4, _split(frame))[0]
        one = m.transform(frame).groupBy("key").agg(F.count_distinct("instance").alias("n")).agg(F.count(F.lit(1)).alias("keys"), F.max("n").alias("max_instances")).select(F.lit(t).alias("name"), "keys", "max_instances")
        out = one if out is None else out.union(one)
    return out


QUERIES["one_instance_per_key"] = (one_instance_per_key, " UNION ALL ".join(f"SELECT '{t}' AS name, count(DISTINCT key) AS keys, CAST(1 AS BIGINT) AS max_instances FROM ({KEYSETS[t].sql})" for t in ("grid", "lang", "hosts", "user")))


def _bounds(t, epsilon, mode):
    """Every key that must be monitored, its frequency, and whether its estimate keeps the bound."""

    def run(s, d):
        frame = KEYSETS[t].frame(s, d).select("pos", "key")  # "merged": a summary for each partition of the scan
        found = learn(frame, epsilon, F.struct("pos", "key") if mode == "sequential" else None)
        est = s.createDataFrame(found.entries(), "key long, est long, err long")
        hist = frame.groupBy("key").agg(F.count(F.lit(1)).alias("f"))
        due = hist.where(F.col("f") > F.lit(epsilon * found.total)).join(F.broadcast(est), "key", "left")
        return due.select("key", "f", F.lit(found.total).cast("long").alias("m"), F.coalesce(metrics.within_summary_bound(F.col("est"), F.col("f"), epsilon, found.total) & (F.col("est") - F.col("err") <= F.col("f")), F.lit(False)).alias("within_bound"))

    return run, f"SELECT key, f, (SELECT count(*) FROM ({KEYSETS[t].sql})) AS m, TRUE AS within_bound FROM (SELECT key, count(*) AS f FROM ({KEYSETS[t].sql}) GROUP BY key) WHERE f > {epsilon!r}::DOUBLE * (SELECT count(*) FROM ({KEYSETS[t].sql}))"


for _t, _e in (("grid", 0.05), ("zipf1", 0.05), ("zipf2", 0.05)):
    QUERIES[f"summary_bounds_{_t}"] = _bounds(_t, _e, "sequential")
for _t, _e in (("words", 0.005), ("grid", 0.05), ("lines", 0.005)):
    QUERIES[f"merged_summary_bounds_{_t}"] = _bounds(_t, _e, "merged")


def native_heavy(s, d):
    rows = native_topk(KEYSETS["words"].frame(s, d).select("key"), 0.01, 0.005)
    return s.createDataFrame([(k,) for k, _, _ in rows], "key long")


QUERIES["native_heavy_words"] = (native_heavy, f"SELECT key FROM (SELECT key, count(*) AS f FROM ({KEYSETS['words'].sql}) GROUP BY key) WHERE f >= 0.01 * (SELECT count(*) FROM ({KEYSETS['words'].sql}))")


def modes_agree(s, d):
    """The heavy keys by each way of learning, on the prefix of a skewed stream."""
    learn_part, _ = learn_prefix(KEYSETS["zipf2"].frame(s, d), "pos")
    out = []
    for mode in ("exact", "sequential", "parallel", "native"):
        got = SkewRouter(RouterParams(4), FIXED).learn(learn_part, mode, F.col("pos"))
        out += [(mode, key) for key, est, _ in got.monitored if est >= 0.1 * got.m]
    return s.createDataFrame(out, "mode string, key long")


_L = f"SELECT key FROM ({KEYSETS['zipf2'].sql}), (SELECT max(pos) + 1 AS n FROM ({KEYSETS['zipf2'].sql})) WHERE pos * 1000 < 800 * n"
QUERIES["learning_modes"] = (modes_agree, f"SELECT mode, key FROM (SELECT key FROM ({_L}) GROUP BY key HAVING count(*) >= 0.1 * (SELECT count(*) FROM ({_L}))), (VALUES ('exact'), ('sequential'), ('parallel'), ('native')) AS m(mode)")


def heavy_quality(s, d):
    frame = KEYSETS["words"].frame(s, d)
    found = learn(frame, 0.005)
    hist = frame.groupBy("key").agg(F.count(F.lit(1)).alias("f"))
    truth = hist.where(F.col("f") >= F.lit(0.01 * found.total))
    got = s.createDataFrame([(k,) for k, _, _ in found.query(0.01)] or [], "key long")
    n, hit = truth.count(), truth.join(got, "key", "left_semi").count()
    return s.createDataFrame([(found.total, n, hit, hit / n if n else 1.0)], "m long, heavy long, found long, recall double")


_W = KEYSETS["words"].sql
QUERIES["heavy_quality"] = (
    heavy_quality,
    f"SELECT m, count(*) AS heavy, count(*) AS found, 1.0::DOUBLE AS recall FROM (SELECT key, count(*) AS f FROM ({_W}) GROUP BY key), (SELECT count(*) AS m FROM ({_W})) WHERE f >= 0.01::DOUBLE * m GROUP BY m",
)


def count_min_estimates(s, d):
    """Estimates of heavy keys and of keys that never came, read from a count-min sketch; SQL builds the same cells."""
    frame = KEYSETS["grid"].frame(s, d)
    sketch, hashes = count_min(frame, 0.05)
    keys = frame.select("key").distinct().unionByName(s.createDataFrame([(10**6 + i,) for i in range(20)], "key long"))
    return count_min_read(sketch, hashes, keys)


_G = KEYSETS["grid"].sql
_LINES = [draw_universal(7 + i, 55) for i in range(5)]  # ceil(e / 0.05) cells, ceil(ln 100) lines
QUERIES["count_min_estimates"] = (
    count_min_estimates,
    f"""WITH src AS ({_G}), cells AS ({" UNION ALL ".join(f"SELECT {i} AS line, {h.sql('key')} AS cell, count(*) AS n FROM src GROUP BY ALL" for i, h in enumerate(_LINES))}),
    keys AS (SELECT DISTINCT key FROM src UNION ALL SELECT 1000000 + i FROM range(0, 20) AS r(i)),
    asked AS ({" UNION ALL ".join(f"SELECT key, {i} AS line, {h.sql('key')} AS cell FROM keys" for i, h in enumerate(_LINES))})
    SELECT key, min(coalesce(n, 0)) AS est FROM asked LEFT JOIN cells USING (line, cell) GROUP BY key""",
)


def summary_error(s, d):
    """The mean over-count of heavy keys stays under its bound (a measured quantity)."""
    out = []
    for t in ("zipf1", "zipf2", "zipf3"):
        learn_part, _ = learn_prefix(KEYSETS[t].frame(s, d), "pos")
        got = learn(learn_part, 0.005, F.xxhash64("pos"))
        est = s.createDataFrame([x for x in got.query(0.01)], "key long, est long, err long")
        e = metrics.summary_error(est, learn_part.groupBy("key").agg(F.count(F.lit(1)).alias("f"))).agg(F.avg("error")).first()[0]
        out.append((t, float(e), theory.expected_error_bound(0.005)))
    return s.createDataFrame(out, "stream string, mean_error double, bound double")


QUERIES["summary_error"] = (summary_error, None)

_PARAMS = [(k, mu, theta) for k in (2, 4, 5, 10) for mu in (1.0, 2.0, 10.0) for theta in (0.5, 0.1, 0.01)]


def theory_bounds(s, d):
    rows = [(k, mu, th, *(theory.error_bound(c, k, mu, th) for c in (1, 2, 3)), theory.overall_bound(k, mu, th), theory.greedy_ratio(k), theory.in_safe_regime(k, mu, th)) for k, mu, th in _PARAMS]
    return s.createDataFrame(rows, "k long, mu double, theta double, case1 double, case2 double, case3 double, overall double, greedy_ratio double, safe boolean")


QUERIES["theory_bounds"] = (
    theory_bounds,
    f"""SELECT k::BIGINT AS k, mu, theta, 0.0::DOUBLE AS case1, (mu + 1) / mu AS case2, (1 + mu * k * theta) / mu AS case3, greatest(0.0, (mu + 1) / mu, (1 + mu * k * theta) / mu) AS overall,
    4.0::DOUBLE / 3 - 1.0::DOUBLE / (3 * k) AS greedy_ratio, mu >= 1 / theta AND 1 / theta >= k AS safe FROM (VALUES {", ".join(f"({k}, {m!r}::DOUBLE, {t!r}::DOUBLE)" for k, m, t in _PARAMS)}) AS p(k, mu, theta)""",
)


def zipf_theory(s, d):
    rows = [(a, theory.harmonic(10_000, a), theory.zipf_probability(1, 10_000, a), theory.heavy_count(0.1, 10_000, a), round(theory.sparse_mass(80_000, 0.1, 10_000, a), 6), theory.heavy_count_bound(0.1, 10_000, a)) for a in (1.0, 2.0, 3.0)]
    return s.createDataFrame(rows, "alpha double, harmonic double, p1 double, heavy long, sparse_mass double, heavy_bound double")


QUERIES["zipf_theory"] = (
    zipf_theory,
    """WITH w AS (SELECT alpha, i, pow(i, -alpha) AS w FROM (VALUES (1.0::DOUBLE), (2.0), (3.0)) AS a(alpha), range(1, 10001) AS r(i)), h AS (SELECT alpha, fsum(w) AS harmonic FROM w GROUP BY alpha)
    SELECT alpha, harmonic, 1 / harmonic AS p1, count(*) FILTER (w / harmonic >= 0.1) AS heavy, round(80000 * (1 - fsum(w) FILTER (w / harmonic >= 0.1) / harmonic), 6) AS sparse_mass, pow(0.1 * harmonic, -1 / alpha) - 1 AS heavy_bound
    FROM w JOIN h USING (alpha) GROUP BY alpha, harmonic""",
)


def proof_case_by_key(s, d):
    out = []
    for t in ("lang", "grid", "suppkey", "zipf2", "event_type"):
        r = KEYSETS[t].frame(s, d).groupBy("key").agg(F.count(F.lit(1)).alias("f")).agg(F.max("f").alias("top"), F.sum("f").alias("m")).first()
        out += [(t, k, theory.case_of(r["top"], r["m"], k, 0.1)) for k in (2, 4, 5, 10)]
    return s.createDataFrame(out, "key_name string, k long, case_no long")


QUERIES["proof_case_by_key"] = (
    proof_case_by_key,
    " UNION ALL ".join(f"SELECT '{t}' AS key_name, k::BIGINT AS k, CAST(CASE WHEN top * k > m THEN 1 WHEN top >= 0.1::DOUBLE * m THEN 2 ELSE 3 END AS BIGINT) AS case_no FROM (SELECT max(f) AS top, sum(f) AS m FROM (SELECT count(*) AS f FROM ({KEYSETS[t].sql}) GROUP BY key)), (VALUES (2), (4), (5), (10)) AS ks(k)" for t in ("lang", "grid", "suppkey", "zipf2", "event_type")),
)


def space_cost(s, d):
    rows = [(k, mu, th / 2, m, n, theory.learn_bits(k, mu, th / 2, m, n), theory.stored_bits(k, mu, th, n), theory.build_steps(k, mu, th / 2)) for k, mu, th, m, n in ((10, 2.0, 0.1, 80_000, 1_000_000), (4, 2.0, 0.1, 80_000, 10_000), (100, 10.0, 0.001, 10**8, 10**9))]
    return s.createDataFrame(rows, "k long, mu double, eps double, m long, n long, learn_bits double, stored_bits double, build_steps double")


QUERIES["space_cost"] = (
    space_cost,
    """SELECT k::BIGINT AS k, mu, th / 2 AS eps, m::BIGINT AS m, n::BIGINT AS n, (k * mu + 1 / (th / 2)) * log2(m) + log2(n) AS learn_bits, (k * mu + 1 / th) * log2(n) AS stored_bits, (k * mu + 1 / (th / 2)) * log2(k * mu + 1 / (th / 2)) AS build_steps
    FROM (VALUES (10, 2.0::DOUBLE, 0.1::DOUBLE, 80000, 1000000), (4, 2.0, 0.1, 80000, 10000), (100, 10.0, 0.001, 100000000, 1000000000)) AS p(k, mu, th, m, n)""",
)


def deviation_bounds(s, d):
    rows = [(e, m, theory.deviation_bound(e, m)) for e in (0.05, 0.005) for m in (1_000, 80_000)]
    return s.createDataFrame(rows, "eps double, m long, bound double")


QUERIES["deviation_bounds"] = (deviation_bounds, "SELECT eps, m::BIGINT AS m, (1 - eps) / (eps * eps * m) AS bound FROM (VALUES (0.05::DOUBLE), (0.005)) AS e(eps), (VALUES (1000), (80000)) AS s(m)")


MOVES = [Config(4), Config(4, cut=10**12)]


def migration(s, d):
    """Keys that move when a model learned on the first half is replaced by one of the whole."""
    frame = KEYSETS["grid"].frame(s, d)
    old, new = learned_models(frame, MOVES, _split(frame, 500))
    return metrics.keys_moved(frame.select("key").distinct(), old.instance(F.col("key")), new.instance(F.col("key")))


QUERIES["keys_moved"] = (
    migration,
    f"""WITH RECURSIVE {_source_sql(KEYSETS['grid'], MOVES, 500)},{schedule_sql('items', 'spots')},
    put AS (
      SELECT r.c, k.key, coalesce(h.instance, b.instance) AS instance FROM (SELECT DISTINCT key FROM src) k, range(0, 2) AS r(c)
      LEFT JOIN spots h ON h.c = r.c AND h.kind = 0 AND h.id = k.key LEFT JOIN spots b ON b.c = r.c AND b.kind = 1 AND b.id = {FIXED.with_buckets(8).sql('k.key')}
    )
    SELECT count(*) AS keys, CAST(sum(CASE WHEN x.instance <> y.instance THEN 1 ELSE 0 END) AS BIGINT) AS moved FROM put x JOIN put y USING (key) WHERE x.c = 0 AND y.c = 1""",
)


CASES = ("lang", "grid", "suppkey", "event_type")
CASE_KS = (2, 4, 5, 10)


def optimality_by_case(s, d):
    """How far the router's fullest instance is above that of full information, by case of the proof."""
    out = None
    for t in CASES:
        r = KEYSETS[t].frame(s, d).groupBy("key").agg(F.count(F.lit(1)).alias("f")).agg(F.max("f").alias("top"), F.sum("f").alias("m")).first()
        case = s.createDataFrame([(k, theory.case_of(r["top"], r["m"], k, 0.1)) for k in CASE_KS], "k long, case_no long")
        x = evaluate(s, d, t, [Config(k, 0.1, 10) for k in CASE_KS], ("router", "full_information")).groupBy("k").pivot("algo", ["router", "full_information"]).agg(F.first("lambda"))
        one = x.join(case, "k").select(F.lit(t).alias("key_name"), "k", "case_no", F.round((F.col("router") + 100) / (F.col("full_information") + 100), 6).alias("ratio"))
        out = one if out is None else out.unionByName(one)
    return out


def _optimality_sql(t):
    lam = lambda a: f"max(CASE WHEN algo = '{a}' THEN \"lambda\" END) + 100"
    return f"""SELECT '{t}' AS key_name, k, CAST(CASE WHEN top * k > m THEN 1 WHEN top >= 0.1::DOUBLE * m THEN 2 ELSE 3 END AS BIGINT) AS case_no, ratio
    FROM (SELECT k, round(({lam('router')}) / ({lam('full_information')}), 6) AS ratio FROM ({evaluate_sql(t, [Config(k, 0.1, 10) for k in CASE_KS], ('router', 'full_information'))}) GROUP BY k),
    (SELECT max(f) AS top, sum(f) AS m FROM (SELECT count(*) AS f FROM ({KEYSETS[t].sql}) GROUP BY key))"""


QUERIES["optimality_by_case"] = (optimality_by_case, " UNION ALL ".join(map(_optimality_sql, CASES)))


def excess_over_best(s, d):
    """Excess of the router's imbalance over full information, against the bound of its regime."""
    c = [Config(k, 1 / k, 2 * k) for k in (2, 4, 5)]
    x = evaluate(s, d, "grid", c, ("router", "full_information")).groupBy("k").pivot("algo", ["router", "full_information"]).agg(F.first("lambda"))
    return x.select("k", F.round((F.col("router") - F.col("full_information")) / 100, 6).alias("delta"), ((F.col("router") - F.col("full_information")) / 100 <= 1 + 1 / F.col("k")).alias("within_bound"))


_C = [Config(k, 1 / k, 2 * k) for k in (2, 4, 5)]
QUERIES["excess_over_best"] = (excess_over_best, f"SELECT k, round((max(CASE WHEN algo = 'router' THEN \"lambda\" END) - max(CASE WHEN algo = 'full_information' THEN \"lambda\" END)) / 100, 6) AS delta, TRUE AS within_bound FROM ({evaluate_sql('grid', _C, ('router', 'full_information'))}) GROUP BY k")


def udaf_bounds(s, d):
    """Summaries by an aggregate function over groups of rows, merged by another."""
    frame = KEYSETS["grid"].frame(s, d)
    parts = frame.groupBy((F.col("pos") % 8).alias("part")).agg(udfs.space_saving_agg(0.05)("key").alias("s"))
    one = parts.groupBy(F.lit(1).alias("x")).agg(udfs.merge_summaries(0.05)("s").alias("s")).select(F.explode("s").alias("e")).select("e.key", "e.est", "e.err")
    m = frame.count()
    hist = frame.groupBy("key").agg(F.count(F.lit(1)).alias("f")).where(F.col("f") > F.lit(0.05 * m))
    return hist.join(F.broadcast(one), "key", "left").select("key", "f", F.lit(m).cast("long").alias("m"), F.coalesce(metrics.within_summary_bound(F.col("est"), F.col("f"), 0.05, m), F.lit(False)).alias("within_bound"))


QUERIES["udaf_summary_bounds"] = (udaf_bounds, QUERIES["merged_summary_bounds_grid"][1])


def udtf_schedule(s, d):
    """The schedule by a table function in SQL."""
    udfs.register(s)
    m = _model(s, d, "grid", GRID4[0])
    s.createDataFrame([(r["kind"], r["id"], r["load"]) for r in m.table], "kind string, id long, load long").createOrReplaceTempView("skew_items")
    return s.sql("SELECT kind, id, load, instance FROM greedy_schedule(TABLE(skew_items) WITH SINGLE PARTITION, 4)")


QUERIES["udtf_schedule"] = (udtf_schedule, QUERIES["schedule_table"][1])
QUERIES["stream_moment"] = (
    lambda s, d: stats.moment(KEYSETS["grid"].frame(s, d).groupBy("key").agg(F.count(F.lit(1)).alias("f")), 1.5).select(F.round("moment", 4).alias("moment")),
    f"SELECT round(sum(pow(f::DOUBLE, 1.5)), 4) AS moment FROM (SELECT count(*) AS f FROM ({KEYSETS['grid'].sql}) GROUP BY key)",
)
QUERIES["stream_reservoir"] = (lambda s, d: stats.reservoir(KEYSETS["user"].frame(s, d), 50, "pos").agg(F.count(F.lit(1)).alias("n"), F.count_distinct("pos").alias("d")), "SELECT CAST(50 AS BIGINT) AS n, CAST(50 AS BIGINT) AS d")


def cpu_profile_grid(s, d):
    """Measured CPU of four instances by period, behind the router and behind modulo (values are the machine's)."""
    frame = KEYSETS["grid"].frame(s, d)
    (m,) = learned_models(frame, GRID4, _split(frame, 500))
    rows = frame.withColumn("period", F.floor(F.col("pos") / 1000).cast("long"))
    by_modulo = rows.withColumn("instance", baselines.modulo(F.col("key"), 4).cast("int")).repartitionById(4, F.col("instance"))
    out = None
    for algo, placed in (("router", routed.place(rows, m)), ("modulo", by_modulo)):
        one = instrument.profile_summary(instrument.cpu_profile(placed, instrument.walk, ["period"]), ["period"]).withColumn("algo", F.lit(algo))
        out = one if out is None else out.unionByName(one)
    return out


QUERIES["cpu_profile_grid"] = (cpu_profile_grid, None)
