"""The experiments: imbalance and deviation against k, mu, theta and the learning size."""

from __future__ import annotations

from functools import partial

from pyspark.sql import functions as F

from skewroute.functions import metrics
from skewroute.operators import baselines
from skewroute.plans import simulate
from skewroute.operators.scheduling import schedule_sql
from skewroute.plans.balance import FIXED, Config, _source_sql, evaluate, evaluate_sql, learned_models
from skewroute.sources import grid
from skewroute.sources.io import table
from skewroute.sources.keysets import KEYSETS

QUERIES: dict = {}
K10 = [Config(k) for k in range(1, 11)]
MUS, THETAS = (1, 2, 3, 4, 5, 8, 10), (1.0, 0.9, 0.8, 0.7, 0.6, 0.5, 0.3, 0.2, 0.1, 0.05, 0.01)
ALPHAS = (1, 2, 3)


def _vs_k(keyset, value):
    return (
        lambda s, d: evaluate(s, d, keyset, K10).select("algo", "k", F.col(value).alias(value)),
        evaluate_sql(keyset, K10, select=f'algo, k, "{value}"'),
    )


QUERIES["fig_imbalance_vs_k"] = _vs_k("zipf2", "lambda")
QUERIES["fig_stddev_vs_k"] = _vs_k("zipf2", "sigma")
#: The trace's protocol: learn on the first half, count on the second.
QUERIES["fig_trace_imbalance"] = (
    lambda s, d: evaluate(s, d, "grid", K10, share=500).select("algo", "k", "lambda"),
    evaluate_sql("grid", K10, select='algo, k, "lambda"', share=500),
)
QUERIES["single_instance_imbalance"] = (
    lambda s, d: evaluate(s, d, "grid", K10, ("single",)).select("k", "lambda"),
    "SELECT CAST(k AS BIGINT) AS k, CAST(100.0 * (k - 1) AS DOUBLE) AS \"lambda\" FROM range(1, 11) AS t(k)",
)


def tab_linear_fit(s, d):
    points = evaluate(s, d, "zipf2", K10).select("algo", F.col("k").cast("double").alias("k"), F.col("lambda").alias("y"))
    fit = metrics.linear_fit(points, "y", "k", ["algo"])
    return fit.select("algo", F.round("slope", 6).alias("slope"), F.round("intercept", 6).alias("intercept"))


QUERIES["tab_linear_fit"] = (
    tab_linear_fit,
    f"SELECT algo, round(regr_slope(\"lambda\", k), 6) AS slope, round(regr_intercept(\"lambda\", k), 6) AS intercept FROM ({evaluate_sql('zipf2', K10)}) WHERE k >= 2 GROUP BY algo",
)


def _sweep(configs, value, algos, columns):
    """One query over the three Zipf streams; ``columns`` name the swept parameters."""

    def run(s, d):
        out = None
        for a in ALPHAS:
            told = s.createDataFrame([(i, *(float(getattr(c, x)) for x in columns)) for i, c in enumerate(configs)], "c int, " + ", ".join(f"{x} double" for x in columns))
            one = evaluate(s, d, f"zipf{a}", configs, algos).join(F.broadcast(told), "c").select(F.lit(float(a)).alias("alpha"), "algo", *columns, *value)
            out = one if out is None else out.unionByName(one)
        return out

    def sql():
        rows = ", ".join(f"({i}, {', '.join(f'{float(getattr(c, x))!r}::DOUBLE' for x in columns)})" for i, c in enumerate(configs))
        quoted = [f'"{v}"' for v in value]
        return " UNION ALL ".join(
            f"SELECT {float(a)!r}::DOUBLE AS alpha, algo, {', '.join(columns)}, {', '.join(quoted)} FROM ({evaluate_sql(f'zipf{a}', configs, algos, 'algo, c, "lambda", sigma')}) m JOIN (VALUES {rows}) AS p(c, {', '.join(columns)}) USING (c)" for a in ALPHAS
        )

    return run, sql()


QUERIES["fig_imbalance_vs_mu"] = _sweep([Config(2, 1.0, m) for m in MUS], ["lambda"], ("router", "full_information"), ["mu"])
QUERIES["fig_imbalance_vs_theta"] = _sweep([Config(2, t, 1) for t in THETAS], ["lambda"], ("router", "full_information"), ["theta"])
QUERIES["fig_theta_mu_grid"] = _sweep([Config(5, t, m) for t in (1.0, 0.8, 0.6, 0.3, 0.1, 0.01) for m in (1, 2, 5, 10)], ["sigma"], ("router",), ["theta", "mu"])
QUERIES["fig_stddev_vs_m"] = _sweep([Config(2, 0.1, 2, m) for m in (10, 100, 1_000, 8_000, 80_000)], ["sigma"], ("router",), ["cut"])

#: Loads are sums of f^2; placement is by volume (SQL-checkable) or by the quadratic costs (rows only).
QUERIES["fig_quadratic_cost"] = (
    lambda s, d: evaluate(s, d, "zipf1", K10, cost="quadratic").select("algo", "k", "sigma"),
    evaluate_sql("zipf1", K10, select="algo, k, sigma", cost="quadratic"),
)
# Many relabellings: mean and worst case, of as many runs as published.
for _kind in ("quadratic_naive", "quadratic_distinct"):
    QUERIES[f"fig_{_kind}"] = (partial(simulate.quadratic, kind=_kind), None)
QUERIES["fig_quadratic_more_buckets"] = (partial(simulate.quadratic, kind="quadratic_naive", mus=(1.0, 2.0, 5.0, 10.0)), None)
QUERIES["monte_carlo_summary"] = (simulate.summary, None)
QUERIES["monte_carlo_fits"] = (lambda s, d: simulate.fits(s), None)
QUERIES["fig_stddev_distribution"] = (simulate.distribution_of_sigma, None)
for _name, _what in (("mu", "mu"), ("theta", "theta"), ("learning", "m"), ("grid", "grid")):
    QUERIES[f"monte_carlo_{_name}"] = (partial(simulate.sweep, what=_what), None)

# Single relabellings of the same code against SQL: linear and both quadratic placements, several mu.
for _name, _settings in (
    ("linear", [simulate.Setting(2.0, k) for k in (2, 4, 5, 10)]),
    ("quadratic", [simulate.Setting(1.0, k, cost=c) for k in (2, 5, 10) for c in ("quadratic_naive", "quadratic_distinct")]),
    ("quadratic_mu", [simulate.Setting(1.0, 5, mu=m, cost="quadratic_naive") for m in (1.0, 5.0, 10.0)]),
):
    QUERIES[f"seeded_runs_{_name}"] = (partial(simulate.seeded_runs, settings=_settings), simulate.seeded_runs_sql(_settings))
QUERIES["relabel_is_injective"] = (simulate.relabel_is_injective, "SELECT CAST(10 AS BIGINT) AS runs, TRUE AS injective, TRUE AS in_range")


def fig_modelled_speedup(s, d):
    """Makespan of modulo over that of the router: the throughput ratio of load-bound instances."""
    x = evaluate(s, d, "grid", K10, ("modulo", "router"), share=500).groupBy("k").pivot("algo", ["modulo", "router"]).agg(F.first("lambda"))
    return x.select("k", F.round((F.col("modulo") + 100) / (F.col("router") + 100), 6).alias("speedup"))


QUERIES["fig_modelled_speedup"] = (
    fig_modelled_speedup,
    f"SELECT k, round((max(CASE WHEN algo = 'modulo' THEN \"lambda\" END) + 100) / (max(CASE WHEN algo = 'router' THEN \"lambda\" END) + 100), 6) AS speedup FROM ({evaluate_sql('grid', K10, ('modulo', 'router'), share=500)}) GROUP BY k",
)


def fig_load_over_time(s, d, k: int = 4):
    """Largest and smallest share of an instance by day, modulo and router (the modelled CPU profile)."""
    frame = KEYSETS["grid"].frame(s, d)
    top = frame.agg(F.max("pos")).first()[0]
    cut = (500 * (top + 1) + 999) // 1000
    (model,) = learned_models(frame, [Config(k)], cut, FIXED)
    rows = grid.cells(table(s, d, "events")).where(F.col("pos") >= cut).select(F.date_trunc("day", "ts").cast("date").alias("day"), "key")
    both = rows.select("day", F.explode(F.array(F.struct(F.lit("modulo").alias("algo"), baselines.modulo(F.col("key"), k).alias("i")), F.struct(F.lit("router").alias("algo"), model.instance(F.col("key")).alias("i")))).alias("x"))
    load = both.groupBy("day", "x.algo", "x.i").agg(F.count(F.lit(1)).alias("n"))
    return load.groupBy("day", "algo").agg(F.round(F.max("n") / F.sum("n"), 6).alias("most"), F.round(F.when(F.count(F.lit(1)) < k, 0.0).otherwise(F.min("n") / F.sum("n")), 6).alias("least"))


QUERIES["fig_load_over_time"] = (
    fig_load_over_time,
    f"""WITH RECURSIVE {_source_sql(KEYSETS['grid'], [Config(4)], 500)},{schedule_sql('items', 'spots')},
    dated AS (SELECT CAST(ts AS DATE) AS day, key FROM ({grid.CELLS_SQL}) WHERE pos >= (SELECT cut FROM edge)),
    put AS (
      SELECT day, 'modulo' AS algo, key % 4 AS i FROM dated
      UNION ALL SELECT day, 'router', coalesce(h.instance, b.instance) FROM dated LEFT JOIN spots h ON h.kind = 0 AND h.id = key LEFT JOIN spots b ON b.kind = 1 AND b.id = {FIXED.with_buckets(8).sql('key')}
    ), n AS (SELECT day, algo, i, count(*) AS n FROM put GROUP BY ALL)
    SELECT day, algo, round(max(n) / sum(n), 6) AS most, round(CASE WHEN count(*) < 4 THEN 0.0::DOUBLE ELSE min(n) / sum(n) END, 6) AS least FROM n GROUP BY day, algo""",
)
