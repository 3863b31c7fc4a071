"""How evenly placements load k instances: the evaluation harness on real and synthetic keys.

A key stream is split by position; models learn on the first part and loads are
counted on the second. One job gathers the bucket volumes of all configurations
(a row a bucket), one the heavy keys; the final plan explodes each *distinct* key
of the validation histogram into its instance under every method, so its size
follows the number of keys, not of tuples. The histogram is made once, with both
parts' frequencies, and kept while an evaluation runs. Full information is exact for
any number of keys: its loads follow from the different frequencies.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from skewroute.functions import metrics
from skewroute.functions.hashing import UniversalHash, draw_universal
from skewroute.operators import baselines
from skewroute.operators.router import Learned, RouterParams, RoutingModel, build
from skewroute.operators.scheduling import schedule_sql
from skewroute.plans.inspect import cached
from skewroute.sources.keysets import KEYSETS, KeySet

#: The hash that SQL and Spark share in fixed-hash experiments.
FIXED = draw_universal(42, 1)
ALGOS = ("full_information", "modulo", "router", "single", "universal")


@dataclass(frozen=True)
class Config:
    k: int
    theta: float = 0.1
    mu: float = 2.0
    cut: int | None = None  # learn on positions below it; 80 % if not given

    @property
    def buckets(self) -> int:
        return math.ceil(self.k * self.mu)


def _split(frame: DataFrame, share: int = 800) -> int:
    """The first position of the validation part; ``share`` in thousandths."""
    top = frame.agg(F.max("pos")).first()[0]
    return 0 if top is None else (share * (top + 1) + 999) // 1000


def histogram(frame: DataFrame, cuts: list[int], cut: int) -> DataFrame:
    """(key, f0, f1, ..., f): frequencies below each of the learning cuts, and from ``cut`` on."""
    seen = [F.sum((F.col("pos") < c).cast("long")).alias(f"f{i}") for i, c in enumerate(cuts)]
    return frame.where(F.col("key").isNotNull()).groupBy("key").agg(*seen, F.sum((F.col("pos") >= cut).cast("long")).alias("f"))


def _cuts(configs: list[Config], default_cut: int) -> list[int]:
    return sorted({default_cut if c.cut is None else c.cut for c in configs})


def learned_models(frame: DataFrame, configs: list[Config], default_cut: int, h: UniversalHash = FIXED, **options) -> list[RoutingModel]:
    """Exact-mode models of all configurations."""
    return _models(histogram(frame, _cuts(configs, default_cut), default_cut), configs, default_cut, h, **options)


def _models(hist: DataFrame, configs: list[Config], default_cut: int, h: UniversalHash, **options) -> list[RoutingModel]:
    """Models from a histogram by two small jobs: volumes of all hash ranges, and heavy keys."""
    cuts = _cuts(configs, default_cut)
    of = [cuts.index(default_cut if c.cut is None else c.cut) for c in configs]
    # One array entry for each cut and range, whatever the number of configurations.
    wanted = sorted({(of[i], c.buckets) for i, c in enumerate(configs)})
    place = [F.struct(F.lit(i).alias("c"), h.with_buckets(n).column(F.col("key")).alias("bucket"), F.col(f"f{j}").alias("f")) for i, (j, n) in enumerate(wanted)]
    rows = hist.select(F.explode(F.array(*place)).alias("x"))
    volumes, kinds = [[0] * n for _, n in wanted], [[0] * n for _, n in wanted]
    for r in rows.where("x.f > 0").groupBy("x.c", "x.bucket").agg(F.sum("x.f").alias("v"), F.count(F.lit(1)).alias("d")).collect():
        volumes[r["c"]][r["bucket"]], kinds[r["c"]][r["bucket"]] = r["v"], r["d"]
    mine = [wanted.index((of[i], c.buckets)) for i, c in enumerate(configs)]
    totals = [sum(volumes[j]) for j in mine]
    # A heavy key of any configuration passes the least of their thresholds: 1 / theta keys at most for each cut.
    least = {i: min(c.theta * totals[j] for j, c in enumerate(configs) if of[j] == i) for i in set(of)}
    some = F.lit(False)
    for i, t in least.items():
        some |= (F.col(f"f{i}") >= F.lit(t)) & (F.col(f"f{i}") > 0)
    heavy = hist.where(some).collect()
    out = []
    for i, c in enumerate(configs):
        found = sorted(((r["key"], r[f"f{of[i]}"], 0) for r in heavy if r[f"f{of[i]}"] > 0), key=lambda x: (-x[1], x[0]))
        out.append(build(RouterParams(c.k, c.theta, c.theta / 2, c.mu, **options), Learned(totals[i], volumes[mine[i]], kinds[mine[i]], found), h.with_buckets(c.buckets)))
    return out


def instances(key: Column, configs: list[Config], models: list[RoutingModel], algos, h: UniversalHash = FIXED) -> Column:
    """An array of (algo, c, k, instance): where a key goes under each method and configuration."""
    out = []
    for i, (c, m) in enumerate(zip(configs, models, strict=True)):
        place = {"modulo": baselines.modulo(key, c.k), "universal": h.with_buckets(c.k).column(key), "single": baselines.single(key), "router": m.instance(key)}
        out += [F.struct(F.lit(a).alias("algo"), F.lit(i).alias("c"), F.lit(c.k).cast("long").alias("k"), place[a].alias("instance")) for a in algos if a in place]
    return F.array(*out)


def evaluate(spark: SparkSession, sf_dir: str, keyset: str | KeySet, configs: list[Config], algos=ALGOS, cost: str = "linear", share: int = 800, **options) -> DataFrame:
    """(algo, c, k, lambda, sigma) on the validation part; learning has ``share`` thousandths of the positions."""
    ks = KEYSETS[keyset] if isinstance(keyset, str) else keyset
    frame = ks.frame(spark, sf_dir)
    cut = _split(frame, share)
    with cached(histogram(frame, _cuts(configs, cut), cut)) as hist:  # read by each of the jobs below
        models = _models(hist, configs, cut, FIXED, **options)
        f = F.col("f") if cost == "linear" else F.col("f") * F.col("f")
        val = hist.where("f > 0").select("key", f.alias("f"))
        loads = val.select("f", F.explode(instances(F.col("key"), configs, models, algos)).alias("x")).groupBy("x.algo", "x.c", "x.k", "x.instance").agg(F.sum("f").alias("load"))
        # A row an instance: bounded by the configurations, whatever the stream.
        rows = [tuple(r) for r in metrics.measured(loads, ["algo", "c", "k"]).collect()]
        if "full_information" in algos:
            best = baselines.scheduled_loads(val, sorted({c.k for c in configs}))
            rows += [("full_information", i, c.k, *(round(x, 6) for x in metrics.of_loads(best[c.k]))) for i, c in enumerate(configs)]
    return spark.createDataFrame(rows, "algo string, c int, k long, lambda double, sigma double")


def _source_sql(ks: KeySet, configs: list[Config], share: int = 800) -> str:
    rows = ", ".join(f"({i}, {c.k}, {c.theta!r}::DOUBLE, {c.buckets}, {'NULL' if c.cut is None else c.cut})" for i, c in enumerate(configs))
    return f"""
cfg AS (SELECT CAST(c AS BIGINT) AS c, CAST(k AS BIGINT) AS k, theta, CAST(nb AS BIGINT) AS nb, CAST(own AS BIGINT) AS own FROM (VALUES {rows}) AS t(c, k, theta, nb, own)),
src AS (SELECT * FROM ({ks.sql}) WHERE key IS NOT NULL),
edge AS (SELECT ({share} * (max(pos) + 1) + 999) // 1000 AS cut FROM src),
val AS (SELECT key, count(*) AS f FROM src WHERE pos >= (SELECT cut FROM edge) GROUP BY key),
learn AS (SELECT coalesce(own, -1) AS own, key, count(*) AS f FROM src, (SELECT DISTINCT own FROM cfg) WHERE pos < coalesce(own, (SELECT cut FROM edge)) GROUP BY ALL),
total AS (SELECT own, sum(f) AS m FROM learn GROUP BY own),
heavy AS (SELECT c, k, key, f FROM cfg JOIN learn ON learn.own = coalesce(cfg.own, -1) JOIN total ON total.own = learn.own WHERE f >= theta * m),
vol AS (SELECT c, {FIXED.sql("key").replace("% 1 AS", "% nb AS")} AS b, sum(f) AS v FROM cfg JOIN learn ON learn.own = coalesce(cfg.own, -1) GROUP BY ALL),
hv AS (SELECT heavy.c, {FIXED.sql("key").replace("% 1 AS", "% nb AS")} AS b, sum(f) AS v FROM heavy JOIN cfg USING (c) GROUP BY ALL),
items AS (
  SELECT c, k, 0 AS kind, key AS id, CAST(f AS BIGINT) AS load FROM heavy
  UNION ALL
  SELECT s.c, s.k, 1 AS kind, s.b AS id, CAST(greatest(coalesce(vol.v, 0) - coalesce(hv.v, 0), 0) AS BIGINT) AS load
  FROM (SELECT c, k, unnest(range(0, nb)) AS b FROM cfg) s LEFT JOIN vol ON vol.c = s.c AND vol.b = s.b LEFT JOIN hv ON hv.c = s.c AND hv.b = s.b
)"""


def evaluate_sql(keyset: str | KeySet, configs: list[Config], algos=ALGOS, select: str = 'algo, k, "lambda", sigma', cost: str = "linear", share: int = 800) -> str:
    """The same in DuckDB, value by value (linear cost of learning)."""
    ks = KEYSETS[keyset] if isinstance(keyset, str) else keyset
    slot = lambda n: FIXED.sql("key").replace("% 1 AS", f"% {n} AS")
    f = "f" if cost == "linear" else "f * f"
    arms = {
        "modulo": f"SELECT 'modulo' AS algo, c, k, key % k AS instance, {f} AS f FROM val, cfg",
        "universal": f"SELECT 'universal' AS algo, c, k, {slot('k')} AS instance, {f} AS f FROM val, cfg",
        "single": f"SELECT 'single' AS algo, c, k, 0 AS instance, {f} AS f FROM val, cfg",
        "router": f"""SELECT 'router' AS algo, v.c, v.k, coalesce(h.instance, s.instance) AS instance, v.f
          FROM (SELECT key, {f} AS f, c, k, {slot('nb')} AS b FROM val, cfg) v
          LEFT JOIN spots h ON h.c = v.c AND h.kind = 0 AND h.id = v.key LEFT JOIN spots s ON s.c = v.c AND s.kind = 1 AND s.id = v.b""",
        "full_information": "SELECT 'full_information' AS algo, c, best.k, instance, load AS f FROM full_spots JOIN best USING (c) WHERE rn > 0",
    }
    full = f""",
best AS (SELECT DISTINCT c, k FROM cfg),
full_items AS (SELECT c, k, 0 AS kind, key AS id, CAST({f} AS BIGINT) AS load FROM val, best),{schedule_sql("full_items", "full_spots")}""" if "full_information" in algos else ""
    rows = " UNION ALL ".join(arms[a] for a in algos)
    return f"""
WITH RECURSIVE {_source_sql(ks, configs, share)},{schedule_sql("items", "spots")}{full},
loads AS (SELECT algo, c, k, instance, sum(f)::DOUBLE AS load FROM ({rows}) GROUP BY ALL),
measured AS (
  SELECT algo, c, k, round(CASE WHEN sum(load) > 0 THEN 100 * (max(load) * k / sum(load) - 1) ELSE 0 END, 6) AS "lambda",
    round(sqrt(greatest(k * sum(load * load) - sum(load) * sum(load), 0)) / k, 6) AS sigma
  FROM loads GROUP BY algo, c, k
)
SELECT {select} FROM measured"""
