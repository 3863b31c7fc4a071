"""Models, placement, routed operators, experiments and streams."""

from __future__ import annotations

import json
import math
import random
import time

import pytest
from pyspark.sql import functions as F

from skewroute.operators import baselines, routed, topology
from skewroute.operators.router import Learned, RouterParams, RoutingModel, SkewRouter, build, learn_prefix
from skewroute.plans import inspect, simulate
from skewroute.plans.balance import FIXED, Config, evaluate
from skewroute.sources import io
from skewroute.sources.keysets import KEYSETS
from skewroute.streaming import online, windows


@pytest.fixture(scope="module")
def skewed(spark):
    return spark.range(3000).select(F.col("id").alias("pos"), F.when(F.col("id") % 2 == 0, 5).when(F.col("id") % 5 == 0, 11).otherwise(F.col("id") % 97 + 20).alias("key")).cache()


@pytest.mark.parametrize("mode", ["exact", "sequential", "parallel", "native"])
@pytest.mark.parametrize("options", [{}, {"cost": "quadratic_naive"}, {"cost": "quadratic_distinct"}, {"zero_buckets": "spread"}, {"keep_all_monitored": True}, {"count": "guaranteed"}, {"theta": 1.0}, {"mu": 1.0}, {"mu": 2.5}, {"use_summary": False}, {"wide": True}])
def test_every_option_routes_totally(skewed, mode, options):
    if mode in ("sequential", "native") and len(options) and "mu" not in options:
        pytest.skip("crossed with the other modes")
    p = RouterParams(4, **options)
    m = SkewRouter(p).fit(skewed.select("pos", "key"), mode, F.col("pos"))
    got = m.transform(skewed).groupBy("key").agg(F.min("instance").alias("a"), F.max("instance").alias("b")).collect()
    assert all(r["a"] == r["b"] == m.value(r["key"]) and 0 <= r["a"] < 4 for r in got)
    if options.get("theta") != 1.0 and options.get("use_summary", True):
        assert 5 in m.heavy


def test_special_cases(spark, skewed):
    empty = skewed.limit(0)
    for k in (1, 3):
        m = SkewRouter(RouterParams(k)).fit(empty)
        assert m.transform(skewed).select("instance").distinct().count() <= k
    one = spark.range(100).select(F.lit(7).cast("long").alias("key"), F.col("id").alias("pos"))
    m = SkewRouter(RouterParams(5)).fit(one)
    loads = [r["n"] for r in m.transform(one).groupBy("instance").agg(F.count(F.lit(1)).alias("n")).collect()]
    assert loads == [100]
    nulls = spark.createDataFrame([(None,), (3,)], "key long")
    assert m.transform(nulls).where("key is null").first()["instance"] == m.bucket[0]
    assert SkewRouter(RouterParams(2, null_policy="drop")).fit(nulls).transform(nulls).count() == 1
    with pytest.raises(Exception, match="null grouping key"):
        SkewRouter(RouterParams(2, null_policy="error")).fit(nulls).transform(nulls).collect()
    for bad in ({"theta": 0.1, "epsilon": 0.2}, {"theta": 0.0}, {"mu": 0}, {"cost": "x"}):
        with pytest.raises(ValueError):
            RouterParams(2, **bad).validate()


def test_build_clamps_and_agrees():
    h = FIXED.with_buckets(4)
    m = build(RouterParams(2, 0.1), Learned(10, [2, 3, 5, 0], None, [(1, 9, 3)]), h)
    assert all(r["load"] >= 0 for r in m.table) and len(m.bucket) == 4 and m.heavy.keys() == {1}


def test_lookup_forms_agree_and_persist(spark, skewed, tmp_path):
    m = SkewRouter(RouterParams(4, 0.05)).fit(skewed)
    a = m.transform(skewed, lookup="literal").select("pos", "instance")
    b = m.transform(skewed, lookup="broadcast").select("pos", "instance")
    assert a.exceptAll(b).count() == 0
    m.save(spark, str(tmp_path / "m"))
    again = RoutingModel.load(spark, str(tmp_path / "m"))
    assert again.heavy == m.heavy and again.bucket == m.bucket and again.params == m.params
    m.register_sql(spark, "route_t")
    skewed.createOrReplaceTempView("skewed_t")
    c = spark.sql("SELECT pos, route_t(key) AS instance FROM skewed_t")
    assert a.exceptAll(c).count() == 0 and m.size_bytes() < 1000


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_plans_have_one_exchange_and_no_python(skewed):
    m = SkewRouter(RouterParams(4, 0.05)).fit(skewed)
    fresh = skewed.sparkSession.read.parquet("/root/testdata/sf0.001/events.parquet").select(F.col("event_id").alias("pos"), F.col("user_id").alias("key"))
    for df in (routed.group_agg(fresh, m, ["key"], [F.sort_array(F.collect_list("pos"))]), routed.window(m, fresh, ["key"], [F.col("pos")], {"n": lambda w: F.row_number().over(w)})):
        text = plan(df)
        assert text.count("Exchange ") == 1, text
        assert "Python" not in text and "Arrow" not in text
    both = routed.join(fresh, fresh.select("key", F.col("pos").alias("other")), m)
    assert plan(both).count("Exchange ") == 2
    both = routed.join(skewed, skewed.select("key").distinct(), m)
    assert both.count() == 3000
    real = {r["instance"]: r["load"] for r in routed.physical_loads(routed.place(skewed, m)).collect()}
    told = {r["instance"]: r["count"] for r in m.transform(skewed).groupBy("instance").count().collect()}
    assert real == told


def test_key_filter_reaches_the_scan(spark, small):
    frame = spark.read.parquet(f"{small}/events.parquet").select(F.col("event_id").alias("pos"), F.col("user_id").alias("key"))
    learn, _ = learn_prefix(frame, "pos")
    text = plan(learn)
    assert "ReadSchema: struct<event_id:bigint,user_id:bigint>" in text


@pytest.mark.parametrize("kind,step", [("int", 1_500_000), ("long", 1_500_000), ("long", 2**60), ("double", 1_500_000), ("decimal(20,0)", 1_500_000)])
def test_prefix_of_any_positions(spark, kind, step):
    frame = spark.range(6).select((F.col("id") * F.lit(step)).cast(kind).alias("pos"), F.col("id").alias("key"))
    learn, val = learn_prefix(frame, "pos")
    assert sorted(r["key"] for r in learn.collect()) == [0, 1, 2, 3, 4] and [r["key"] for r in val.collect()] == [5]
    learn, val = learn_prefix(frame.where("key < 0"), "pos")
    assert learn.count() == val.count() == 0


def test_baselines(skewed):
    rr = baselines.round_robin(skewed, 4, "pos").groupBy("instance").count().collect()
    assert {r["count"] for r in rr} == {750}
    at = baselines.full_information(skewed, 4)
    assert baselines.with_map(skewed, at, baselines.single(F.col("key"))).where("instance is null").count() == 0
    hist = skewed.groupBy("key").agg(F.count(F.lit(1)).alias("f"))
    assert sum(baselines.scheduled_loads(hist, [4])[4]) == 3000
    for how in ("md5", "xxhash64", "hash", "crc32"):
        assert skewed.where(baselines.hash_mod(F.col("key"), 4, how).between(0, 3)).count() == 3000


def test_floor_and_order_of_methods(spark, small):
    for name, theta in (("zipf2", 0.1), ("grid", 0.1), ("lang", 0.1)):
        got = {(r["algo"], r["k"]): r["lambda"] for r in evaluate(spark, small, name, [Config(k, theta) for k in (2, 5)]).collect()}
        for k in (2, 5):
            assert abs(got["single", k] - 100 * (k - 1)) < 1e-6
            assert got["full_information", k] <= got["router", k] + 5


# ---------------------------------------------------------------- published behaviour

@pytest.fixture(scope="module")
def zipf2(spark):
    return {(r["algo"], r["k"]): r for r in simulate.summary(spark, "", 2.0, 60).collect()}


def test_table_of_fits(spark):
    f = {(r["algo"], r["of"]): (r["slope"], r["intercept"]) for r in simulate.fits(spark, 60).collect()}
    for key, (slope, intercept) in {("full_information", "mean"): (60.7, -100), ("router", "mean"): (60.7, -100), ("router", "worst"): (62, -100), ("single", "mean"): (100, -100), ("universal", "mean"): (60.7, -60.7)}.items():
        assert abs(f[key][0] - slope) < 2.5 and abs(f[key][1] - intercept) < 8, (key, f[key])
    assert f["universal", "worst"][0] > 75


def test_imbalance_and_deviation_against_k(zipf2):
    for k in range(2, 11):
        r, u, full = (zipf2[a, k] for a in ("router", "universal", "full_information"))
        assert abs(r["mean_lambda"] - full["mean_lambda"]) < 0.6
        assert 25 < u["mean_lambda"] - full["mean_lambda"] < 50
        assert abs(zipf2["single", k]["mean_lambda"] - 100 * (k - 1)) < 1e-6
    s = [zipf2["full_information", k]["mean_sigma"] for k in range(2, 11)]
    assert s.index(max(s)) == 2  # k = 4
    one = [zipf2["single", k]["mean_sigma"] for k in range(2, 11)]
    assert one == sorted(one, reverse=True)
    for k in (2, 5):  # the plain hash never beats the router's worst run
        assert round(zipf2["universal", k]["least_sigma"] / 200) >= round(zipf2["router", k]["worst_sigma"] / 200)


def _means(spark, what, runs=25):
    return {(r["algo"], r["alpha"], r["theta"], r["mu"], r["m"]): r for r in simulate.sweep(spark, "", what, runs).collect()}


def test_more_buckets_help_once(spark):
    x = _means(spark, "mu", 60)
    for a in (1.0, 2.0, 3.0):
        v = [x["router", a, 1.0, mu, 80_000]["mean_lambda"] for mu in (1.0, 2.0, 5.0, 10.0)]
        assert v[1] < v[0] and v[0] - v[1] > 0.8 * (v[1] - v[3]) * (a > 1)


def test_heavy_keys_help_from_the_top_probability(spark):
    x = _means(spark, "theta", 60)
    for a, p in ((3.0, 0.8), (2.0, 0.6)):
        full = x["full_information", a, p, 1.0, 80_000]["mean_lambda"]
        assert abs(x["router", a, p, 1.0, 80_000]["mean_lambda"] - full) < 0.5
        assert x["router", a, 1.0, 1.0, 80_000]["mean_lambda"] > full + 5


def test_short_learning_suffices(spark):
    x = _means(spark, "m")
    for a, m in ((3.0, 100), (2.0, 1_000), (1.0, 10_000)):
        assert x["router", a, 0.1, 2.0, m]["mean_sigma"] <= 1.15 * x["router", a, 0.1, 2.0, 80_000]["mean_sigma"] + 30


def test_quadratic_cost(spark):
    naive = {(r["algo"], r["k"]): r for r in simulate.quadratic(spark, "", "quadratic_naive", 30).collect()}
    fixed = {(r["algo"], r["k"]): r for r in simulate.quadratic(spark, "", "quadratic_distinct", 30).collect()}
    assert naive["router", 2]["worst_sigma"] > naive["router", 2]["mean_sigma"]
    assert sum(fixed["router", k]["mean_sigma"] for k in (2, 3, 4)) <= 1.05 * sum(naive["router", k]["mean_sigma"] for k in (2, 3, 4))
    assert naive["router", 5]["mean_sigma"] <= naive["universal", 5]["mean_sigma"]


def test_trace(spark):
    got = {(r["algo"], r["k"]): r["lambda"] for r in evaluate(spark, "/root/testdata/sf0.01", "grid", [Config(k) for k in range(2, 11)]).collect()}
    assert all(got["full_information", k] < 3 for k in (2, 3, 4, 5)) and got["full_information", 10] > got["full_information", 5]
    assert sum(got["router", k] for k in range(2, 11)) < sum(got["modulo", k] for k in range(2, 11))


# ---------------------------------------------------------------- streams

@pytest.mark.parametrize("policy", ["train_only", "route", "buffer"])
def test_online_router(spark, skewed, tmp_path, policy):
    out = []

    def run(files, name):
        got: list = []
        r = online.OnlineRouter(RouterParams(4, 0.1, mu=4.0), 1000, "pos", lambda rows, b: got.extend(rows.select("pos", "instance").collect()), learn_policy=policy, folder=str(tmp_path / name), learning="sequential")
        r.attach(io.replay(spark, skewed, "pos", files, str(tmp_path)), str(tmp_path / f"c{name}")).awaitTermination()
        out.append((sorted(map(tuple, got)), r.model.heavy.keys()))

    run(3, "a")
    run(7, "b")
    assert out[0][0] == out[1][0] and 5 in out[0][1]  # batch sizes do not matter
    assert len(out[0][0]) == (2000 if policy == "train_only" else 3000)


def test_online_router_replays_a_batch(spark, skewed):
    r = online.OnlineRouter(RouterParams(4, 0.1), 2000, "pos", lambda rows, b: None)
    r.on_batch(skewed.where("pos < 1500"), 0)
    r.on_batch(skewed.where("pos >= 1500 and pos < 1800"), 1)
    before = (r.seen, list(r.volume))
    r.on_batch(skewed.where("pos >= 1500 and pos < 1800"), 1)
    assert (r.seen, r.volume) == before and r.model is None
    assert r.finish().k == 4


@pytest.mark.parametrize("policy", ["train_only", "route", "buffer"])
@pytest.mark.parametrize("restart", [False, True])
def test_a_row_goes_out_once_whatever_is_replayed(spark, skewed, tmp_path, policy, restart):
    """Every batch twice, by the same driver or by a new one each time; the sink keeps one table a batch."""
    parts = [(0, 300), (300, 900), (900, 1500), (1500, 2100), (2100, 3000)]

    def run(name, twice):
        kept: dict[int, list] = {}
        make = lambda: online.OnlineRouter(RouterParams(4, 0.1, mu=4.0), 1000, "pos", lambda rows, b: kept.update({b: rows.select("pos", "instance").collect()}), policy, folder=str(tmp_path / name))
        r = make()
        for b, (lo, hi) in enumerate(parts):
            for _ in range(1 + twice):
                r = make() if restart and twice else r
                r.on_batch(skewed.where(f"pos >= {lo} and pos < {hi}"), b)
        return sorted(tuple(x) for v in kept.values() for x in v), r

    once, a = run("once", False)
    again, b = run("again", True)
    assert once == again and a.seen == b.seen == 1000 and a.model.heavy == b.model.heavy and a.model.bucket == b.model.bucket
    assert [p for p, _ in once] == list(range(1000 if policy == "train_only" else 0, 3000))


def test_order_statistic(spark):
    rng = random.Random(2)
    for values in ([rng.randrange(10**12) for _ in range(500)], [7] * 20 + [9] * 3, [rng.random() for _ in range(300)], [-5, 10**15]):
        df = spark.createDataFrame([(x,) for x in values], "x double" if isinstance(values[0], float) else "x long")
        for n in (1, len(values) // 2, len(values)):
            if n:
                assert online.order_statistic(df, "x", n) == sorted(values)[n - 1]


def test_lookup_costs_the_same_with_many_heavy_keys(spark):
    rng = random.Random(1)
    heavy = {rng.choice([1, -1]) * rng.randrange(2**60): rng.randrange(7) for _ in range(2000)}
    m = RoutingModel(RouterParams(7, mu=1.0), FIXED.with_buckets(7), heavy, list(range(7)))
    keys = spark.createDataFrame([(k,) for k in [*heavy, *range(-50, 50), -(2**63), 2**63 - 1]] + [(None,)], "key long")
    for r in m.transform(keys).collect():
        assert r["key"] is None or r["instance"] == m.value(r["key"])
    rows = spark.range(2_000_000).select(F.xxhash64("id").alias("key"))
    few = RoutingModel(RouterParams(7, mu=1.0), FIXED.with_buckets(7), dict(list(heavy.items())[:20]), list(range(7)))

    def took(model):
        best = math.inf
        for _ in range(3):
            t = time.time()
            model.transform(rows).agg(F.sum("instance")).collect()
            best = min(best, time.time() - t)
        return best

    assert took(m) < 4 * took(few) + 0.5


def test_loads_by_size_are_those_of_the_schedule():
    rng = random.Random(3)
    for _ in range(300):
        k = rng.randint(1, 7)
        sizes = {rng.randint(1, 40) ** rng.choice([1, 2]): rng.randint(1, 30) for _ in range(rng.randint(0, 8))}
        items = [s for s, n in sizes.items() for _ in range(n)]
        _, want = baselines.greedy_schedule((baselines.Item(baselines.HEAVY, i, s) for i, s in enumerate(items)), k)
        assert baselines.loads_by_size(list(sizes.items()), k) == sorted(want)
    t = time.time()
    many = [(10**9 - 7 * i, 1) for i in range(2000)] + [(x, 10**7) for x in range(1, 50)]
    assert sum(baselines.loads_by_size(many, 200)) == sum(s * n for s, n in many) and time.time() - t < 20


def test_a_router_for_each_edge(spark, skewed):
    edges = [topology.Edge("read", "count", F.col("key"), RouterParams(4)), topology.Edge("read", "by_day", F.col("pos") % 7 + 1, RouterParams(3, mu=5.0))]
    t = topology.Topology(edges).fit({"read": skewed})
    for e in edges:
        sent = t.send(skewed, e.source, e.target).withColumn("part", F.spark_partition_id())
        per = sent.groupBy("key").agg(F.count_distinct("instance").alias("n"), F.count_distinct("part").alias("p")).agg(F.max("n"), F.max("p")).first()
        assert tuple(per) == (1, 1) and sent.rdd.getNumPartitions() == e.params.instances


def test_light_keys_by_plain_hash(skewed):
    p = RouterParams(4, use_buckets=False)
    m = SkewRouter(p).fit(skewed.select("key"))
    assert m.bucket == [0, 1, 2, 3] and 5 in m.heavy and p.buckets == 4
    light = skewed.where("key > 20")
    assert m.transform(light).where(F.col("instance") != m.hash.column(F.col("key"))).count() == 0


def test_plans_and_checkpoints(spark, skewed, tmp_path):
    grouped = skewed.groupBy("key").count()
    assert inspect.exchanges(grouped) == 1 and inspect.operators(grouped)["HashAggregate"] == 2
    with inspect.cached(grouped) as kept:
        assert kept.storageLevel.useMemory and kept.count() == grouped.count()
    assert not grouped.storageLevel.useMemory
    spark.sparkContext.setCheckpointDir(str(tmp_path))
    assert inspect.exchanges(inspect.checkpointed(grouped)) == 0


def test_late_rows_are_counted(spark, tmp_path):
    path = str(tmp_path / "in")
    for i, hours in enumerate(([0, 1, 50], [51], [2, 3], [60])):  # 2 and 3 come a batch after the watermark has passed 40
        spark.createDataFrame([(h,) for h in hours], "h int").select((F.lit("2024-01-01").cast("timestamp") + F.make_interval(hours="h")).alias("ts"), F.lit(1).alias("instance")).coalesce(1).write.parquet(f"{path}/{i}")
        time.sleep(1.1)  # files are taken in the order of their times
    stream = spark.readStream.schema("ts timestamp, instance int").option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(path)
    q = io.stream_write(windows.windowed(stream, "ts", ["instance"], "1 hour", late="10 hours"), str(tmp_path / "c"), "noop", "update")
    q.awaitTermination()
    assert windows.late_rows(q) == 2


def test_adaptive_router_weighs_what_moving_costs(spark):
    keys = spark.range(1000)
    even = keys.select((F.col("id") % 50 + 1).alias("key"))
    for cost, versions in ((1e9, {0}), (0.01, {0, 1})):
        r = online.AdaptiveRouter(RouterParams(2, 0.2), lambda rows, b: None, lambda_limit=30, window=2, move_cost=cost)
        r.on_batch(even, 0)
        x, y = [k for k in range(1, 51) if r.model.value(k) == 0][:2]  # both become heavy
        drift = keys.select(F.when(F.col("id") % 5 < 2, F.lit(x)).when(F.col("id") % 5 < 4, F.lit(y)).otherwise(F.col("id") % 50 + 1).cast("long").alias("key"))
        for b in (1, 2, 3, 4):
            r.on_batch(drift, b)
        told = json.loads(r.told())
        assert {t["version"] for t in told} == versions and any(t["alarm"] for t in told) and all(t["sigma"] >= 0 for t in told)
        assert all(t["saved"] > t["cost"] for t in told if t["moved"]) and (told[-1]["lambda"] < 30) == (cost < 1)


def test_adaptive_router(spark):
    seen = []
    r = online.AdaptiveRouter(RouterParams(2, 0.2), lambda rows, b: seen.append(rows.count()), lambda_limit=30)
    keys = spark.range(1000)
    r.on_batch(keys.select((F.col("id") % 50 + 1).alias("key")), 0)
    drift = keys.select(F.when(F.col("id") % 5 < 2, 2 + 0 * F.col("id")).when(F.col("id") % 5 < 4, F.lit(3)).otherwise(F.col("id") % 50 + 1).alias("key"))
    for b in (1, 2, 3):
        r.on_batch(drift, b)
    assert seen == [1000] * 4 and r.history[-1]["lambda"] <= 30 + 1e-9 and "lambda" in r.told()


def test_slots_meet_their_partition(spark):
    s = windows.slots(4)
    got = spark.createDataFrame([(x,) for x in s], "slot long").select(F.pmod(F.hash("slot"), F.lit(4))).collect()
    assert [r[0] for r in got] == [0, 1, 2, 3]


def test_sources_and_sinks(spark, skewed, tmp_path):
    m = SkewRouter(RouterParams(3)).fit(skewed)
    rows = m.transform(skewed)
    io.save_routed(rows, str(tmp_path / "r"), ["key"])
    assert spark.read.parquet(str(tmp_path / "r")).where("instance = 1").count() == rows.where("instance = 1").count()
    for fmt in ("csv", "json", "orc"):
        io.write(skewed.select("pos", "key"), str(tmp_path / fmt), format=fmt)
        assert io.read(spark, str(tmp_path / fmt), fmt, "pos long, key long").agg(F.sum("key")).first()[0] == skewed.agg(F.sum("key")).first()[0]
    assert io.values(spark, [(1,)], "x int").count() == 1 and io.rate(spark, 5).isStreaming


def test_every_key_stream_is_positive(spark, small):
    for name, ks in KEYSETS.items():
        r = ks.frame(spark, small).agg(F.min("key"), F.count(F.lit(1))).first()
        assert r[0] >= 1 and r[1] > 0, name
    assert math.ceil(2.5) == Config(1, mu=2.5).buckets
