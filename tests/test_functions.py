"""Keys, hashing, scheduling, summaries, measures and closed forms."""

from __future__ import annotations

import random
from collections import Counter

import duckdb
import pytest
from pyspark.sql import functions as F

from skewroute.functions import costs, hashing, metrics, theory
from skewroute.functions.hashing import draw_universal
from skewroute.functions.keys import key_of, md5_sql, with_dictionary_key
from skewroute.operators import heavy
from skewroute.operators.heavy import SpaceSaving, cms_estimate, learn, merge, native_topk
from skewroute.operators.scheduling import HEAVY, Item, brute_force, greedy_schedule
from skewroute.sources import synthetic


def test_hash_agrees_everywhere(spark):
    con = duckdb.connect()
    for seed in range(4):
        h = draw_universal(seed, 37)
        keys = spark.range(1, 200).select(F.col("id"), h.column(F.col("id")).alias("b")).collect()
        want = con.execute(f"SELECT x, {h.sql('x')} FROM range(1, 200) AS r(x)").fetchall()
        assert [(r["id"], r["b"]) for r in keys] == want == [(x, h.value(x)) for x in range(1, 200)]
    w = draw_universal(1, 50, wide=True)
    big = [2**60 + i for i in range(50)]
    got = spark.createDataFrame([(x,) for x in big], "x long").select("x", w.column(F.col("x")).alias("b")).collect()
    assert all(r["b"] == w.value(r["x"]) for r in got)


def test_hash_family_is_two_universal():
    keys, buckets = random.Random(1).sample(range(1, 10**6), 60), 20
    met = pairs = 0
    for seed in range(60):
        h = draw_universal(seed, buckets)
        v = [h.value(x) for x in keys]
        met += sum(v[i] == v[j] for i in range(60) for j in range(i))
        pairs += 60 * 59 // 2
    assert met / pairs <= 1 / buckets * 1.1


def test_keys(spark):
    df = spark.createDataFrame([(0, "a", 2.5), (3, "b", 1.0), (3, None, 1.0)], "i int, s string, d double")
    r = df.select(key_of("i").alias("a"), key_of("i", "i", how="pack", radices=(10, 10)).alias("b"), key_of("s", "d", how="md5_60").alias("c"), key_of("s", how="xxhash64").alias("x")).collect()
    assert [x["a"] for x in r] == [1, 4, 4] and [x["b"] for x in r] == [1, 34, 34] and all(x["c"] > 0 and x["x"] > 0 for x in r)
    assert duckdb.sql(f"SELECT {md5_sql(chr(39) + 'a' + chr(39))}").fetchall()[0][0] == spark.createDataFrame([("a",)], "s string").select(key_of("s", how="md5_60")).first()[0]
    assert [x["key"] for x in with_dictionary_key(df, "s").orderBy("key").collect()] == [1, 2, 3]
    with pytest.raises(ValueError):
        key_of("i", how="none")


def test_greedy_against_the_best():
    at, loads = greedy_schedule([Item(HEAVY, i, x) for i, x in enumerate((5, 4, 3, 3, 3))], 2)
    assert max(loads) == 10 and brute_force((5, 4, 3, 3, 3), 2) == 9
    rng = random.Random(2)
    for _ in range(60):
        k, x = rng.randint(1, 4), [rng.randint(0, 20) for _ in range(rng.randint(1, 8))]
        _, loads = greedy_schedule([Item(HEAVY, i, v) for i, v in enumerate(x)], k)
        assert sum(loads) == sum(x) and max(loads) <= theory.greedy_ratio(k) * brute_force(x, k) + 1e-9
    at, _ = greedy_schedule([Item(1, i, 0) for i in range(6)], 3)
    assert set(at.values()) == {0}
    at, _ = greedy_schedule([Item(1, i, 0) for i in range(6)], 3, zero_buckets="spread")
    assert Counter(at.values()) == {0: 2, 1: 2, 2: 2}


@pytest.mark.parametrize("weighted", [False, True])
def test_space_saving_invariants(weighted):
    rng = random.Random(3)
    for _ in range(40):
        eps = rng.choice((0.5, 0.2, 0.1, 0.05))
        stream = [int(rng.paretovariate(0.8)) % 60 + 1 for _ in range(rng.randint(1, 600))]
        s = SpaceSaving(eps)
        if weighted:
            for i in range(0, len(stream), 50):
                s.update_counts(Counter(stream[i : i + 50]).items())
        else:
            for x in stream:
                s.update(x)
        f, m = Counter(stream), len(stream)
        assert s.total == m == sum(c for _, c, _ in s.entries())
        for key, c, e in s.entries():
            assert c - e <= f[key] <= c and c - f[key] <= eps * m
        assert s.min_count() <= eps * m
        assert {x for x, n in f.items() if n > eps * m} <= {x for x, _, _ in s.entries()}
        if len(f) <= s.capacity:
            assert {k: c for k, c, _ in s.entries()} == dict(f)
        assert s.operations <= m * 16


def test_merged_summaries_keep_bounds():
    rng = random.Random(4)
    for _ in range(30):
        parts = [[int(rng.paretovariate(0.8)) % 80 for _ in range(rng.randint(0, 300))] for _ in range(5)]
        made = []
        for p in parts:
            s = SpaceSaving(0.1)
            for x in p:
                s.update(x)
            made.append(s)
        rng.shuffle(made)
        whole = made[0]
        for s in made[1:]:
            whole = merge(whole, s)
        f, m = Counter(x for p in parts for x in p), sum(map(len, parts))
        assert whole.total == m
        for key, c, e in whole.entries():
            assert c - e <= f[key] <= c and c - f[key] <= 0.1 * m + 1e-9
        assert {x for x, n in f.items() if n > 0.1 * m} <= {x for x, _, _ in whole.entries()}


def test_distributed_learning(spark):
    df = spark.range(4000).select(F.when(F.col("id") % 3 == 0, 7).otherwise(F.col("id")).alias("key"))
    f = 1335
    for order in (None, F.col("key")):
        s = learn(df, 0.05, order)
        key, est, err = s.entries()[0]
        assert s.total == 4000 and key == 7 and est - err <= f <= est <= f + 200
    many = learn(df.repartition(40), 0.05)
    assert many.total == 4000 and many.entries()[0][0] == 7
    assert native_topk(df, 0.1, 0.05)[0][0] == 7
    assert learn(df.limit(0), 0.05).entries() == []
    assert len(df.agg(cms_estimate(df, 0.01)).first()[0]) > 0


def test_measures(spark):
    assert metrics.of_loads([4, 4]) == (0, 0) and metrics.of_loads([8, 0]) == (100, 4) and metrics.of_loads([0, 0]) == (0, 0)
    k, m = 5, 1000.0
    lam, sig = metrics.of_loads([m, 0, 0, 0, 0])
    assert lam == 100 * (k - 1) and abs(sig - m * (k - 1) ** 0.5 / k) < 1e-9
    assert metrics.load_mad([8, 0]) == 4 and metrics.delta(150, 100) == 0.5
    loads = spark.createDataFrame([("a", 3, 0, 6), ("a", 3, 1, 3), ("b", 2, 0, 5), ("b", 2, 1, 5)], "algo string, k long, instance long, load long")
    got = {r["algo"]: (r["lambda"], r["sigma"]) for r in metrics.measured(loads, ["algo", "k"]).collect()}
    want = metrics.of_loads([6, 3, 0])
    assert got["b"] == (0, 0) and all(abs(x - y) < 1e-5 for x, y in zip(got["a"], want))
    v = metrics.load_vector(spark.createDataFrame([(1,), (1,)], "instance long"), "instance", 3)
    assert sorted(map(tuple, v.collect())) == [(0, 0), (1, 2), (2, 0)]


def test_theory():
    assert theory.greedy_ratio(1) == 1 and abs(theory.harmonic(10_000, 2) - 1.6448) < 1e-3
    assert [round(theory.zipf_probability(1, 10_000, a), 3) for a in (1, 2, 3)] == [0.102, 0.608, 0.832]
    for k, mu, theta in ((2, 2, 0.5), (5, 10, 0.2), (4, 100, 0.01), (4, 10, 0.2)):
        safe = theory.in_safe_regime(k, mu, theta)
        assert safe == (mu >= 1 / theta >= k)
        if safe:
            assert theory.overall_bound(k, mu, theta) <= 1 + max(theta, k * theta) + 1e-9
    assert [theory.case_of(*x, 0.1) for x in ((60, 100, 2), (20, 100, 4), (5, 100, 4))] == [1, 2, 3]
    assert abs(theory.learn_bits(10, 2, 0.05, 80_000, 10**6) - 671.5) < 1 and abs(theory.stored_bits(10, 2, 0.1, 10**6) - 598) < 1
    assert theory.heavy_count(0.1, 10_000, 2) >= theory.heavy_count_bound(0.1, 10_000, 2)
    p = theory.suggest_params(5)
    assert theory.in_safe_regime(5, p["mu"], p["theta"])
    assert costs.of_number("quadratic_distinct", 6, 3) == 12 and costs.of_number("linear", 6) == 6


def test_synthetic():
    x = synthetic.zipf_sample(50_000, 2.0)
    assert abs((x == 1).mean() - 0.608) < 0.01 and x.min() == 1 and x.max() <= synthetic.DOMAIN
    label = synthetic.relabel(3)
    assert len(set(label.tolist())) == synthetic.DOMAIN and label.min() >= 1 and label.max() <= 100 * synthetic.DOMAIN


def test_hash_as_sql_function(spark):
    hashing.register_sql(spark)
    h = hashing.draw_universal(5, 97)
    keys = spark.range(-500, 500).withColumn("key", F.xxhash64("id"))
    keys.createOrReplaceTempView("hash_keys")
    got = spark.sql(f"SELECT key, universal_hash(key, {h.a}L, {h.b}L, 97L) AS b FROM hash_keys").collect()
    assert all(r["b"] == h.value(r["key"]) for r in got)
    for x in (0, 1, -1, 2**63 - 1, -(2**63), 123456789):
        assert spark.range(1).select(F.xxhash64(F.lit(x).cast("long"))).first()[0] == hashing.xxhash64_long(x)


def test_count_min_reads(spark):
    keys = spark.range(20_000).select((F.col("id") % 700 * (F.col("id") % 3) + 1).alias("key"))
    sketch, hashes = heavy.count_min(keys, 0.002)
    exact = {r["key"]: r["count"] for r in keys.groupBy("key").count().collect()}
    got = {r["key"]: r["est"] for r in heavy.count_min_read(sketch, hashes, keys.union(spark.createDataFrame([(10**9,)], "key long"))).collect()}
    assert all(got[k] >= f for k, f in exact.items()) and sum(got[k] - f > 0.002 * 20_000 for k, f in exact.items()) <= 0.01 * len(exact) + 1
