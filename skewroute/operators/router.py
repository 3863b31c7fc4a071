"""The skew-aware router: learn, build, route.

Learning counts tuples per hash bucket and summarises the most frequent keys of
a prefix or sample. Building takes the heavy keys' weight out of their buckets
and places both on k instances. Routing looks a key up among the heavy ones and
else takes its bucket's instance: a total function of the key, so all tuples of a
key meet on one instance.

The table has at most k mu + 1 / theta entries, whatever the number of keys. Up
to ``LITERAL_LIMIT`` heavy keys it is a literal in the plan (no join, no shuffle),
a perfect hash table of constant cost a row; beyond, a broadcast join (its size is
bounded by 1 / theta).
"""

from __future__ import annotations

import json
import math
from dataclasses import asdict, dataclass, field, replace

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from skewroute.functions import costs, theory
from skewroute.functions.hashing import UniversalHash, draw_universal, xxhash64_long
from skewroute.operators import heavy as heavy_keys
from skewroute.operators.scheduling import BUCKET, HEAVY, Item, greedy_schedule

LITERAL_LIMIT = 4096
FEW = 8  # heavy keys that are compared one by one


@dataclass(frozen=True)
class RouterParams:
    """``instances`` k, ``theta`` heavy threshold, ``epsilon`` summary precision (theta / 2 if not given), ``mu`` buckets per instance.

    ``theta=1`` in effect switches heavy keys off, ``mu=1`` extra buckets;
    ``use_summary=False`` drops heavy keys altogether. ``count`` takes summary
    estimates or their guaranteed part; ``keep_all_monitored`` isolates every
    monitored key, not only those above the threshold. ``use_buckets=False`` leaves
    the light keys to the plain hash: k buckets, bucket i on instance i.
    """

    instances: int
    theta: float = 0.1
    epsilon: float | None = None
    mu: float = 2.0
    seed: int = 0
    cost: str = "linear"
    zero_buckets: str = "lightest"
    count: str = "estimate"
    keep_all_monitored: bool = False
    use_summary: bool = True
    use_buckets: bool = True
    null_policy: str = "bucket0"
    wide: bool = False

    @property
    def eps(self) -> float:
        return self.theta / 2 if self.epsilon is None else self.epsilon

    @property
    def buckets(self) -> int:
        return math.ceil(self.instances * self.mu) if self.use_buckets else self.instances

    @property
    def in_safe_regime(self) -> bool:
        return theory.in_safe_regime(self.instances, self.mu, self.theta)

    def validate(self) -> RouterParams:
        if self.instances < 1 or not 0 < self.theta <= 1 or self.mu <= 0:
            raise ValueError("instances >= 1, 0 < theta <= 1 and mu > 0 are required")
        if not 0 < self.eps < self.theta:
            raise ValueError("epsilon must lie between 0 and theta")
        if self.cost not in costs.KINDS or self.null_policy not in ("bucket0", "error", "drop"):
            raise ValueError("unknown cost or null policy")
        return self

    def hash(self) -> UniversalHash:
        return draw_universal(self.seed, self.buckets, self.wide)


@dataclass
class Learned:
    """What learning leaves: bucket volumes, distinct keys per bucket (if counted), monitored keys."""

    m: int
    volume: list[int]
    distinct: list[int] | None
    monitored: list[tuple[int, int, int]]


@dataclass
class RoutingModel:
    params: RouterParams
    hash: UniversalHash
    heavy: dict[int, int]
    bucket: list[int]
    table: list[dict] = field(default_factory=list)  # kind, id, load, instance
    version: int = 0

    @property
    def k(self) -> int:
        return self.params.instances

    def value(self, key: int) -> int:
        return self.heavy.get(key, self.bucket[self.hash.value(key)])

    def instance(self, key: Column) -> Column:
        """The instance of a key; null keys by policy ("bucket0" sends them to that of bucket 0)."""
        slot = self.hash.column(key)
        if self.params.null_policy == "error":
            key = F.when(key.isNull(), F.raise_error(F.lit("null grouping key"))).otherwise(key)
        slots = F.array(*[F.lit(j).cast("long") for j in self.bucket])
        out = F.element_at(slots, (F.coalesce(slot, F.lit(0)) + 1).cast("int"))
        key = key.cast("long")
        if 0 < len(self.heavy) <= FEW:
            own = F.lit(None).cast("long")
            for k, j in sorted(self.heavy.items()):
                own = F.when(key == k, F.lit(j).cast("long")).otherwise(own)
            return F.coalesce(own, out)
        if self.heavy:
            shift, keys, values = perfect_table(self.heavy)
            # One literal each, which the optimizer folds to an array.
            longs = lambda x: F.split(F.lit(",".join(map(str, x))), ",").cast("array<bigint>")
            h = F.xxhash64(key)
            size = F.lit(len(keys))
            at = F.pmod(F.pmod(h, size) + F.get(longs(shift), F.pmod(F.shiftright(h, 32), F.lit(len(shift))).cast("int")), size).cast("int")
            out = F.when(F.get(longs(keys), at) == key, F.get(longs(values), at)).otherwise(out)
        return out

    def transform(self, df: DataFrame, key: str = "key", out: str = "instance", lookup: str = "auto") -> DataFrame:
        """``df`` with the instance of each row; ``lookup`` is "literal", "broadcast" or "auto"."""
        if self.params.null_policy == "drop":
            df = df.where(F.col(key).isNotNull())
        if lookup == "literal" or lookup == "auto" and len(self.heavy) <= LITERAL_LIMIT:
            return df.withColumn(out, self.instance(F.col(key)))
        light = replace_heavy(self, {})
        own = df.sparkSession.createDataFrame([(k, j) for k, j in sorted(self.heavy.items())] or [], "heavy_key long, heavy_instance long")
        joined = df.join(F.broadcast(own), F.col(key) == F.col("heavy_key"), "left")
        return joined.withColumn(out, F.coalesce("heavy_instance", light.instance(F.col(key)))).drop("heavy_key", "heavy_instance")

    def sql(self, expr: str) -> str:
        """The routing expression as SQL text (see ``register_sql``)."""
        arms = " ".join(f"WHEN {k} THEN {j}" for k, j in sorted(self.heavy.items()))
        slots = " ".join(f"WHEN {i} THEN {j}" for i, j in enumerate(self.bucket))
        base = f"CASE {self.hash.sql(expr)} {slots} END"
        return f"CASE {expr} {arms} ELSE {base} END" if arms else base

    def register_sql(self, spark: SparkSession, name: str = "route") -> None:
        """A SQL function of the key; the analyzer inlines it into the caller's plan."""
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}(x BIGINT) RETURNS BIGINT RETURN {self.sql('x')}")

    def size_bytes(self) -> int:
        return 8 * (2 * len(self.heavy) + len(self.bucket))

    def told(self) -> dict:
        """The model as plain values (see ``of``); its table of loads stays behind."""
        return {"params": asdict(self.params), "hash": asdict(self.hash), "heavy": sorted(self.heavy.items()), "bucket": self.bucket, "version": self.version}

    @staticmethod
    def of(told: dict) -> RoutingModel:
        return RoutingModel(RouterParams(**told["params"]), UniversalHash(**told["hash"]), {k: j for k, j in told["heavy"]}, list(told["bucket"]), version=told["version"])

    def save(self, spark: SparkSession, path: str) -> None:
        rows = [("heavy", k, j) for k, j in sorted(self.heavy.items())] + [("bucket", i, j) for i, j in enumerate(self.bucket)]
        spark.createDataFrame(rows, "kind string, id long, instance long").coalesce(1).write.mode("overwrite").parquet(f"{path}/table")
        text = json.dumps({"params": asdict(self.params), "hash": asdict(self.hash), "version": self.version})
        spark.createDataFrame([(text,)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/params")

    @staticmethod
    def load(spark: SparkSession, path: str) -> RoutingModel:
        told = json.loads(spark.read.text(f"{path}/params").first()[0])
        rows = spark.read.parquet(f"{path}/table").collect()
        bucket = [r["instance"] for r in sorted((r for r in rows if r["kind"] == "bucket"), key=lambda r: r["id"])]
        heavy = {r["id"]: r["instance"] for r in rows if r["kind"] == "heavy"}
        return RoutingModel(RouterParams(**told["params"]), UniversalHash(**told["hash"]), heavy, bucket, version=told["version"])


def perfect_table(heavy: dict[int, int]) -> tuple[list[int], list[int], list[int]]:
    """(shift, keys, values) so that key k is at (h + shift[(h >> 32) mod len(shift)]) mod len(keys), h its 64-bit hash.

    Groups of keys, largest first, each get the first shift that meets only free
    places; free places hold a key that hashes elsewhere.
    """
    groups, size = max(1, len(heavy) // 2), 2 * len(heavy) + 1
    hashed = {k: xxhash64_long(k) for k in heavy}
    by: dict[int, list[int]] = {}
    for k in sorted(heavy):
        by.setdefault((hashed[k] >> 32) % groups, []).append(k)
    while True:
        shift, at, free = [0] * groups, {}, set(range(size))
        for g in sorted(by, key=lambda g: (-len(by[g]), g)):
            for s in range(size):
                places = [(hashed[k] + s) % size for k in by[g]]
                if len(set(places)) == len(places) and free.issuperset(places):
                    break
            else:
                break
            shift[g] = s
            free.difference_update(places)
            at.update(zip(places, by[g], strict=True))
        if len(at) == len(heavy):
            some = next(iter(at.items()))
            keys = [at.get(i, some[1]) for i in range(size)]
            return shift, keys, [heavy[k] for k in keys]
        size = 2 * size + 1


def replace_heavy(model: RoutingModel, heavy: dict[int, int]) -> RoutingModel:
    return replace(model, heavy=heavy)


def build(params: RouterParams, learned: Learned, h: UniversalHash) -> RoutingModel:
    """Heavy keys out of their buckets, then both onto the instances."""
    k = params.instances
    found = learned.monitored if params.use_summary else []
    if not params.keep_all_monitored:
        found = [x for x in found if x[1] >= params.theta * learned.m]
    found = [(key, est - err if params.count == "guaranteed" else est) for key, est, err in found]
    rest = list(learned.volume)
    kinds = list(learned.distinct) if learned.distinct else [1] * len(rest)
    for key, f in found:
        rest[h.value(key)] -= f
        kinds[h.value(key)] -= 1
    rest = [max(v, 0) for v in rest]  # estimates over-count by up to epsilon m
    cost = lambda v, d=1: costs.of_number(params.cost, v, max(d, 1))
    heavy_cost = "quadratic_naive" if params.cost.startswith("quadratic") else "linear"
    items = [Item(HEAVY, key, costs.of_number(heavy_cost, f)) for key, f in found] + [Item(BUCKET, i, cost(v, d)) for i, (v, d) in enumerate(zip(rest, kinds, strict=True))]
    if params.use_buckets:
        at, _ = greedy_schedule(items, k, params.zero_buckets)
    else:
        at = beside_fixed(items, k)
    table = [{"kind": "heavy" if x.kind == HEAVY else "bucket", "id": x.id, "load": x.load, "instance": at[x.kind, x.id]} for x in items]
    return RoutingModel(params, h, {key: at[HEAVY, key] for key, _ in found}, [at[BUCKET, i] for i in range(len(rest))], table)


def beside_fixed(items: list[Item], k: int) -> dict[tuple[int, int], int]:
    """Bucket i on instance i, heavy keys largest first each to the lightest instance."""
    at = {(x.kind, x.id): x.id for x in items if x.kind == BUCKET}
    loads = [0.0] * k
    for x in items:
        if x.kind == BUCKET:
            loads[x.id] += x.load
    for x in sorted((x for x in items if x.kind == HEAVY), key=lambda x: (-x.load, x.id)):
        j = min(range(k), key=lambda i: (loads[i], i))
        at[HEAVY, x.id] = j
        loads[j] += x.load
    return at


class SkewRouter:
    """Learns a model from rows with a key column."""

    def __init__(self, params: RouterParams, hash: UniversalHash | None = None):
        self.params = params.validate()
        self.hash = (hash or params.hash()).with_buckets(params.buckets)

    def bucket_counts(self, keys: DataFrame) -> DataFrame:
        """(bucket, v, distinct_keys): partial sums first, so each task sends a row a bucket at most."""
        b = self.hash.column(F.col("key"))
        return keys.where(F.col("key").isNotNull()).groupBy(b.alias("bucket")).agg(F.count(F.lit(1)).alias("v"), F.approx_count_distinct("key").alias("distinct_keys"))

    def learn(self, keys: DataFrame, mode: str = "exact", order: Column | None = None) -> Learned:
        """``mode``: "exact" (a histogram), "sequential" (tuple by tuple in ``order``),
        "parallel" (a summary a task, merged) or "native" (the engine's sketch)."""
        keys = keys.where(F.col("key").isNotNull())
        volume = [0] * self.params.buckets
        distinct = [0] * self.params.buckets
        for r in self.bucket_counts(keys).collect():
            volume[r["bucket"]], distinct[r["bucket"]] = r["v"], r["distinct_keys"]
        m = sum(volume)
        if mode == "exact":
            hist = keys.groupBy("key").agg(F.count(F.lit(1)).alias("f"))
            found = [(r["key"], r["f"], 0) for r in heavy_keys.exact_heavy(hist, self.params.theta, m).collect()] if m else []
        elif mode == "native":
            found = heavy_keys.native_topk(keys, self.params.theta, self.params.eps) if m else []
        elif mode in ("sequential", "parallel"):
            if mode == "sequential" and order is None:
                raise ValueError("sequential learning needs an order")
            found = heavy_keys.learn(keys, self.params.eps, order if mode == "sequential" else None).entries()
        else:
            raise ValueError(f"unknown mode: {mode}")
        return Learned(m, volume, distinct, sorted(found, key=lambda x: (-x[1], x[0])))

    def fit(self, keys: DataFrame, mode: str = "exact", order: Column | None = None) -> RoutingModel:
        return build(self.params, self.learn(keys, mode, order), self.hash)


def learn_prefix(df: DataFrame, pos: str, share: float = 0.8) -> tuple[DataFrame, DataFrame]:
    """(learning, validation) parts by a cutoff on an order column, which reaches the scan.

    The cutoff is worked out here, in whole numbers of any size: in the plan, a thousand
    times a position leaves the column's type.
    """
    top = df.agg(F.max(pos)).first()[0]
    if top is None:
        return df.where(F.lit(False)), df.where(F.lit(False))
    thousandfold = round(share * 1000) * (top + 1)
    cut = F.lit(-(-thousandfold // 1000) if isinstance(top, int) else thousandfold / 1000)
    return df.where(F.col(pos) < cut), df.where(F.col(pos) >= cut)


def learn_sample(df: DataFrame, fraction: float, seed: int = 0) -> DataFrame:
    return df.sample(fraction, seed)
