"""The router on a stream: learn on the first m tuples, build once, then route.

State (tuples seen, bucket volumes, summary, model) is written to a folder that
outlives the driver, under the number of the batch that first meets it. A
replayed batch, also one of a new driver, starts from the state it first met.
Rows that wait for the model are kept there too, by batch, so that a replay
overwrites them. The batch that reaches m is split by the order column, which makes
the result independent of batch sizes. The sink gets one table a batch and must
be idempotent by its number: a row that comes in goes out once, whatever is
replayed.
"""

from __future__ import annotations

import json
from collections import deque
from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from skewroute.functions import metrics
from skewroute.operators import baselines
from skewroute.operators.heavy import SpaceSaving, learn, merge
from skewroute.operators.router import Learned, RouterParams, RoutingModel, SkewRouter, build

SLICES = 1024


def order_statistic(rows: DataFrame, order: str, n: int):
    """The smallest value of a numeric column up to which n rows lie, by counts over ever smaller ranges (no sort)."""
    low, high = rows.agg(F.min(order), F.max(order)).first()
    before = 0
    while low < high:
        width = (high - low) / SLICES if isinstance(low, float) else max(1, -(-(high - low + 1) // SLICES))
        mid = low + (high - low) / 2
        if isinstance(low, float) and (width == 0 or mid in (low, high)):
            return high
        here = rows.where((F.col(order) >= F.lit(low)) & (F.col(order) <= F.lit(high)))
        counts = {r["s"]: (r["n"], r["a"], r["z"]) for r in here.groupBy(F.floor((F.col(order) - F.lit(low)) / F.lit(width)).alias("s")).agg(F.count(F.lit(1)).alias("n"), F.min(order).alias("a"), F.max(order).alias("z")).collect()}
        for s in sorted(counts):
            if before + counts[s][0] >= n:
                low, high = counts[s][1:]
                break
            before += counts[s][0]
    return low


class OnlineRouter:
    """``sink(rows, batch)`` gets routed rows. ``learn_policy``: "train_only", "route" or "buffer".

    ``folder`` (one that all executors share) holds the state; without one, state
    lives with the driver, and "buffer" is not possible. ``learning``: "parallel"
    (a summary a task, merged) or "sequential" (tuple by tuple, in one task).
    """

    def __init__(self, params: RouterParams, m: int, order: str, sink: Callable[[DataFrame, int], None], learn_policy: str = "train_only", fallback: str = "modulo", folder: str | None = None, learning: str = "parallel"):
        if learn_policy == "buffer" and not folder:
            raise ValueError("held rows need a folder")
        self.params, self.m, self.order, self.sink = params.validate(), m, order, sink
        self.learn_policy, self.fallback, self.folder, self.learning = learn_policy, fallback, folder, learning
        self.router = SkewRouter(params)
        self.seen = 0
        self.volume = [0] * params.buckets
        self.summary = SpaceSaving(params.eps)
        self.model: RoutingModel | None = None
        self.held: list[int] = []  # batches whose rows wait
        self._before: dict[int, str] = {}

    # ------------------------------------------------------------ state

    def state(self) -> str:
        return json.dumps({"seen": self.seen, "volume": self.volume, "summary": self.summary.entries(), "total": self.summary.total, "held": self.held, "model": self.model and self.model.told()})

    def restore(self, text: str) -> None:
        x = json.loads(text)
        self.seen, self.volume, self.held = x["seen"], x["volume"], x["held"]
        self.summary = SpaceSaving.of(self.params.eps, [tuple(e) for e in x["summary"]], x["total"])
        self.model = RoutingModel.of(x["model"]) if x["model"] else None

    def _start(self, spark: SparkSession, batch: int) -> None:
        """Go to the state that this batch first met, or write the one it meets now."""
        if batch in self._before:
            self.restore(self._before[batch])
            return
        if self.folder and (known := _read(spark, f"{self.folder}/state-{batch}")) is not None:
            self.restore(known)
        elif self.folder and not self._before and (last := _latest(spark, self.folder, batch)) is not None:
            self.restore(last)  # a new driver goes on where the last one ended
        if self.folder and self.model is None:
            _write(spark, f"{self.folder}/state-{batch}", self.state())
        self._before = {b: x for b, x in self._before.items() if b >= batch - 1} | {batch: self.state()}

    # ------------------------------------------------------------ learning

    def _learn(self, rows: DataFrame) -> None:
        for r in self.router.bucket_counts(rows).collect():
            self.volume[r["bucket"]] += r["v"]
        s = learn(rows, self.params.eps, F.col(self.order) if self.learning == "sequential" else None)
        self.summary = merge(self.summary, s) if self.summary.total else s
        self.seen += s.total

    def finish(self) -> RoutingModel:
        """Build now, also if fewer than m tuples came."""
        if self.model is None:
            self.model = build(self.params, Learned(self.seen, self.volume, None, self.summary.entries()), self.router.hash)
        return self.model

    def _held_path(self, batch: int) -> str:
        return f"{self.folder}/held/batch={batch}"

    def on_batch(self, rows: DataFrame, batch: int) -> None:
        spark = rows.sparkSession
        self._start(spark, batch)
        learning = self.model is None
        out = self.model.transform(rows) if self.model else self._learning_batch(rows.persist(), batch)
        if out is not None:
            self.sink(out, batch)
        if self.folder and learning:  # with a model, the state stays as it is
            _write(spark, f"{self.folder}/after-{batch}", self.state())
        rows.unpersist()

    def _learning_batch(self, rows: DataFrame, batch: int) -> DataFrame | None:
        """Learn from a batch; what goes out of it now, in one table."""
        left, n = self.m - self.seen, rows.count()
        if n <= left:
            part, rest = rows, None
        else:  # up to the tuple that completes the learning set, by order
            edge = F.lit(order_statistic(rows, self.order, left))
            part, rest = rows.where(F.col(self.order) <= edge), rows.where(F.col(self.order) > edge)
        self._learn(part)
        out: list[DataFrame] = []
        if self.learn_policy == "route":
            key, k = F.col("key"), self.params.instances
            where = baselines.modulo(key, k) if self.fallback == "modulo" else self.router.hash.with_buckets(k).column(key)
            out.append(part.withColumn("instance", where))
        elif self.learn_policy == "buffer":
            part.write.mode("overwrite").parquet(self._held_path(batch))
            self.held = [*(b for b in self.held if b != batch), batch]
        if self.seen >= self.m:
            self.finish()
            if self.folder:
                replace(self.model, version=batch).save(rows.sparkSession, f"{self.folder}/model-{batch}")
            if self.held:
                waited = rows.sparkSession.read.schema(part.schema).parquet(*map(self._held_path, self.held))
                out.append(self.model.transform(waited))
                self.held = []
            if rest is not None:
                out.append(self.model.transform(rest))
        total = None
        for x in out:
            total = x if total is None else total.unionByName(x)
        return total

    def attach(self, stream: DataFrame, checkpoint: str, **trigger):
        """A started query; by default it takes what the stream has now and ends."""
        return stream.writeStream.foreachBatch(self.on_batch).option("checkpointLocation", checkpoint).trigger(**(trigger or {"availableNow": True})).start()


def _write(spark: SparkSession, path: str, text: str) -> None:
    spark.createDataFrame([(text,)], "value string").coalesce(1).write.mode("overwrite").text(path)


def _read(spark: SparkSession, path: str) -> str | None:
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    # Only a folder with its success mark was written to the end.
    done = spark._jvm.org.apache.hadoop.fs.Path(f"{path}/_SUCCESS")
    if not p.getFileSystem(spark._jsc.hadoopConfiguration()).exists(done):
        return None
    return spark.read.text(path).first()[0]


def _latest(spark: SparkSession, folder: str, batch: int) -> str | None:
    """The state after the last batch before this one that was written to the end."""
    p = spark._jvm.org.apache.hadoop.fs.Path(folder)
    fs = p.getFileSystem(spark._jsc.hadoopConfiguration())
    names = [x.getPath().getName() for x in fs.listStatus(p)] if fs.exists(p) else []
    for n in sorted((int(n[6:]) for n in names if n.startswith("after-")), reverse=True):
        if n < batch and (text := _read(spark, f"{folder}/after-{n}")) is not None:
            return text
    return None


class AdaptiveRouter:
    """Watches imbalance and deviation over a window of batches, raises an alarm and decides on a new model.

    A new model moves keys, and their state with them. It replaces the running one
    only if what it saves pays for that: the fullest instance's rows a batch, over
    ``horizon`` batches, against ``move_cost`` rows for each row's worth of state
    that changes its instance. A new version counts for batches after it.
    """

    def __init__(self, params: RouterParams, sink: Callable[[DataFrame, int], None], lambda_limit: float = 50.0, window: int = 1, horizon: int = 100, move_cost: float = 1.0):
        self.params, self.sink, self.limit, self.horizon, self.move_cost = params, sink, lambda_limit, horizon, move_cost
        self.model: RoutingModel | None = None
        self.recent: deque[list[int]] = deque(maxlen=window)
        self.history: list[dict] = []

    def _loads(self, rows: DataFrame, model: RoutingModel) -> list[int]:
        return [r["load"] for r in metrics.load_vector(model.transform(rows), "instance", self.params.instances).orderBy("instance").collect()]

    def on_batch(self, rows: DataFrame, batch: int) -> None:
        rows = rows.persist()
        if self.model is None:
            self.model = SkewRouter(self.params).fit(rows.select("key"), "parallel")
        self.sink(self.model.transform(rows), batch)
        self.recent.append(self._loads(rows, self.model))
        now, sigma = metrics.of_loads([sum(x) for x in zip(*self.recent, strict=True)])
        told = {"batch": batch, "lambda": now, "sigma": sigma, "version": self.model.version, "alarm": now > self.limit, "moved": 0, "saved": 0.0, "cost": 0.0}
        if told["alarm"]:
            new = SkewRouter(self.params).fit(rows.select("key"), "parallel")
            saved = self.horizon * (max(self.recent[-1]) - max(self._loads(rows, new)))
            by_key = rows.where(F.col("key").isNotNull()).groupBy("key").agg(F.count(F.lit(1)).alias("n"))
            change = by_key.where(self.model.instance(F.col("key")) != new.instance(F.col("key"))).agg(F.count(F.lit(1)), F.sum("n")).first()
            told |= {"saved": float(saved), "cost": self.move_cost * (change[1] or 0)}
            if saved > told["cost"]:
                told["moved"] = change[0]
                self.model = replace(new, version=self.model.version + 1)
                self.recent.clear()
        self.history.append(told)
        rows.unpersist()

    def told(self) -> str:
        return json.dumps(self.history)
