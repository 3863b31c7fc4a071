"""Quality by co-training: two views of a document teach each other.

The text view sees what is written (square roots of the shares of hashed byte
trigrams); the page view sees metadata and layout (language and source, hashed;
length, shares of character classes, lines, words). Both are logistic models
fitted in numpy. In each round each view labels all documents outside the labelled
sample, and those it is surest of teach the *other* view: of each language, source
and class, a share of the documents it is sure of, which grows to all of them in
the last round. At the end, held-out labels calibrate each view and weigh the two together; the combined model scores every
document.

Only the labelled sample is bounded: ``LABELLED`` documents, those with the smallest
hashed ids. A round is two maps over all documents: the first counts how sure the
views are (a bounded histogram, from which the quotas' limits follow), the second
fits in each task, from common parameters and with the labelled sample beside
the documents taken; the results are averaged by the number of these. Trained
parameters depend on how the input is split; scores for given parameters do not.
Nothing is shuffled but ids of labels, histograms and parameters.

Defined results: without labels of both classes every score is 0.5 and every
document is kept; a null text is empty, null metadata are values of their own;
rows that repeat an id are scored each; several labels of one id are averaged;
other columns do not matter.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skewroute.llm.bitmaps import merged
from skewroute.llm.textkernels import buffers, mix64, text_blocks

LABELLED = 4000
ROUNDS = 4
SURE = 0.95
BINS = 32  # of how sure a view is, a quarter of a logit each
TAKEN = 4096  # documents fitted together in a task
DIM = 2048
SLOTS = 32  # of hashed language and source
LAYOUT = 14


# ---------------------------------------------------------------- views

def text_view(data: np.ndarray, at: np.ndarray) -> np.ndarray:
    """Square roots of the shares of hashed byte trigrams, a row a text."""
    n = len(at) - 1
    buf = data[at[0] : at[-1]].astype(np.uint32)
    rel = at - at[0]
    if len(buf) < 3:
        return np.zeros((n, DIM), np.float32)
    tri = buf[:-2] << np.uint32(16)
    tri |= buf[1:-1] << np.uint32(8)
    tri |= buf[2:]
    tri *= np.uint32(2654435761)
    tri >>= np.uint32(21)  # 11 bits
    size = np.diff(rel)
    slot = np.repeat(np.arange(n) * DIM, size)[: len(tri)] + tri
    # The last two bytes of a text begin no trigram; they go to a place past the end.
    last = np.concatenate([rel[1:] - 1, rel[1:][size > 1] - 2])
    slot[last[(last >= 0) & (last < len(slot))]] = n * DIM
    counts = np.bincount(slot, minlength=n * DIM + 1)[:-1].reshape(n, DIM).astype(np.float32)
    counts *= (1 / np.maximum(size - 2, 1).astype(np.float32))[:, None]
    return np.sqrt(counts, out=counts)


_CLASSES = np.zeros(256, dtype=np.int64)  # 0 other ASCII sign
for _name, _codes in enumerate([range(97, 123), range(65, 91), range(48, 58), b" \t", b"\n", b".,;:!?'-", range(128, 256), range(0, 9)], 1):
    _CLASSES[list(_codes)] = _name


@lru_cache(maxsize=100_000)
def _slot(v: str | None) -> int:
    return sum(b * (j + 1) * 7919 for j, b in enumerate((v or "\0").encode("utf-8", "replace"))) % SLOTS


def page_view(data: np.ndarray, at: np.ndarray, lang: list, source: list) -> np.ndarray:
    """Hashed metadata and layout, a row a text."""
    n = len(at) - 1
    size = np.diff(at)
    buf, rel = data[at[0] : at[-1]], at - at[0]
    kind = _CLASSES[buf]
    counts = np.bincount(np.repeat(np.arange(n) * 9, size) + kind, minlength=n * 9).reshape(n, 9)

    def per_text(mask: np.ndarray) -> np.ndarray:
        total = np.concatenate([[0], np.cumsum(mask)])
        return total[rel[1:]] - total[rel[:-1]]

    shares = counts / np.maximum(size, 1)[:, None]
    lines = counts[:, 5] + 1
    words = per_text((buf == 32) | (buf == 10)) + 1
    same = np.zeros(len(buf), bool)
    same[1:] = (buf[1:] == buf[:-1]) & (kind[1:] != 4)
    repeated = per_text(same) / np.maximum(size, 1)
    out = np.zeros((n, 2 * SLOTS + LAYOUT), np.float32)
    for k, column in enumerate((lang, source)):
        out[np.arange(n), [k * SLOTS + _slot(v) for v in column]] = 1
    layout = np.column_stack([np.log1p(size) / 10, np.log1p(size / words), np.log1p(size / lines) / 5, repeated * 10, np.log1p(lines) / 5])
    out[:, 2 * SLOTS :] = np.concatenate([np.sqrt(shares), layout], axis=1)
    assert rel[-1] == len(buf)
    return out


# ---------------------------------------------------------------- models

@dataclass
class Logistic:
    """A logistic model; classes are weighted to equal shares."""

    weight: np.ndarray
    bias: float = 0.0
    scale: tuple[float, float] = (1.0, 0.0)  # calibration of the logit

    def logit(self, x: np.ndarray) -> np.ndarray:
        return (x @ self.weight + self.bias) * self.scale[0] + self.scale[1]


def sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -50, 50)))


def fit(x: np.ndarray, y: np.ndarray, steps: int = 150, rate: float = 0.1, penalty: float = 1e-4, balanced: bool = True, start: Logistic | None = None) -> Logistic:
    """Full-batch Adam on the (class-balanced) log loss, from ``start`` or zeros."""
    x = x.astype(np.float64) if x.shape[1] < 8 else x
    share = np.array([max((y == 0).mean(), 1e-9), max((y == 1).mean(), 1e-9)])
    w = 0.5 / share[y] if balanced else np.ones(len(y))
    w = w / w.sum()
    p = np.append(start.weight, start.bias).astype(np.float64) if start else np.zeros(x.shape[1] + 1)
    m, v = np.zeros_like(p), np.zeros_like(p)
    for t in range(1, steps + 1):
        r = (sigmoid(x @ p[:-1].astype(x.dtype) + p[-1]) - y) * w
        g = np.append(r.astype(x.dtype) @ x + penalty * p[:-1], r.sum())
        m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
        p -= rate * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-12)
    return Logistic(p[:-1].astype(np.float32), float(p[-1]))


@dataclass
class CoTrained:
    text: Logistic
    page: Logistic
    mix: Logistic
    rounds: list[dict] = field(default_factory=list)

    def scores(self, text: np.ndarray, page: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        a, b = self.text.logit(text), self.page.logit(page)
        return sigmoid(a), sigmoid(b), sigmoid(self.mix.logit(np.column_stack([a, b])))


def _calibrated(model: Logistic, x: np.ndarray, y: np.ndarray) -> Logistic:
    z = model.logit(x)
    spread = max(float(z.std()), 1e-6)
    line = fit((z / spread)[:, None], y, steps=300, rate=0.05, penalty=1e-3, balanced=False)
    return Logistic(model.weight, model.bias, (max(float(line.weight[0]), 1e-3) / spread, line.bias))


def places(logit: np.ndarray, page: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Slot of each document among (class, language and source, bin), and whether the view is sure enough."""
    beyond = np.abs(logit) - np.log(SURE / (1 - SURE))
    level = np.clip((beyond * 4).astype(np.int64), 0, BINS - 1)
    cell = page[:, :SLOTS].argmax(1) * SLOTS + page[:, SLOTS : 2 * SLOTS].argmax(1)
    return ((logit > 0) * CELLS + cell) * BINS + level, beyond >= 0


CELLS = SLOTS * SLOTS


def shares_taken(counts: np.ndarray, part: float) -> np.ndarray:
    """Share of each slot's documents to take: the surest bins first, up to ``part`` of each class and cell of (2, CELLS, BINS)."""
    quota = np.ceil(part * counts.sum(2))
    above = np.cumsum(counts[:, :, ::-1], axis=2)[:, :, ::-1] - counts
    return np.clip((quota[:, :, None] - above) / np.maximum(counts, 1), 0, 1).astype(np.float32)


def finish(views: tuple[np.ndarray, np.ndarray], y: np.ndarray, models: list[Logistic], check: np.ndarray, told: list[dict]) -> CoTrained:
    """Calibrated on the rows ``check``, and weighed together."""
    views = [v[check].astype(np.float32) for v in views]
    done = [_calibrated(models[i], views[i], y[check]) for i in (0, 1)]
    logits = np.column_stack([np.clip(m.logit(v), -12, 12) for m, v in zip(done, views, strict=True)])
    mixed = fit(logits, y[check], steps=400, rate=0.05, penalty=1e-3, balanced=False)
    weight = np.maximum(mixed.weight, 0.02)
    return CoTrained(done[0], done[1], Logistic(weight, mixed.bias), told)


# ---------------------------------------------------------------- on Spark

def _columns(docs: DataFrame, id_col: str, text_col: str, lang_col: str, source_col: str) -> DataFrame:
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"), F.col(lang_col).cast("string").alias("lang"), F.col(source_col).cast("string").alias("source"))


def _views(part: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
    data, at = buffers(part.column(1))
    return text_view(data, at), page_view(data, at, part.column(2).to_pylist(), part.column(3).to_pylist())


def _order(c: str):
    return [F.xxhash64(F.col(c), F.lit(11)), F.col(c)]


def fit_model(docs: DataFrame, labels: DataFrame, label_col: str = "quality", labelled: int = LABELLED, rounds: int = ROUNDS, *, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", source_col: str = "source") -> CoTrained | None:
    """A model from a bounded sample of labels and all other documents; None without labels of both classes."""
    rows = _columns(docs, id_col, text_col, lang_col, source_col)
    known = labels.where(F.col("doc_id").isNotNull() & F.col(label_col).isNotNull()).groupBy("doc_id").agg((F.avg(label_col) >= 0.5).cast("int").alias("y"))
    have = rows.select("doc_id").where("doc_id is not null").distinct()
    first = known.join(have, "doc_id", "left_semi").orderBy(*_order("doc_id")).limit(labelled)
    # Bounded by its parameter, whatever the tables' size.
    chosen = docs.sparkSession.createDataFrame([tuple(r) for r in first.collect()], "doc_id long, y int")

    def describe(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for part in text_blocks(b, 1, 1 << 20):
                t, p = _views(part)
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(4), pa.array([x.astype(np.float16).tobytes() for x in t], pa.binary()), pa.array([x.tobytes() for x in p], pa.binary())], ["doc_id", "y", "t", "p"])

    sample = rows.join(F.broadcast(chosen), "doc_id").select("doc_id", "text", "lang", "source", "y").mapInArrow(describe, "doc_id bigint, y int, t binary, p binary").collect()
    sample.sort(key=lambda r: (mix64(np.array([r["doc_id"]], np.int64).view(np.uint64))[0], bytes(r["t"])))
    y = np.array([r["y"] for r in sample], dtype=np.int64)
    # The text view stays in half precision, as it came: the driver's largest table.
    t = np.frombuffer(b"".join(r["t"] for r in sample), np.float16).reshape(-1, DIM)
    p = np.frombuffer(b"".join(r["p"] for r in sample), np.float32).reshape(-1, 2 * SLOTS + LAYOUT)
    sample_ids = np.unique([r["doc_id"] for r in sample])
    del sample
    if len(np.unique(y)) < 2:
        return None
    held = np.arange(len(y)) % 5 == 4
    if len(np.unique(y[held])) < 2 or len(np.unique(y[~held])) < 2:
        held[:] = False
    views, own = (t, p), ~held
    models = [fit(v[own].astype(np.float32), y[own]) for v in views]
    beside = docs.sparkSession.sparkContext.broadcast((sample_ids, t[own], p[own], y[own]))
    told = []
    for r in range(rounds):
        models, news = _exchange(rows, beside, models, (r + 1) / rounds)
        told.append({"round": r} | news)
    beside.destroy()
    return finish(views, y, models, held if held.any() else np.ones(len(y), bool), told)


def _others(batches: Iterator[pa.RecordBatch], sample_ids: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(number for the draw, text view, page view) of the documents outside the sample."""
    for b in batches:
        for part in text_blocks(b, 1, 1 << 20):
            null = np.asarray(part.column(0).is_null())
            ids = np.asarray(pa.compute.fill_null(part.column(0), 0))
            free = null | ~np.isin(ids, sample_ids)
            if free.any():
                part = part.filter(pa.array(free))
                yield ids[free], *_views(part)


def _exchange(rows: DataFrame, beside, models: list[Logistic], part: float) -> tuple[list[Logistic], dict]:
    """One round: models after each view has learned from the other's surest labels, and how many these were."""
    sc = rows.sparkSession.sparkContext
    now = sc.broadcast(models)
    size = 2 * CELLS * BINS

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        n = np.zeros(2 * size, np.int64)
        for _, *views in _others(batches, beside.value[0]):
            for teacher in (0, 1):
                slot, sure = places(now.value[teacher].logit(views[teacher]), views[1])
                np.add.at(n, teacher * size + slot[sure], 1)
        slot = np.flatnonzero(n)
        yield pa.RecordBatch.from_arrays([pa.array(slot), pa.array(n[slot])], ["slot", "n"])

    n = np.zeros(2 * size, np.int64)
    for slot, x in rows.mapInArrow(count, "slot bigint, n bigint").groupBy("slot").agg(F.sum("n")).collect():
        n[slot] = x
    counts = n.reshape(2, 2, CELLS, BINS)
    limits = sc.broadcast([shares_taken(c, part).ravel() for c in counts])
    cells = [int(c.any((0, 2)).sum()) for c in counts]
    width, pieces = [len(m.weight) + 2 for m in models], 10

    def learn(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, text, page, y = beside.value
        known = [text, page]
        mine, taken = list(now.value), [0, 0]
        held: list[list[tuple[np.ndarray, np.ndarray]]] = [[], []]

        def step(i: int) -> None:
            x, label = (np.concatenate(v) for v in zip(*held[i], strict=True))
            some = np.random.default_rng(taken[i]).permutation(len(y))[: max(len(label) // 2, 256)]
            mine[i] = fit(np.concatenate([known[i][some].astype(np.float32), x.astype(np.float32)]), np.concatenate([y[some], label]), steps=20, rate=0.03, start=mine[i])
            taken[i] += len(label)
            held[i] = []

        for number, *views in _others(batches, ids):
            draw = mix64(mix64(number.view(np.uint64)) + np.uint64(17)) / 2.0**64
            for teacher in (0, 1):
                slot, sure = places(now.value[teacher].logit(views[teacher]), views[1])
                best = np.flatnonzero(sure & (draw < limits.value[teacher][slot]))
                other = 1 - teacher
                if len(best):
                    held[other].append((views[other][best].astype(np.float16 if other == 0 else np.float32), slot[best] // (CELLS * BINS)))
                    if sum(len(x[1]) for x in held[other]) >= TAKEN:
                        step(other)
        for i in (0, 1):
            if held[i]:
                step(i)
        if any(taken):
            x = np.concatenate([np.append(np.append(m.weight.astype(np.float64), m.bias) * k, float(k)) for m, k in zip(mine, taken, strict=True)])
            x = np.append(x, np.zeros(-len(x) % pieces)).reshape(pieces, -1)
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(pieces, dtype=np.int32)), pa.array([v.tobytes() for v in x], pa.binary())], ["block", "v"])

    total = merged(rows.mapInArrow(learn, "block int, v binary"), np.float64, np.float64, np.add, pieces)
    out, got, at = list(models), [0, 0], 0
    for i in (0, 1):
        mean = total[at : at + width[i]]
        at += width[i]
        if len(mean) and mean[-1]:
            got[i] = int(mean[-1])
            out[i] = Logistic((mean[:-2] / mean[-1]).astype(np.float32), float(mean[-2] / mean[-1]))
    now.destroy()
    limits.destroy()
    return out, {"to_text": got[0], "to_page": got[1], "cells": cells}


def score_documents(docs: DataFrame, model: CoTrained | None, threshold: float = 0.5, *, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", source_col: str = "source") -> DataFrame:
    """(doc_id, text_score, page_score, quality_score, keep) of every row."""
    rows = _columns(docs, id_col, text_col, lang_col, source_col)
    known = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = known.value
        for b in batches:
            for part in text_blocks(b, 1, 1 << 20):
                a, c, q = (x.astype(np.float64) for x in m.scores(*_views(part))) if m else (np.full(part.num_rows, 0.5),) * 3
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(a), pa.array(c), pa.array(q), pa.array(q >= threshold)], ["doc_id", "text_score", "page_score", "quality_score", "keep"])

    return rows.mapInArrow(run, "doc_id bigint, text_score double, page_score double, quality_score double, keep boolean")


def keep_good(docs: DataFrame, model: CoTrained | None, threshold: float = 0.5, **names) -> DataFrame:
    """The rows of ``docs`` that the model does not reject."""
    if model is None:
        return docs
    known = docs.sparkSession.sparkContext.broadcast(model)
    cols = [names.get(f"{c}_col", c) for c in ("doc_id", "text", "lang", "source")]
    place = [docs.columns.index(c) for c in cols[1:]]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for part in text_blocks(b, place[0], 1 << 20):
                data, at = buffers(part.column(place[0]))
                views = text_view(data, at), page_view(data, at, *(part.column(i).to_pylist() for i in place[1:]))
                yield part.filter(pa.array(known.value.scores(*views)[2] >= threshold))

    return docs.mapInArrow(run, docs.schema)
