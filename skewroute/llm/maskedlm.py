"""Masked pseudo-likelihood scoring with a bidirectional window network, trained in numpy.

A token is predicted from the ``SIDE`` tokens before and after it, never from
itself: their vectors go through one tanh layer to a two-part softmax, first
over ``PARTS`` groups and then, given the group, over ``PARTS`` places in it. A
document's score is the sum over its tokens of the logarithm of the probability
given both sides.

Tokens are the most frequent words of the whole corpus, counted over all
documents; rarer words fall into hashed classes of their own. Such a word's
probability is that of its class, by the network, times its own in the class, by
the counts of the whole corpus: n / (N + D) for a word counted n times in a class
of N words, D of them different. The rest, D / (N + D), is kept for unseen words
and spread evenly over the 2^56 word hashes of a class. Probabilities of words
(known by their 64-bit hashes) thus sum to one. Training predicts every position
of every document once: a hash deals the positions to the ``ROUNDS`` rounds. In
each, tasks run stochastic gradient steps over their part from common parameters,
and the results are averaged by the number of positions; what is sent grows with the number of tasks, that is, with the
corpus, but what the driver gets has the model's fixed size.

Defined results: null and empty texts, and texts without words, have no tokens,
a score of 0.0 and a null mean; ties in frequency go by hash; repeated rows are
scored alike; a null id stays null; other columns do not matter. Trained
parameters depend on how the input is split; scores for given parameters do not.

Scale: words are counted with partial sums in each task; each pass is a map
over rows. Broadcast are the vocabulary and the parameters, both of fixed size.
Counts of rarer words stay a table. Scoring deals texts to chunks, joins the
different rare words of each chunk to that table, and takes them back to the
chunk's texts, which by then are lists of places among these words.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skewroute.llm.bitmaps import merged
from skewroute.llm.common import materialize
from skewroute.llm.textkernels import mix64, words

SIDE = 2
PARTS = 64
TOKENS = PARTS * PARTS
RARE = 256  # classes of rarer words
PAD = TOKENS
WIDTH = 12
HIDDEN = 32
BATCH = 2048
ROUNDS = 2
RATE = 0.01
CHUNK = 1 << 21  # rare words scored together

_SHAPES = {"vec": (TOKENS + 1, WIDTH), "w1": (2 * SIDE * WIDTH, HIDDEN), "b1": (HIDDEN,), "wg": (HIDDEN, PARTS), "bg": (PARTS,), "wp": (HIDDEN, PARTS), "bp": (PARTS, PARTS)}


# ---------------------------------------------------------------- tokens

def word_counts(texts: DataFrame) -> DataFrame:
    """(word hash, n) over all documents."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys, sums = np.zeros(0, np.uint64), np.zeros(0, np.int64)
        held: list[np.ndarray] = []
        size = 0

        def fold():
            nonlocal keys, sums, held, size
            k, n = np.unique(np.concatenate(held), return_counts=True)
            both = np.concatenate([keys, k])
            u, inv = np.unique(both, return_inverse=True)
            keys, sums = u, np.bincount(inv, weights=np.concatenate([sums, n]), minlength=len(u)).astype(np.int64)
            held, size = [], 0

        for b in batches:
            for _, _, h in words(b.column(0), lower=True):
                held.append(h)
                size += len(h)
                if size > 4_000_000:
                    fold()
                    if len(keys) > 2_000_000:  # hand over what has gathered; sums go on elsewhere
                        yield pa.RecordBatch.from_arrays([pa.array(keys.view(np.int64)), pa.array(sums)], ["h", "n"])
                        keys, sums = np.zeros(0, np.uint64), np.zeros(0, np.int64)
        if held:
            fold()
        if len(keys):
            yield pa.RecordBatch.from_arrays([pa.array(keys.view(np.int64)), pa.array(sums)], ["h", "n"])

    return texts.select("text").mapInArrow(count, "h bigint, n bigint").groupBy("h").agg(F.sum("n").alias("n"))


def most_frequent(counts: DataFrame, k: int, partitions: int) -> DataFrame:
    """The k rows (h, n) with the largest n, ties by h: heads of partitions in a tree, so that few ever meet."""

    def heads(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        h, n = np.zeros(0, np.int64), np.zeros(0, np.int64)
        for b in batches:
            h, n = (np.concatenate([x, np.asarray(c)]) for x, c in zip((h, n), b.columns, strict=True))
            if len(h) > 4 * k:
                best = np.lexsort((h, -n))[:k]
                h, n = h[best], n[best]
        best = np.lexsort((h, -n))[:k]
        yield pa.RecordBatch.from_arrays([pa.array(h[best]), pa.array(n[best])], ["h", "n"])

    while partitions > 16:
        partitions = max(16, partitions // 16)
        counts = counts.mapInArrow(heads, "h bigint, n bigint").repartition(partitions)
    return counts.orderBy(F.col("n").desc(), "h").limit(k)


@dataclass
class Vocabulary:
    """Sorted hashes of the tokens, and counts of all words: (h, n), and sums over the rare ones of each class."""

    known: np.ndarray
    counts: DataFrame
    words: np.ndarray
    different: np.ndarray


def vocabulary(texts: DataFrame) -> Vocabulary:
    """At most TOKENS - RARE tokens; all other words by their classes."""
    dealt = int(texts.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    counts = materialize(word_counts(texts), "masked-words")
    top = np.array(most_frequent(counts, TOKENS - RARE, dealt).collect(), dtype=np.int64).reshape(-1, 2)
    n, different = np.zeros(RARE, np.int64), np.zeros(RARE, np.int64)
    for c, a, b in counts.groupBy(F.col("h").bitwiseAND(RARE - 1).alias("c")).agg(F.sum("n"), F.count(F.lit(1))).collect():
        n[c], different[c] = a, b
    np.subtract.at(n, top[:, 0] & (RARE - 1), top[:, 1])
    np.subtract.at(different, top[:, 0] & (RARE - 1), 1)
    return Vocabulary(np.sort(top[:, 0].view(np.uint64)) if len(top) else np.zeros(0, np.uint64), counts, n, different)


def log_in_class(h: np.ndarray, n: np.ndarray, words: np.ndarray, different: np.ndarray) -> np.ndarray:
    """log P(word | class) of rare words counted n times; 0 is an unseen word."""
    c = h & (RARE - 1)
    total = np.maximum(words + different, 1)
    unseen = np.log(np.maximum(different, 1) / total) - np.log(2.0**64 / RARE)
    return np.where(n > 0, np.log(np.maximum(n, 1)) - np.log(total)[c], unseen[c])


def token_ids(h: np.ndarray, known: np.ndarray | Vocabulary) -> np.ndarray:
    """Token of each word hash: its rank among the known hashes, or a class of rare words."""
    if isinstance(known, Vocabulary):
        known = known.known
    if not len(known):
        return (TOKENS - RARE + (h % np.uint64(RARE))).astype(np.int32)
    at = np.minimum(np.searchsorted(known, h), len(known) - 1)
    return np.where(known[at] == h, at, TOKENS - RARE + (h % np.uint64(RARE)).astype(np.int64)).astype(np.int32)


def windows(ids: np.ndarray, counts: np.ndarray, at: np.ndarray | None = None) -> np.ndarray:
    """The tokens around the positions ``at`` (or all), (positions, 2 SIDE); PAD beyond the text's ends."""
    end = np.cumsum(counts)
    if at is None:
        at = np.arange(len(ids))
        text = np.repeat(np.arange(len(counts)), counts)
    else:
        text = np.searchsorted(end, at, side="right")
    begin, end = (end - counts)[text], end[text]
    out = np.empty((len(at), 2 * SIDE), dtype=np.int32)
    padded = np.append(ids, np.full(SIDE, PAD, ids.dtype))
    for k, step in enumerate([*range(-SIDE, 0), *range(1, SIDE + 1)]):
        p = at + step
        out[:, k] = np.where((p >= begin) & (p < end), padded[p], PAD)
    return out


# ---------------------------------------------------------------- network

def fresh_parameters(seed: int = 0) -> dict[str, np.ndarray]:
    rng = np.random.default_rng(seed)
    scale = {"vec": 0.1, "w1": 1 / np.sqrt(2 * SIDE * WIDTH), "wg": 0.1, "wp": 0.1}
    return {k: (rng.standard_normal(s) * scale.get(k, 0)).astype(np.float32) for k, s in _SHAPES.items()}


def flat(p: dict[str, np.ndarray]) -> np.ndarray:
    return np.concatenate([p[k].ravel() for k in _SHAPES])


def shaped(x: np.ndarray) -> dict[str, np.ndarray]:
    out, at = {}, 0
    for k, s in _SHAPES.items():
        n = int(np.prod(s))
        out[k] = x[at : at + n].reshape(s).astype(np.float32)
        at += n
    return out


def positions_of_round(h: np.ndarray, counts: np.ndarray, r: int, rounds: int) -> np.ndarray:
    """The positions that round ``r`` predicts; each position is in one round, whatever block its text lies in."""
    place = np.arange(len(h)) - np.repeat(np.cumsum(counts) - counts, counts)
    return np.flatnonzero(mix64(place.astype(np.uint64) + h) % np.uint64(rounds) == r)


def _softmax(z: np.ndarray, tame: bool) -> np.ndarray:
    """In place; logits known to be ``tame`` need no shift before exp."""
    if not tame:
        z -= z.max(1, keepdims=True)
    np.exp(z, out=z)
    z /= z @ np.ones((z.shape[1], 1), z.dtype)
    return z


def _is_tame(p: dict) -> bool:
    """Hidden units lie within 1, which bounds the logits."""
    return max(np.abs(p["wg"]).sum(0).max() + np.abs(p["bg"]).max(), np.abs(p["wp"]).sum(0).max() + np.abs(p["bp"]).max()) < 80


def _log_softmax(z: np.ndarray) -> np.ndarray:
    z = z - z.max(1, keepdims=True)
    return z - np.log(np.exp(z).sum(1, keepdims=True))


def hidden(p: dict, around: np.ndarray) -> np.ndarray:
    return np.tanh(p["vec"][around].reshape(len(around), -1) @ p["w1"] + p["b1"])


def log_probability(p: dict, around: np.ndarray, token: np.ndarray) -> np.ndarray:
    """log P(token | both sides) of each position."""
    out = np.empty(len(token), dtype=np.float64)
    # The first layer's product with each token's vector, once for each side position.
    ahead = [p["vec"] @ p["w1"][k * WIDTH : (k + 1) * WIDTH] for k in range(2 * SIDE)]
    ahead[0] = ahead[0] + p["b1"]
    tame = _is_tame(p)
    for lo in range(0, len(token), 2048):
        s = slice(lo, lo + 2048)
        t, a = token[s], around[s]
        group, place, at = t // PARTS, t % PARTS, np.arange(len(t))
        h = ahead[0][a[:, 0]]
        for k in range(1, 2 * SIDE):
            h += ahead[k][a[:, k]]
        np.tanh(h, out=h)
        g, q = h @ p["wg"], h @ p["wp"]
        g += p["bg"]
        q += p["bp"][group]
        if not tame:
            for z in (g, q):
                z -= z.max(1, keepdims=True)
        out[s] = g[at, group] + q[at, place]
        out[s] -= np.log(np.exp(g, out=g).sum(1)) + np.log(np.exp(q, out=q).sum(1))
    return out


def distribution(p: dict, around: np.ndarray) -> np.ndarray:
    """P(every token | both sides), a row a position."""
    h = hidden(p, around)
    g = np.exp(_log_softmax(h @ p["wg"] + p["bg"]))
    return np.concatenate([g[:, [k]] * np.exp(_log_softmax(h @ p["wp"] + p["bp"][k])) for k in range(PARTS)], axis=1)


class Trainer:
    """Adagrad on batches of positions."""

    def __init__(self, p: dict[str, np.ndarray]):
        self.p = {k: v.copy() for k, v in p.items()}
        self.seen = {k: np.full(v.shape, 1e-3, np.float32) for k, v in p.items()}
        self.positions = 0

    def _step(self, k: str, g: np.ndarray) -> None:
        self.seen[k] += g * g
        self.p[k] -= RATE * 5 * g / np.sqrt(self.seen[k])

    def batch(self, around: np.ndarray, token: np.ndarray) -> None:
        p, n, tame = self.p, len(token), _is_tame(self.p)
        x = p["vec"][around].reshape(n, -1)
        h = x @ p["w1"]
        h += p["b1"]
        np.tanh(h, out=h)
        by_group = np.argsort((token // PARTS).astype(np.uint8), kind="stable")  # rows of a group lie together
        token, x, h = token[by_group], x[by_group], h[by_group]
        group, place, at = token // PARTS, token % PARTS, np.arange(n)
        z = h @ p["wg"]
        z += p["bg"]
        dg = _softmax(z, tame)
        z = h @ p["wp"]
        z += p["bp"][group]
        dp = _softmax(z, tame)
        dg[at, group] -= 1
        dp[at, place] -= 1
        dg *= np.float32(1 / n)
        dp *= np.float32(1 / n)
        dh = dg @ p["wg"].T
        dh += dp @ p["wp"].T
        dh *= 1 - h * h
        dx = (dh @ p["w1"].T).reshape(-1, WIDTH)
        begin = np.flatnonzero(np.append(True, group[1:] != group[:-1]))
        gbp = np.zeros_like(p["bp"])
        gbp[group[begin]] = np.add.reduceat(dp, begin)
        seen_at = around[by_group].ravel().astype(np.uint16)
        order = np.argsort(seen_at, kind="stable")
        near = seen_at[order]
        first = np.flatnonzero(np.append(True, near[1:] != near[:-1]))
        rows, gv = near[first], np.add.reduceat(dx[order], first)
        self._step("wg", h.T @ dg)
        self._step("bg", dg.sum(0))
        self._step("wp", h.T @ dp)
        self._step("bp", gbp)
        self._step("w1", x.T @ dh)
        self._step("b1", dh.sum(0))
        self.seen["vec"][rows] += gv * gv
        p["vec"][rows] -= RATE * 5 * gv / np.sqrt(self.seen["vec"][rows])
        self.positions += n


# ---------------------------------------------------------------- on Spark

def _texts(docs: DataFrame, text_col: str) -> DataFrame:
    return docs.select(F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))


def train(docs: DataFrame, text_col: str = "text", rounds: int = ROUNDS, seed: int = 0) -> tuple[Vocabulary, dict[str, np.ndarray]]:
    """(vocabulary, parameters) from all documents."""
    texts = _texts(docs, text_col)
    vocab = vocabulary(texts)
    known = vocab.known
    p = fresh_parameters(seed)
    sc = docs.sparkSession.sparkContext
    pieces = 16
    for r in range(rounds):
        shared = sc.broadcast((known, p))

        def steps(batches: Iterator[pa.RecordBatch], shared=shared, r=r) -> Iterator[pa.RecordBatch]:
            known, start = shared.value
            t = Trainer(start)
            held: list[tuple[np.ndarray, np.ndarray]] = []
            size = 0
            for b in batches:
                for _, counts, h in words(b.column(0), lower=True):
                    ids = token_ids(h, known)
                    every = positions_of_round(h, counts, r, rounds)
                    for some in range(0, len(every), 1 << 20):
                        pick = every[some : some + (1 << 20)]
                        held.append((windows(ids, counts, pick), ids[pick]))
                        size += len(pick)
                        if size >= 16 * BATCH:
                            around, token = (np.concatenate(x) for x in zip(*held, strict=True))
                            order = np.random.default_rng(size + r).permutation(len(token))
                            for lo in range(0, len(order), BATCH):
                                t.batch(around[order[lo : lo + BATCH]], token[order[lo : lo + BATCH]])
                            held, size = [], 0
            if size:
                around, token = (np.concatenate(x) for x in zip(*held, strict=True))
                for lo in range(0, len(token), BATCH):
                    t.batch(around[lo : lo + BATCH], token[lo : lo + BATCH])
            if t.positions:
                x = np.append(flat(t.p).astype(np.float64) * t.positions, float(t.positions))
                x = np.append(x, np.zeros(-len(x) % pieces))
                n = len(x) // pieces
                yield pa.RecordBatch.from_arrays([pa.array(np.arange(pieces, dtype=np.int32)), pa.array([x[i * n : (i + 1) * n].tobytes() for i in range(pieces)], pa.binary())], ["block", "v"])

        total = merged(texts.mapInArrow(steps, "block int, v binary"), np.float64, np.float64, np.add, pieces)
        if not len(total):
            break
        n = sum(int(np.prod(s)) for s in _SHAPES.values())
        p = shaped(total[:n] / total[n])
    return vocab, p


def score(docs: DataFrame, model: tuple[Vocabulary, dict[str, np.ndarray]], *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_tokens, log_likelihood, mean_log_likelihood) of every row."""
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))
    vocab, p = model
    shared = docs.sparkSession.sparkContext.broadcast((vocab.known, p))
    sums = vocab.words, vocab.different
    texts = ["doc_id", "n_tokens", "lp", "places"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Texts of a chunk with the places of their rare words, and these words, sorted (h is null in rows of texts)."""
        known, p = shared.value
        chunk = TaskContext.get().partitionId() << 32
        held: list[tuple] = []
        size = 0

        def give() -> Iterator[pa.RecordBatch]:
            u, place = np.unique(np.concatenate([x[3] for x in held]), return_inverse=True)
            place, at = place.astype(np.int32), 0
            for ids, counts, lp, rare, few in held:
                n = len(counts)
                part = place[at : at + len(rare)]
                at += len(rare)
                ends = np.append(0, np.cumsum(few * 4)).astype(np.int64)
                lists = pa.LargeBinaryArray.from_buffers(pa.large_binary(), n, [None, pa.py_buffer(ends), pa.py_buffer(part.tobytes())]).cast(pa.binary())
                yield pa.RecordBatch.from_arrays([pa.array(np.full(n, chunk)), pa.nulls(n, pa.int64()), ids, pa.array(counts.astype(np.int64)), pa.array(lp), lists], ["chunk", "h", *texts])
            for lo in range(0, len(u), 1 << 16):
                h = pa.array(u[lo : lo + (1 << 16)])
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(h), chunk)), h, *(pa.nulls(len(h), t) for t in (pa.int64(), pa.int64(), pa.float64(), pa.binary()))], ["chunk", "h", *texts])

        for b in batches:
            for first, counts, h in words(b.column(1), lower=True):
                ids = token_ids(h, known)
                lp = log_probability(p, windows(ids, counts), ids)
                rare = ids >= TOKENS - RARE
                end = np.cumsum(counts)
                total, few = (np.append(0, np.cumsum(x)) for x in (lp, rare))
                held.append((b.column(0).slice(first, len(counts)), counts, total[end] - total[end - counts], h[rare].view(np.int64), few[end] - few[end - counts]))
                size += int(rare.sum()) + 16 * len(counts)
                if size > CHUNK:
                    yield from give()
                    held, size, chunk = [], 0, chunk + 1
        if held:
            yield from give()

    made = materialize(rows.mapInArrow(run, "chunk bigint, h bigint, doc_id bigint, n_tokens bigint, lp double, places binary"), "masked-chunks")
    met = made.where("h is not null").select("chunk", "h").join(vocab.counts, "h", "left").select("chunk", "h", "n")

    def total(left: pa.Table, right: pa.Table) -> pa.Table:
        h, n = np.asarray(right.column("h")), np.asarray(pa.compute.fill_null(right.column("n"), 0))
        order = np.argsort(h)
        each = log_in_class(h[order], n[order], *sums)
        own = np.array([each[np.frombuffer(x.as_py(), np.int32)].sum() for x in left.column("places")], dtype=np.float64)
        counts = np.asarray(left.column("n_tokens"))
        both = np.where(counts > 0, np.asarray(left.column("lp")) + own, 0.0)
        mean = pa.array(both / np.maximum(counts, 1), mask=counts == 0)
        return pa.table({"doc_id": left.column("doc_id"), "n_tokens": left.column("n_tokens"), "log_likelihood": pa.array(both), "mean_log_likelihood": mean})

    pairs = made.where("h is null").select(F.col("chunk").alias("of"), *texts).groupBy("of").cogroup(met.groupBy("chunk"))
    return pairs.applyInArrow(total, "doc_id bigint, n_tokens bigint, log_likelihood double, mean_log_likelihood double")
