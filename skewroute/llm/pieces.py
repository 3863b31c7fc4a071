"""SentencePiece encoding and decoding with a max-plus parallel scan for giant texts.

The vocabulary is that of a SentencePiece model file (its path is a parameter;
the default is an installed public one). A scan in the (max, +) semiring needs
additive scores, so segmentation is by best total score: the model here is a
merge model that only ranks its pieces, and a piece of rank r gets the
logarithm of Zipf's probability 1 / (r H), as an integer, so that sums are
exact in any order. Characters without a piece are spelled by byte pieces, and
so is a literal U+2581, which makes decoding an exact inverse.

No piece has a blank after another character, so every best path is cut where
a run of blanks begins: words are segmented once each and remembered. Texts
longer than ``CHUNK`` code points are cut without regard to words. A boundary's
state is how far the piece that crosses it reaches beyond. Each chunk yields
the matrix of best scores from entry to exit state; matrices combine
associatively (max-plus products in a doubling scan), which fixes the states at
all boundaries; then each chunk is segmented on its own between its states.

Of equally good paths, the one is taken whose last piece is longest, then the
last but one, and so on to the front. Which of two entry states that rule
prefers is settled inside the chunk where their paths part, so a chunk also
yields the order of its entry states for each exit, and a text has the same ids
in chunks of any size as in one piece.

Defined results: null and empty texts have no pieces; rows that repeat id and
text have equal results; a null id stays null; other columns do not matter.

Scale: ordinary texts are a map over rows. Chunks of giant texts are dealt out
by (text, chunk); what meets per text are two matrices of 16 x 16 numbers a chunk.
"""

from __future__ import annotations

import math
import re
from array import array
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skewroute.llm.common import materialize

CHUNK = 65_536
REMEMBERED = 200_000
NEVER = -(1 << 60)
_WORDS = re.compile(r" +[^ ]*|[^ ]+")


def default_model() -> str:
    from skewroute import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


class Pieces:
    """A vocabulary with integer scores; pieces hold blanks where the model has U+2581."""

    def __init__(self, model: str):
        import ahocorasick
        from sentencepiece import SentencePieceProcessor

        m = SentencePieceProcessor(model_file=model)
        self.text_of: list[bytes] = []
        self.byte: dict[int, int] = {}
        own: list[tuple[str, int]] = []
        for i in range(m.get_piece_size()):
            p = m.id_to_piece(i)
            if m.is_byte(i):
                self.byte[int(p[3:5], 16)] = i
                self.text_of.append(bytes([int(p[3:5], 16)]))
            elif m.is_control(i) or m.is_unknown(i):
                self.text_of.append(b"")
            else:
                own.append((p.replace("▁", " "), i))
                self.text_of.append(own[-1][0].encode())
        mass = sum(1 / r for r in range(1, len(own) + 1))
        self.score = {p: round(-10_000 * math.log((r + 1) * mass)) for r, (p, _) in enumerate(own)}
        self.id = dict(own)
        self.longest = max(map(len, self.id))
        self.unknown = min(self.score.values()) - 100_000
        #: The score of every piece, and None for what only begins one.
        self.table: dict[str, int | None] = {p[:n]: None for p in self.id for n in range(1, len(p))} | self.score
        self.characters = {p for p in self.id if len(p) == 1}
        self.matcher = ahocorasick.Automaton()
        for p, v in self.score.items():
            self.matcher.add_word(p, (len(p), v))
        self.matcher.make_automaton()
        self.memory: dict[str, bytes] = {}
        self.older: dict[str, bytes] = {}
        self.worths: dict[str, int] = {}

    def arcs(self, s: str, i: int, end: int) -> Iterator[tuple[int, int]]:
        """(where it ends, score) of the pieces that begin at ``i``; a character without piece has one arc."""
        single = False
        for j in range(i + 1, min(end, i + self.longest) + 1):
            v = self.table.get(s[i:j], NEVER)
            if v == NEVER:
                break
            if v is not None:
                single |= j == i + 1
                yield j, v
        if not single and i < end:
            yield i + 1, self.unknown

    def ids_of(self, s: str) -> list[int]:
        return [self.id[s]] if s in self.id else [self.byte[b] for b in s.encode("utf-8", "surrogatepass")]

    def best(self, s: str, start: int, stop: int) -> tuple[bytes, int]:
        """Ids (packed) and score of the best path from ``start`` to ``stop``."""
        s = s[start:stop]
        n = len(s)
        value, back = [NEVER] * (n + 1), [0] * (n + 1)
        value[0] = 0
        if self.characters.issuperset(s):
            # All pieces that end at a place come together, longest first, places in order.
            for last, (size, v) in self.matcher.iter(s):
                v += value[last + 1 - size]
                if v > value[last + 1]:
                    value[last + 1] = v
                    back[last + 1] = last + 1 - size
            ids: list[int] = []
            k, own = n, self.id
            while k:
                ids.append(own[s[back[k] : k]])
                k = back[k]
            ids.reverse()
            return array("i", ids).tobytes(), value[n]
        table, longest = self.table.get, self.longest
        for i in range(n):
            here = value[i]
            for j in range(i + 1, min(n, i + longest) + 1):
                v = table(s[i:j], NEVER)
                if v is None:
                    continue
                if v == NEVER:
                    break
                if here + v > value[j]:  # ties stay with the earlier start: longer last pieces
                    value[j] = here + v
                    back[j] = i
            if s[i] not in self.id and here + self.unknown > value[i + 1]:
                value[i + 1] = here + self.unknown
                back[i + 1] = i
        ids = []
        k = n
        while k:
            piece = self.id.get(s[back[k] : k])
            if piece is None:
                ids.extend(reversed(self.ids_of(s[back[k] : k])))
            else:
                ids.append(piece)
            k = back[k]
        ids.reverse()
        return array("i", ids).tobytes(), value[n]

    def word(self, w: str) -> bytes:
        """Ids of a word, remembered in two generations: what is used again stays."""
        found = self.memory.get(w)
        if found is None:
            found = self.older.get(w) or self.best(w, 0, len(w))[0]
            if len(w) <= 64:
                if len(self.memory) >= REMEMBERED:
                    self.older, self.memory = self.memory, {}
                self.memory[w] = found
        return found

    def worth(self, w: str) -> int:
        """The score of a word's best path (chunks of giant texts ask for it)."""
        found = self.worths.get(w)
        if found is None:
            found = self.best(w, 0, len(w))[1]
            if len(self.worths) >= REMEMBERED:
                self.worths.clear()
            self.worths[w] = found
        return found

    def encode(self, text: str | None) -> np.ndarray:
        """Ids of a whole text."""
        if not text:
            return np.zeros(0, np.int32)
        get, word = self.memory.get, self.word
        return np.frombuffer(b"".join([get(w) or word(w) for w in _WORDS.findall(" " + text)]), dtype=np.int32)

    def decode(self, ids) -> str:
        """The text of a sequence of ids; without the blank that encoding adds in front."""
        out = b"".join(map(self.text_of.__getitem__, ids)).decode("utf-8", "surrogatepass")
        return out[1:] if out.startswith(" ") else out

    # ------------------------------------------------------------ chunks

    def _cuts(self, s: str, lo: int, hi: int) -> tuple[int, int] | None:
        """The first and last place in [lo, hi) where a run of blanks begins."""
        first = re.compile(r"(?<=[^ ]) ").search(s, max(1, lo), hi)
        if not first:
            return None
        last = hi - 1
        while not (s[last] == " " and s[last - 1] != " "):
            last -= 1
        return first.start(), last

    def transfer(self, s: str, size: int, final: bool) -> np.ndarray:
        """Best scores from each entry to each exit state of a chunk, and below them the order of the entries.

        ``s`` is the chunk, ``size`` long, and what follows, up to a piece's
        length less one. The final chunk can only be left at its end. Entries of
        equal total are told apart by the second matrix: the least goes first.
        """
        states = self.longest
        n = len(s)
        out = np.full((2, states, states), NEVER, dtype=np.int64)
        out[1] = 0
        cuts = self._cuts(s, states, size) if size > states else None
        stop = cuts[0] if cuts else n
        d = np.full((stop + 1, states), NEVER, dtype=np.int64)
        back = np.full(d.shape, -1, dtype=np.int64)  # where the last piece begins; -1: before the chunk
        order = np.zeros(d.shape, dtype=np.int64)
        every = np.arange(states)
        for i in range(min(states, len(d))):
            d[i, i] = 0
        for i in range(stop + 1):
            if (back[i] >= 0).any():
                key = np.where(back[i] >= 0, back[i] * states + order[back[i], every], -1)
                if (key != key[0]).any():
                    order[i] = np.unique(key, return_inverse=True)[1]
            if i < min(stop, size):
                for j, v in self.arcs(s, i, stop):
                    better = d[i] + v > np.maximum(d[j], NEVER // 2)  # ties stay with the longer piece
                    d[j][better] = d[i][better] + v
                    back[j][better] = i
        if not cuts:
            for j in range(states):
                if size + j < len(d):
                    out[0, :, j], out[1, :, j] = d[size + j], order[size + j]
            if final:
                out[0, :, 1:] = NEVER
        else:
            first, last = cuts
            middle = sum(self.worth(w) for w in _WORDS.findall(s[first:last]))
            tail = [NEVER] * (n - last + 1)
            tail[0] = 0
            for i in range(last, size):
                here = tail[i - last]
                if here > NEVER:
                    for j, v in self.arcs(s, i, n):
                        tail[j - last] = max(tail[j - last], here + v)
            out[1] = order[stop][:, None]  # all paths meet at the first cut
            for j in range(min(states, n - size + 1)):
                if not (final and j) and tail[size + j - last] > NEVER:
                    out[0, :, j] = d[stop] + (middle + tail[size + j - last])
        out[0][out[0] < NEVER // 2] = NEVER
        return out

    def between(self, s: str, start: int, stop: int) -> np.ndarray:
        """Ids of the best path from one place of a chunk to another, word by word where it has words."""
        parts = []
        head = re.compile(r"(?<=[^ ]) ").search(s, start + 1, stop) if stop - start > 1 else None
        if not head:
            return np.frombuffer(self.best(s, start, stop)[0], dtype=np.int32)
        parts.append(self.best(s, start, head.start())[0])
        parts += [self.word(w) for w in _WORDS.findall(s[head.start() : stop])]
        return np.frombuffer(b"".join(parts), dtype=np.int32)


@cache
def pieces(model: str) -> Pieces:
    return Pieces(model)


def product(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Max-plus products of two stacks of matrices."""
    out = np.full((len(a), a.shape[1], b.shape[2]), 2 * NEVER, dtype=np.int64)
    for k in range(a.shape[2]):
        np.maximum(out, a[:, :, k, None] + b[:, None, k, :], out=out)
    return np.maximum(out, NEVER)


def prefixes(m: np.ndarray) -> np.ndarray:
    """All products of the first 1, 2, ... matrices, in a logarithmic number of rounds."""
    out, step = m.copy(), 1
    while step < len(out):
        out[step:] = product(out[:-step], out[step:])
        step *= 2
    return out


def boundary_states(m: np.ndarray) -> np.ndarray:
    """The state at each of the chunks' boundaries on the text's path, from a stack of transfers."""
    worth, order = m[:, 0], m[:, 1]
    reach = prefixes(worth)[:, 0, :]  # best score from the text's start to each state of each boundary
    state = np.zeros(len(m) + 1, dtype=np.int64)
    for c in range(len(m) - 1, 0, -1):
        total = reach[c - 1] + worth[c][:, state[c + 1]]
        best = np.flatnonzero(total == total.max())
        state[c] = int(best[order[c][best, state[c + 1]].argmin()])
    return state


def chunks_of(text: str, chunk: int, look: int) -> Iterator[tuple[int, str, int, bool]]:
    """(number, chunk with look-ahead, its size, whether it is the last) of a text with its leading blank."""
    s = " " + text
    n = -(-len(s) // chunk)
    for c in range(n):
        yield c, s[c * chunk : (c + 1) * chunk + look], min(chunk, len(s) - c * chunk), c == n - 1


def encode_in_chunks(text: str, p: Pieces, chunk: int = CHUNK) -> np.ndarray:
    """What the distributed path computes, in one place (for tests)."""
    parts = list(chunks_of(text, chunk, p.longest - 1))
    state = boundary_states(np.stack([p.transfer(s, size, last) for _, s, size, last in parts]))
    return np.concatenate([p.between(s, int(state[c]), size + int(state[c + 1])) for c, s, size, _ in parts])


# ---------------------------------------------------------------- on Spark

_CODED = "doc_id bigint, n_chars bigint, n_pieces bigint, round_trip boolean, ids array<int>"


def encode_documents(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", model: str | None = None, chunk: int = CHUNK) -> DataFrame:
    """(doc_id, n_chars, n_pieces, round_trip, ids) of each row of ``docs``."""
    model = model or default_model()
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))

    def small(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        p = pieces(model)
        for b in batches:
            for lo in range(0, b.num_rows, 512):
                part = b.slice(lo, 512)
                ids, size, found, good = [], [], [], []
                for i, t in zip(part.column(0), part.column(1), strict=True):
                    text = t.as_py()
                    code = p.encode(text)
                    ids.append(i.as_py())
                    size.append(len(text))
                    found.append(code)
                    good.append(p.decode(code.tolist()) == text)
                yield _coded(ids, size, found, good)

    whole = rows.where(F.char_length("text") < chunk).mapInArrow(small, _CODED)
    giant = rows.where(F.char_length("text") >= chunk).withColumn("h", F.xxhash64("text"))

    def split(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        look = pieces(model).longest - 1
        for b in batches:
            for i, h, t in zip(b.column(0), b.column(2), b.column(1), strict=True):
                for c, s, size, last in chunks_of(t.as_py(), chunk, look):
                    yield pa.RecordBatch.from_pylist([{"id": i.as_py(), "h": h.as_py(), "c": c, "s": s, "size": size, "last": last}], schema=_SPLIT)

    def weigh(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        p = pieces(model)
        for b in batches:
            m = [p.transfer(s, size, last).tobytes() for s, size, last in zip(b.column("s").to_pylist(), b.column("size").to_pylist(), b.column("last").to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(m, pa.binary())], [*b.schema.names, "m"])

    parts = giant.mapInArrow(split, _SPLIT_DDL).repartition("id", "h", "c").dropDuplicates(["id", "h", "c"])
    weighed = materialize(parts.mapInArrow(weigh, _SPLIT_DDL + ", m binary"), "pieces-chunks")

    def scan(key: tuple[pa.Scalar, ...], t: pa.Table) -> pa.Table:
        order = np.argsort(np.asarray(t.column("c")), kind="stable")
        size = int(math.isqrt(len(t.column("m")[0].as_py()) // 16))
        m = np.stack([np.frombuffer(t.column("m")[int(i)].as_py(), dtype=np.int64).reshape(2, size, size) for i in order])
        state = boundary_states(m)
        n = len(order)
        return pa.table({"id": pa.array([key[0].as_py()] * n, pa.int64()), "h": pa.array([key[1].as_py()] * n, pa.int64()), "c": pa.array(np.arange(n, dtype=np.int64)), "enter": pa.array(state[:-1]), "leave": pa.array(state[1:])})

    states = weighed.select("id", "h", "c", "m").groupBy("id", "h").applyInArrow(scan, "id bigint, h bigint, c bigint, enter bigint, leave bigint")
    met = weighed.drop("m").withColumnRenamed("id", "i").join(states, F.col("i").eqNullSafe(F.col("id")) & (weighed["h"] == states["h"]) & (weighed["c"] == states["c"]))
    met = met.select(states["id"], states["h"], states["c"], "s", "size", "enter", "leave")

    def trace(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        p = pieces(model)
        for b in batches:
            codes, good = [], []
            for s, size, a, z in zip(*(b.column(x).to_pylist() for x in ("s", "size", "enter", "leave")), strict=True):
                code = p.between(s, a, size + z)
                codes.append(code.tolist())
                good.append(p.decode(p.ids_of(" ") + codes[-1]) == s[a : size + z])
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), b.column(2), pa.array(codes, pa.list_(pa.int32())), pa.array(good, pa.bool_())], ["id", "h", "c", "ids", "good"])

    traced = met.mapInArrow(trace, "id bigint, h bigint, c bigint, ids array<int>, good boolean")
    joined = traced.groupBy("id", "h").agg(F.flatten(F.transform(F.array_sort(F.collect_list(F.struct("c", "ids"))), lambda x: x["ids"])).alias("ids"), F.every("good").alias("good"))
    back = giant.select("doc_id", F.col("h").alias("own"), F.char_length("text").cast("long").alias("n_chars"))
    long_ = back.join(joined, F.col("doc_id").eqNullSafe(F.col("id")) & (F.col("own") == F.col("h")))
    return whole.unionByName(long_.select("doc_id", "n_chars", F.size("ids").cast("long").alias("n_pieces"), F.col("good").alias("round_trip"), "ids"))


_SPLIT = pa.schema([("id", pa.int64()), ("h", pa.int64()), ("c", pa.int64()), ("s", pa.string()), ("size", pa.int64()), ("last", pa.bool_())])
_SPLIT_DDL = "id bigint, h bigint, c bigint, s string, size bigint, last boolean"


def _coded(ids: list, size: list[int], found: list[np.ndarray], good: list[bool]) -> pa.RecordBatch:
    cut = np.concatenate([[0], np.cumsum([len(x) for x in found])]).astype(np.int32)
    lists = pa.ListArray.from_arrays(pa.array(cut), pa.array(np.concatenate(found) if found else np.zeros(0, np.int32)))
    return pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(size, pa.int64()), pa.array(np.diff(cut).astype(np.int64)), pa.array(good, pa.bool_()), lists], ["doc_id", "n_chars", "n_pieces", "round_trip", "ids"])


def decode_documents(coded: DataFrame, *, id_col: str = "doc_id", ids_col: str = "ids", model: str | None = None) -> DataFrame:
    """(doc_id, text) from rows of ids; null ids give a null text."""
    model = model or default_model()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        p = pieces(model)
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([x if x is None else p.decode(x) for x in b.column(1).to_pylist()], pa.string())], ["doc_id", "text"])

    return coded.select(F.col(id_col).cast("long").alias("doc_id"), F.col(ids_col).alias("ids")).mapInArrow(run, "doc_id bigint, text string")
