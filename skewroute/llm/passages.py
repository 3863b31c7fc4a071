"""Removal of repeated passages by run-length indexes (the exact bytes of a suffix array dedup).

A byte is removed if a string of ``length`` bytes that covers it also begins
earlier: in a document of smaller id, or earlier in the same document.

1. Each window of ``length`` bytes has an anchor, the ``K``-byte string in it
   with the smallest hash (leftmost on ties), so equal windows have equal
   anchors at equal places. Consecutive windows with one anchor form an extent.
2. Extents equal to an earlier one (by 128 bits: the anchor's hash and their own)
   are repeats as a whole. Tasks find those among ``REDUCED`` bytes of texts at a
   time and send on the first place of each kind alone, so that a passage that
   many documents share is a few rows; one shuffle of (anchor, digest, place) rows
   finds the others. Only anchors with more than one kind of extent need their
   bytes compared, once for each kind.
3. A second scan sends these extents' bytes to their anchor's task. There they
   come in place order, some ``CHUNK`` bytes of anchors at a time, and are told
   apart by halves: the first half of each anchor's extents goes into a run-length
   index (``rindex``), the second is streamed through it, and a window whose
   matching statistic reaches ``length`` is a repeat. Then the halves of both
   halves, those of all anchors in one index, which leaves out windows that are
   repeats already: a window that is left and matches anything can only match
   the half beside its own, for what any other half shares with it is marked in
   one of them.
4. Marks are gathered by document, joined with the texts and cut out.

Defined results: a null text is empty; texts shorter than ``length`` stay; null
ids come after all others; rows that share an id are separate documents in the
order of their texts' hashes, and rows that share id and text are one document
that is given more than once. Other columns do not matter.

Scale: copies of passages, however many, meet as digests of fixed size in sorted
streams that hold one row; an anchor with more than ``HOT`` kinds of extents is
split by 128-bit digests of its single windows. What is broadcast has a bounded
size (bitmaps of the places and hot anchors).
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skewroute.llm.bitmaps import Bitmap, key_bitmap
from skewroute.llm.common import materialize
from skewroute.llm.rindex import RunLengthIndex
from skewroute.llm.textkernels import BLOCK, _pieces, buffers, byte_codes, mix64, powers

K = 32
CHUNK = 2_000_000
HOT = 20_000
REDUCED = 16 << 20
PLACE_BITS = 26, 29  # least and most; in between some hundred times the number of documents
_POSITION = 21
_KEY = "a bigint, e bigint, id bigint, sub bigint, start int, n int"


def _segments(data: np.ndarray, at: np.ndarray, length: int) -> Iterator[tuple[int, np.ndarray, int]]:
    """(first text, offsets, bytes left out before them); a long text comes in overlapping parts."""
    for first, count, part in _pieces(data, at):
        if count > 1 or part[1] - part[0] <= BLOCK + length:
            yield first, part, 0
        else:
            for lo in range(int(part[0]), int(part[1]) - length + 1, BLOCK):
                yield first, np.array([lo, min(part[1], lo + BLOCK + length - 1)]), lo - int(part[0])


def _extents(data: np.ndarray, at: np.ndarray, length: int, k: int = K):
    """Extents of the windows between at[0] and at[-1]: (text, start, windows, anchor hash, digest), or None.

    ``start`` counts from the beginning of the whole run of bytes, ``text`` numbers its texts.
    """
    w = length - k + 1
    rel = at - at[0]
    n = int(rel[-1])
    sizes = np.diff(rel)
    long_ = np.flatnonzero(sizes >= length)
    if not len(long_):
        return None
    buf = data[at[0] : at[-1]]
    up, down = powers(n + 1)
    total = np.zeros(n + 1, np.uint64)
    np.cumsum(byte_codes(False)[buf] * up[:n], out=total[1:])
    h = mix64((total[k:] - total[:-k]) * down[: n - k + 1])
    low = np.uint64((1 << _POSITION) - 1)
    m, size = (h & ~low) | np.arange(len(h), dtype=np.uint64), 1
    while 2 * size <= w:
        m = np.minimum(m[:-size], m[size:])
        size *= 2
    if size < w:
        m = np.minimum(m[: len(m) - (w - size)], m[w - size :])
    opens = np.zeros(n + 1, np.int32)
    opens[rel[long_]] += 1
    opens[rel[long_] + sizes[long_] - length + 1] -= 1
    window = np.flatnonzero(np.cumsum(opens[: len(m)]) > 0)
    anchor = (m[window] & low).astype(np.int64)
    new = np.ones(len(window), bool)
    new[1:] = (anchor[1:] != anchor[:-1]) | (window[1:] != window[:-1] + 1)
    f = np.flatnonzero(new)
    count = np.diff(np.append(f, len(window)))
    start, place = window[f], anchor[f]
    text = np.searchsorted(rel, start, side="right") - 1
    end = start + count - 1 + length
    digest = mix64((total[end] - total[start]) * down[start] + ((place - start) * 1_000_003 + count).astype(np.uint64))
    return text, start, count, h[place], digest


def _places(ids: np.ndarray, sub: np.ndarray, start: np.ndarray) -> np.ndarray:
    return (mix64(ids.view(np.uint64)) + mix64(sub.view(np.uint64) + np.uint64(1)) + start.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)).view(np.int64)


def _first_of_each(a: np.ndarray, e: np.ndarray, ids: np.ndarray, sub: np.ndarray, start: np.ndarray) -> np.ndarray:
    """Which extents are not equal to one of an earlier place among these."""
    key = mix64(a ^ mix64(e))
    order = np.argsort(key)
    same = key[order][1:] == key[order][:-1]
    group = np.zeros(len(key), bool)
    group[:-1] |= same
    group[1:] |= same
    many = order[group]
    many = many[np.lexsort((start[many], sub[many], ids[many], e[many], a[many]))]
    again = many[1:][(a[many][1:] == a[many][:-1]) & (e[many][1:] == e[many][:-1])]
    first = np.ones(len(key), bool)
    first[again] = False
    return first


def extent_rows(texts: DataFrame, length: int) -> DataFrame:
    """A row for each kind of extent in a run of texts (id, sub, text), and one for each stretch of repeats.

    Stretches have their bytes as a negative ``n``, and a key of their own that deals them evenly.
    """

    def reduced(held: list[tuple[np.ndarray, ...]]) -> pa.RecordBatch:
        a, e, ids, sub, start, count = (np.concatenate(x) for x in zip(*held, strict=True))
        first = _first_of_each(a, e, ids, sub, start)
        # Stretches of repeats that follow each other in a text are one; extents come in order.
        again = np.flatnonzero(~first)
        new = np.ones(len(again), bool)
        new[1:] = (np.diff(again) != 1) | (start[again][1:] != start[again][:-1] + count[again][:-1]) | (ids[again][1:] != ids[again][:-1]) | (sub[again][1:] != sub[again][:-1])
        head, tail = again[new], again[np.append(new[1:], True)] if len(again) else again
        size = start[tail] + count[tail] - 1 + length - start[head]
        spread = _places(ids[head], sub[head], start[head])
        both = [
            np.concatenate([a[first].view(np.int64), spread]), np.concatenate([e[first].view(np.int64), np.zeros(len(head), np.int64)]), np.concatenate([ids[first], ids[head]]), np.concatenate([sub[first], sub[head]]),
            np.concatenate([start[first], start[head]]).astype(np.int32), np.concatenate([count[first], -size]).astype(np.int32),
        ]
        return pa.RecordBatch.from_arrays([pa.array(x) for x in both], ["a", "e", "id", "sub", "start", "n"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, ...]] = []
        size = 0
        for b in batches:
            data, at = buffers(b.column(2))
            ids, sub = np.asarray(b.column(0)), np.asarray(b.column(1))
            for first, part, skipped in _segments(data, at, length):
                if (found := _extents(data, part, length)) is not None:
                    text, start, count, anchor, digest = found
                    held.append((anchor, digest, ids[first + text], sub[first + text], start - (part - part[0])[text] + skipped, count))
                    size += int(part[-1] - part[0])
                    if size >= REDUCED:
                        yield reduced(held)
                        held, size = [], 0
        if held:
            yield reduced(held)

    return texts.mapInArrow(run, _KEY)


#: What the sorted stream of extents tells: a repeat to cut, a place whose bytes are needed, a hot anchor.
MARK, NEEDED, HOT_ANCHOR = 0, 1, 2
_FOUND = "kind int, id bigint, sub bigint, start int, stop int, a bigint"


def _told(kind: int, ids, sub, start, stop, a) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(np.full(len(ids), kind, np.int32)), pa.array(ids), pa.array(sub), pa.array(start.astype(np.int32)), pa.array(stop.astype(np.int32)), pa.array(a)], ["kind", "id", "sub", "start", "stop", "a"])


def repeats_and_needs(rows: DataFrame, length: int, hot: int = HOT) -> DataFrame:
    """From extent rows sorted by (a, e, id, sub, start): whole repeats, places to compare, hot anchors."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last: tuple | None = None  # key of the last row
        held: list[list[np.ndarray]] = []  # first rows of the kinds of the open anchor
        over = False  # the open anchor is known to be hot
        for b in batches:
            if not b.num_rows:
                continue
            a, e, ids, sub, start, n = (np.asarray(c) for c in b.columns)
            told = np.flatnonzero(n < 0)
            if len(told):
                yield _told(MARK, ids[told], sub[told], start[told], start[told] - n[told], a[told])
                a, e, ids, sub, start, n = (x[n > 0] for x in (a, e, ids, sub, start, n))
                if not len(a):
                    continue
            same_a = np.empty(len(a), bool)
            same_a[1:] = a[1:] == a[:-1]
            same_a[0] = last is not None and last[0] == a[0]
            same_e = np.empty(len(a), bool)
            same_e[1:] = same_a[1:] & (e[1:] == e[:-1])
            same_e[0] = same_a[0] and last[1] == e[0]
            last = (a[-1], e[-1])
            again = np.flatnonzero(same_e)
            if len(again):
                yield _told(MARK, ids[again], sub[again], start[again], start[again] + n[again] - 1 + length, a[again])
            kinds = np.flatnonzero(~same_e)
            cut = np.concatenate([[0], np.searchsorted(kinds, np.flatnonzero(~same_a)), [len(kinds)]])
            # The anchor that was open, and the one that stays open; those between are complete.
            for j in sorted({0, len(cut) - 2}):
                if j:
                    if not over and sum(len(x[0]) for x in held) > 1:
                        yield self_needed(held)
                    held, over = [], False
                own = kinds[cut[j] : cut[j + 1]]
                if len(own):
                    held.append([ids[own], sub[own], start[own], a[own]])
                if over and held:
                    yield self_needed(held)
                    held = []
                elif sum(len(x[0]) for x in held) > hot:
                    one = held[0]
                    yield _told(HOT_ANCHOR, one[0][:1], one[1][:1], one[2][:1], one[2][:1], one[3][:1])
                    yield self_needed(held)
                    held, over = [], True
            # Anchors that lie within the batch, all at once.
            inner = np.flatnonzero(np.diff(cut[1:-1]) > 1) if len(cut) > 3 else np.zeros(0, int)
            if len(inner):
                lo, size = cut[1:-1][inner], np.diff(cut[1:-1])[inner]
                own = kinds[np.repeat(lo, size) + np.arange(size.sum()) - np.repeat(np.cumsum(size) - size, size)]
                for g in np.flatnonzero(size > hot):
                    i = kinds[lo[g] : lo[g] + 1]
                    yield _told(HOT_ANCHOR, ids[i], sub[i], start[i], start[i], a[i])
                yield _told(NEEDED, ids[own], sub[own], start[own], start[own], a[own])
        if not over and sum(len(x[0]) for x in held) > 1:
            yield self_needed(held)

    def self_needed(held: list[list[np.ndarray]]) -> pa.RecordBatch:
        ids, sub, start, a = (np.concatenate(x) for x in zip(*held, strict=True))
        return _told(NEEDED, ids, sub, start, start, a)

    return rows.mapInArrow(run, _FOUND)


def needed_bytes(texts: DataFrame, places: Bitmap, hot: Bitmap, length: int) -> DataFrame:
    """(key, also, one, id, sub, start, bytes): extents at the wanted places, those of hot anchors window by window.

    A window's key is 128 bits of its content: ``key`` and ``also``.
    """
    sc = texts.sparkSession.sparkContext
    wanted, split = sc.broadcast(places), sc.broadcast(hot)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            data, at = buffers(b.column(2))
            ids, sub = np.asarray(b.column(0)), np.asarray(b.column(1))
            for first, part, skipped in _segments(data, at, length):
                if (found := _extents(data, part, length)) is None:
                    continue
                text, start, count, anchor, _ = found
                local = start - (part - part[0])[text] + skipped
                mine = wanted.value.has(_places(ids[first + text], sub[first + text], local))
                whole = text[mine], start[mine], count[mine], anchor[mine].view(np.int64), local[mine]
                for lo in range(0, len(whole[0]), 2000):
                    yield sent(data[part[0] : part[-1]], ids, sub, first, *(x[lo : lo + 2000] for x in whole))

    def sent(buf, ids, sub, first, text, start, count, key, local) -> pa.RecordBatch:
        single = split.value.has(key)
        if single.any():  # one row a window, keyed by its content
            rep = np.where(single, count, 1)
            idx = np.repeat(np.arange(len(rep)), rep)
            step = np.arange(len(idx)) - np.repeat(np.cumsum(rep) - rep, rep)
            text, start, local, single = text[idx], start[idx] + step, local[idx] + step, single[idx]
            count, key = np.where(single, 1, count[idx]), key[idx]
        size = count - 1 + length
        cut = np.concatenate([[0], np.cumsum(size)])
        flat = buf[np.repeat(start - cut[:-1], size) + np.arange(cut[-1])]
        also = np.zeros(len(size), np.int64)
        for i in np.flatnonzero(single):
            key[i], also[i] = np.frombuffer(hashlib.blake2b(flat[cut[i] : cut[i + 1]].tobytes(), digest_size=16).digest(), np.int64)
        strings = pa.Array.from_buffers(pa.binary(), len(size), [None, pa.py_buffer(cut.astype(np.int32)), pa.py_buffer(flat)])
        return pa.RecordBatch.from_arrays([pa.array(key), pa.array(also), pa.array(single), pa.array(ids[first + text]), pa.array(sub[first + text]), pa.array(local.astype(np.int32)), strings], ["key", "also", "one", "id", "sub", "start", "bytes"])

    return texts.mapInArrow(run, "key bigint, also bigint, one boolean, id bigint, sub bigint, start int, bytes binary")


def earlier_matches(data: np.ndarray, sizes: np.ndarray, group: np.ndarray, length: int) -> np.ndarray:
    """For each position of strings, whether its window of ``length`` bytes is in an earlier string of its group.

    Groups are runs of strings, in the order that counts. Windows of different
    groups are different, and so are those of one string.
    """
    out = np.zeros(len(data), bool)
    first = np.concatenate([[0], np.flatnonzero(group[1:] != group[:-1]) + 1])
    count = np.diff(np.append(first, len(group)))
    ordinal = np.arange(len(group)) - np.repeat(first, count)
    many = np.repeat(count, count)
    begin = np.cumsum(sizes) - sizes
    string = np.repeat(np.arange(len(sizes)), sizes)
    window = np.arange(len(data)) - begin[string] <= sizes[string] - length

    def stretches(mine: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(positions of their bytes, lengths, which of the positions begin a window) of the open windows of some strings."""
        w = np.flatnonzero(window & ~out & mine[string])
        new = np.ones(len(w), bool)
        new[1:] = (np.diff(w) != 1) | (string[w][1:] != string[w][:-1])
        lo = w[new]
        size = np.diff(np.append(np.flatnonzero(new), len(w))) + length - 1
        before = np.cumsum(size) - size
        at = np.repeat(lo - before, size) + np.arange(size.sum())
        return at, size, np.arange(len(at)) - np.repeat(before, size) <= np.repeat(size, size) - length

    for bit in reversed(range(int(count.max(initial=1) - 1).bit_length())):
        half = 1 << bit
        left, left_size, _ = stretches((many > half) & (ordinal & half == 0))
        right, right_size, opens = stretches((many > half) & (ordinal & half > 0))
        if len(left) and len(right):
            matched, _ = RunLengthIndex(data[left], left_size).matching_statistics(data[right], right_size)
            out[right[opens & (matched >= length)]] = True
    return out


def marked(rows: DataFrame, length: int, chunk: int = CHUNK) -> DataFrame:
    """Repeats (id, sub, start, stop) in extents sorted by (one, key, also, id, sub, start)."""

    def index(t: pa.Table) -> Iterator[pa.RecordBatch]:
        col = t.column("bytes").combine_chunks()
        if isinstance(col, pa.ChunkedArray):
            col = pa.concat_arrays(col.chunks)
        data, at = buffers(col)
        sizes = np.diff(at)
        earlier = earlier_matches(data[at[0] : at[-1]], sizes, np.asarray(t.column("key")), length)
        edge = np.diff(np.concatenate([[0], earlier.astype(np.int8), [0]]))
        lo, hi = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
        if len(lo):
            s = np.searchsorted(at - at[0], lo, side="right") - 1  # the last windows of a string are too short to match, so no run crosses strings
            start = np.asarray(t.column("start"))[s] + lo - (at - at[0])[s]
            yield pa.RecordBatch.from_arrays(
                [pa.array(np.asarray(t.column("id"))[s]), pa.array(np.asarray(t.column("sub"))[s]), pa.array(start.astype(np.int32)), pa.array((start + hi - lo - 1 + length).astype(np.int32))], ["id", "sub", "start", "stop"]
            )

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        size, last = 0, None
        for b in batches:
            one = np.asarray(b.column("one"))
            if one.any():  # windows of hot anchors: equal keys of 128 bits are equal bytes
                w = b.filter(pa.array(one))
                key, also = np.asarray(w.column("key")), np.asarray(w.column("also"))
                same = np.empty(len(key), bool)
                same[1:] = (key[1:] == key[:-1]) & (also[1:] == also[:-1])
                same[0] = last == (key[0], also[0])
                last = (key[-1], also[-1])
                w = w.filter(pa.array(same))
                start = np.asarray(w.column("start"))
                yield pa.RecordBatch.from_arrays([w.column("id"), w.column("sub"), w.column("start"), pa.array((start + length).astype(np.int32))], ["id", "sub", "start", "stop"])
                b = b.filter(pa.array(~one))
            if not b.num_rows:
                continue
            held.append(b)
            size += b.nbytes
            if size < chunk:
                continue
            t = pa.Table.from_batches(held).combine_chunks()
            key = np.asarray(t.column("key"))
            cuts = np.flatnonzero(key[1:] != key[:-1]) + 1  # where a chunk may end; the last key may go on
            at, used = 0, np.cumsum(np.asarray(pa.compute.binary_length(t.column("bytes"))))
            while True:
                goal = (used[at - 1] if at else 0) + chunk
                fit = cuts[(cuts > at)]
                if not len(fit) or used[-1] < goal:
                    break
                nxt = fit[max(0, int(np.searchsorted(used[fit - 1], goal, side="right")) - 1)]
                yield from index(t.slice(at, nxt - at))
                at = int(nxt)
            rest = t.slice(at)
            held, size = rest.combine_chunks().to_batches(), rest.nbytes
        while held:
            t = pa.Table.from_batches(held).combine_chunks()
            key = np.asarray(t.column("key"))
            used = np.cumsum(np.asarray(pa.compute.binary_length(t.column("bytes"))))
            cuts = np.append(np.flatnonzero(key[1:] != key[:-1]) + 1, len(key))
            nxt = int(cuts[max(0, int(np.searchsorted(used[cuts - 1], chunk, side="right")) - 1)])
            yield from index(t.slice(0, nxt))
            held = t.slice(nxt).to_batches() if nxt < len(key) else []

    return rows.mapInArrow(run, "id bigint, sub bigint, start int, stop int")


def numbered(docs: DataFrame, id_col: str, text_col: str) -> tuple[DataFrame, DataFrame]:
    """(doc_id, id, sub, text) of the rows, and of the documents, each once.

    id orders null last; sub tells the documents of one id apart. Where ids are
    unique, both are the same scan.
    """
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))
    rows = rows.withColumn("id", F.coalesce("doc_id", F.lit(2**63 - 1).cast("long")))
    repeated = rows.groupBy("id").count().where("count > 1").limit(1).count() > 0
    rows = rows.select("doc_id", "id", (F.xxhash64("text") if repeated else F.lit(0).cast("long")).alias("sub"), "text")
    return rows, rows.dropDuplicates(["id", "sub"]) if repeated else rows


def repeated_spans(texts: DataFrame, length: int = 100, hot: int = HOT, chunk: int = CHUNK) -> DataFrame:
    """Byte ranges (id, sub, start, stop) that are repeats; they may overlap."""
    rows = extent_rows(texts, length).repartition("a").sortWithinPartitions("a", "e", "id", "sub", "start")
    told = materialize(repeats_and_needs(rows, length, hot), "passages-told")

    need = told.where(F.col("kind") == NEEDED).select("id", "sub", "start")
    bits = max(PLACE_BITS[0], min(PLACE_BITS[1], texts.count().bit_length() + 8))
    at = key_bitmap(need, bits, lambda b: _places(*(np.asarray(c) for c in b.columns)))
    split = key_bitmap(told.where(F.col("kind") == HOT_ANCHOR).select("a"), 20)
    sent = needed_bytes(texts, at, split, length).repartition("key", "also").sortWithinPartitions("one", "key", "also", "id", "sub", "start")
    return told.where(F.col("kind") == MARK).select("id", "sub", "start", "stop").union(marked(sent, length, chunk))


def kept_bytes(data: bytes, spans) -> tuple[int, int, bytes]:
    """(bytes removed, runs removed, bytes kept) of a text and the ranges to remove."""
    if not len(spans):
        return 0, 0, data
    edge = np.zeros(len(data) + 1, np.int64)
    s, e = np.array(spans, dtype=np.int64).T
    np.add.at(edge, s, 1)
    np.add.at(edge, e, -1)
    out = np.cumsum(edge[:-1]) > 0
    runs = int(out[0]) + int((out[1:] & ~out[:-1]).sum())
    return int(out.sum()), runs, np.frombuffer(data, np.uint8)[~out].tobytes()


def remove_repeats(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", length: int = 100, hot: int = HOT, chunk: int = CHUNK, texts_too: bool = False) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256[, kept]) of each document."""
    rows, once = numbered(docs, id_col, text_col)
    spans = repeated_spans(once.select("id", "sub", "text"), length, hot, chunk)
    per = spans.groupBy("id", "sub").agg(F.collect_list(F.struct("start", "stop")).alias("spans"))
    joined = rows.join(per, ["id", "sub"], "left").select("doc_id", "text", "spans")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out: list[list] = [[], [], [], [], []]
            data, at = buffers(b.column(1))
            for i, spans in enumerate(b.column(2)):
                text = data[at[i] : at[i + 1]].tobytes()
                s = spans.values
                pairs = np.stack([np.asarray(s.field(0)), np.asarray(s.field(1))], 1) if s is not None and len(s) else []
                removed, runs, kept = kept_bytes(text, pairs) if len(pairs) else (0, 0, text)
                for held, x in zip(out, (len(text), removed, runs, hashlib.sha256(kept).hexdigest(), kept), strict=True):
                    held.append(x)
            cols = [b.column(0), *(pa.array(x, pa.int64()) for x in out[:3]), pa.array(out[3], pa.string())]
            yield pa.RecordBatch.from_arrays([*cols, pa.array(out[4], pa.binary())][: 6 if texts_too else 5], ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept"][: 6 if texts_too else 5])

    return joined.mapInArrow(run, "doc_id bigint, n_bytes bigint, n_removed bigint, n_spans bigint, kept_sha256 string" + ", kept binary" * texts_too)
