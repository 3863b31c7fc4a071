"""N-gram Jaccard join: classes of documents linked by similar shingle sets.

A document's set is its distinct shingles of ``words`` words (ASCII lower case).
Two documents link when 100 |A n B| >= percent |A u B|. The result is the
connected component of each document and the number of its links; no similar
pair is lost.

1. A count sketch of bounded size over all shingles of all documents orders them
   rare first (sketch count, then hash: one order for all).
2. A document keeps the first n - ceil(percent n / 100) + 1 shingles of that
   order: similar documents share one of them. Documents with equal sets are
   one class, which is listed once.
3. The lists of classes that share a prefix shingle are formed by one shuffle
   of (shingle, class, size, position); lists of one are dropped. Length and
   positional filters drop members that cannot have a partner in the list (by a
   sweep over sizes), and lists with the same members become one.
4. Only classes in a list get a signature, a parity bitmap of the set that
   bounds the symmetric difference from below (the suffix filter), and only those
   of a pair that passes it get their whole set, from one more scan. First the
   passing pairs of a spanning forest are verified, in each list or, of a long
   one, in its parts and among one member of each part. Lists that are connected
   now need no further look. In the others every passing pair between different
   components is verified, in squares of parts, whatever the number of lists it
   is in; a scan for sets that are then still missing is made if there are any.
   A group of n near copies thus costs about n verifications.
5. For the numbers of links, every pair of classes of a component is compared
   once: components are split into squares of parts of bounded size, each of
   which gets the sets, counts intersections by matrix products and tells each
   class how many documents it links to there. No pair leaves a task.

Shingles are 64-bit hashes. A class is known by 128 bits of its set: a 64-bit
digest names it, a second one tells apart sets that share the first (then the
name is changed).

Defined results: a document without words (or with null text) has no shingles,
a null class and component of its own (its doc_id), and no links; one with fewer
words than a shingle takes has one; a null doc_id never names a component that
has others; repeated rows each get a result and link to each other. Other columns
do not matter.

Scale: texts are scanned four times (five, if the squares of long lists give pairs
of further classes) and never shuffled. Shuffled are about 16 % of the shingles at
85 % (as prefix entries), the signatures of listed classes (4 to 8 bits a shingle),
then only the sets of classes with a candidate that passes. Tables are joined by
class, one row each; documents get their class's result by a join that broadcasts
the labels of the largest classes (at most ``common.HOT_LABELS``) and shuffles the
rest. Broadcast are two more tables of bounded size: the sketch and a bitmap of the
classes wanted, which prunes the later scans and is exact or not without effect on
the result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from skewroute.llm.bitmaps import NO_ID, Bitmap, blocks, key_bitmap, merged
from skewroute.llm.common import WORD, fresh, join_labels, materialize, release
from skewroute.llm.components import components
from skewroute.llm.textkernels import mix64, shingles, text_blocks, words

SKETCH_BITS = 19, 23  # least and most; in between about twice the number of documents
MAP_BITS = 24, 28
CHUNK = 2048
FEW = 64
SPLIT = 1024  # members of a list that one task compares with as many others
SQUARE_SHINGLES = 1 << 20  # shingles of the sets that one task compares with as many others
MAX_SIGNATURE_BITS = 1 << 16


# ---------------------------------------------------------------- sets

def shingle_sets(column: pa.Array, n: int) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(first text, set sizes, sets one after the other), each set sorted."""
    for first, counts, h in words(column, lower=True):
        s, made = shingles(h, counts, n)
        doc = np.repeat(np.arange(len(made)), made)
        order = np.lexsort((s, doc))
        s = s[order]
        keep = np.ones(len(s), bool)
        keep[1:] = (s[1:] != s[:-1]) | (doc[1:] != doc[:-1])
        yield first, np.bincount(doc[keep], minlength=len(made)).astype(np.int64), s[keep]


def digests(sizes: np.ndarray, sets: np.ndarray, salt: int = 0xD6E8FEB86659FD93) -> np.ndarray:
    """A 64-bit digest of each set; 0 for the empty one."""
    total = np.concatenate([np.zeros(1, np.uint64), np.cumsum(mix64(sets ^ np.uint64(salt)), dtype=np.uint64)])
    end = np.cumsum(sizes)
    d = mix64(total[end] - total[end - sizes] + sizes.astype(np.uint64))
    return np.where(sizes > 0, np.maximum(d, np.uint64(1)), np.uint64(0))


def prefix_length(n: np.ndarray, percent: int) -> np.ndarray:
    return n - -(-percent * n // 100) + 1


def least_overlap(a, b, percent: int):
    """The smallest intersection with which sets of these sizes link."""
    return -(-percent * (a + b) // (100 + percent))


def signature_bits(n: int) -> int:
    return min(MAX_SIGNATURE_BITS, max(64, 1 << int(4 * n - 1).bit_length()))


def signature(s: np.ndarray) -> bytes:
    """Parities of the set's shares of a number of slots that grows with it."""
    bits = signature_bits(len(s))
    odd = np.bincount((s & np.uint64(bits - 1)).astype(np.int64), minlength=bits) & 1
    return np.packbits(odd.astype(np.uint8), bitorder="little").tobytes()


def shared_size(a: np.ndarray, b: np.ndarray) -> int:
    """Numbers that two sets have in common."""
    both = np.concatenate([a, b])
    both.sort()
    return int((both[1:] == both[:-1]).sum())


def folded(sig: bytes, size: int) -> np.ndarray:
    """A signature at a smaller size: halves of a parity bitmap add up."""
    x = np.frombuffer(sig, dtype=np.uint64)
    while len(x) * 64 > size:
        x = x[: len(x) // 2] ^ x[len(x) // 2 :]
    return x


# ---------------------------------------------------------------- passes over texts

def bits_for(n: int, extra: int, span: tuple[int, int]) -> int:
    return max(span[0], min(span[1], int(n).bit_length() + extra))


def count_sketch(texts: DataFrame, n: int, bits: int) -> np.ndarray:
    """Shingle occurrences by the hash's top bits, over all texts."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(1 << bits, np.int64)
        for b in batches:
            for _, c, h in words(b.column(1), lower=True):
                s, _ = shingles(h, c, n)
                slot = (s >> np.uint64(64 - bits)).astype(np.int64)
                if len(total) <= 8 * len(slot):
                    total += np.bincount(slot, minlength=len(total))
                else:
                    np.add.at(total, slot, 1)
        yield blocks(np.minimum(total, 2**32 - 1).astype(np.uint32))

    parts = texts.mapInArrow(count, "block int, v binary")
    found = merged(parts, np.uint32, np.int64, np.add, 64)
    return found if len(found) else np.zeros(1 << bits, np.int64)


def describe(texts: DataFrame, sketch: np.ndarray, n: int, percent: int) -> DataFrame:
    """(id, tag, cls, other, n, prefix) of rows (id, text, tag): the prefix is given once a task for each class.

    ``cls`` and ``other`` are two digests of the set.
    """
    counts = texts.sparkSession.sparkContext.broadcast(np.minimum(sketch, 2**32 - 1).astype(np.uint32))
    bits = len(sketch).bit_length() - 1

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rare, seen = counts.value, set()
        for b in batches:
            for part in text_blocks(b, 1):
                sizes, cls, other, prefix, lengths = [], [], [], [], []
                for _, size, sets in shingle_sets(part.column(1), n):
                    d, d2 = digests(size, sets), digests(size, sets, 0x2545F4914F6CDD1D)
                    doc = np.repeat(np.arange(len(size)), size)
                    often = rare[(sets >> np.uint64(64 - bits)).astype(np.int64)]
                    order = np.lexsort((sets, often, doc))
                    ranked = sets[order]
                    first = np.cumsum(size) - size
                    take = np.where(size > 0, prefix_length(size, percent), 0)
                    for i, c in enumerate(zip(d.tolist(), d2.tolist(), strict=True)):
                        if c in seen:
                            take[i] = 0
                        seen.add(c)
                    at = np.repeat(first, take) + np.arange(take.sum()) - np.repeat(np.cumsum(take) - take, take)
                    prefix.append(ranked[at])
                    lengths.append(take)
                    sizes.append(size)
                    cls.append(d)
                    other.append(d2)
                cut = np.concatenate([[0], np.cumsum(np.concatenate(lengths))]) if lengths else np.zeros(1)
                flat = np.concatenate(prefix).view(np.int64) if prefix else np.zeros(0, np.int64)
                yield pa.RecordBatch.from_arrays([
                    part.column(0), part.column(2), pa.array(np.concatenate(cls).view(np.int64)), pa.array(np.concatenate(other).view(np.int64)), pa.array(np.concatenate(sizes)),
                    pa.ListArray.from_arrays(pa.array(cut.astype(np.int32)), pa.array(flat)),
                ], ["id", "tag", "cls", "other", "n", "prefix"])

    return texts.mapInArrow(run, "id bigint, tag bigint, cls bigint, other bigint, n bigint, prefix array<bigint>")


def shared_names(told: DataFrame) -> list[int]:
    """The ``cls`` that two different sets have (as good as always none)."""
    return [r["cls"] for r in told.groupBy("cls").agg(F.min("other").alias("low"), F.max("other").alias("high")).where("low <> high").select("cls").collect()]


def told_apart(rows: DataFrame, shared: list[int]) -> DataFrame:
    """Rows with ``cls`` changed where two sets share it; ``cls`` then names a set by 128 bits."""
    return rows.withColumn("cls", F.when(F.col("cls").isin(shared), F.xxhash64("cls", "other")).otherwise(F.col("cls"))) if shared else rows


def listed_sets(texts: DataFrame, bitmap: Bitmap, n: int, what: str) -> DataFrame:
    """(cls, other, n, ``what``) of the texts whose id's bit is set, each class once: its signature ``sig`` or its set ``members``."""
    wanted = texts.sparkSession.sparkContext.broadcast(bitmap)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[tuple[int, int]] = set()
        for b in batches:
            for part in text_blocks(b, 1):
                mine = wanted.value.has(np.asarray(pa.compute.fill_null(part.column(0), NO_ID)))
                out: list[tuple] = []
                for _, size, sets in shingle_sets(part.column(1).filter(pa.array(mine)), n):
                    d, d2 = digests(size, sets).view(np.int64).tolist(), digests(size, sets, 0x2545F4914F6CDD1D).view(np.int64).tolist()
                    end = np.cumsum(size)
                    for i in np.flatnonzero(size > 0):
                        if (c := (d[i], d2[i])) not in seen:
                            seen.add(c)
                            s = sets[end[i] - size[i] : end[i]]
                            out.append((*c, size[i], signature(s) if what == "sig" else s.tobytes()))
                if out:
                    c, o, m, s = zip(*out, strict=True)
                    yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()), pa.array(o, pa.int64()), pa.array(m, pa.int64()), pa.array(s, pa.binary())], ["cls", "other", "n", what])

    rows = texts.mapInArrow(run, f"cls bigint, other bigint, n bigint, {what} binary")
    return rows.groupBy("cls", "other").agg(F.first("n").alias("n"), F.first(what).alias(what))


# ---------------------------------------------------------------- lists

def _range_max(x: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
    """The largest of x[lo:hi] for each pair of bounds; -1 for empty ranges."""
    out = np.full(len(lo), -1, np.int64)
    width, level = 1, x
    while len(level):
        now = (hi - lo >= width) & (hi - lo < 2 * width)
        out[now] = np.maximum(level[lo[now]], level[hi[now] - width])
        level = np.maximum(level[:-width], level[width:]) if len(level) > width else level[:0]
        width *= 2
    return out


def useful(n: np.ndarray, pos: np.ndarray, percent: int) -> np.ndarray:
    """Members of one list that pass the length and positional filters with some other member.

    As first common shingle it leaves the rest of both to share. Sets of sizes a
    and b thus need a + b <= s(rest) for both, so b is in a range of sizes that a
    and its position tell, and b's own reach is at least a: a sweep over the
    distinct sizes with the furthest reach of each. Short lists are compared whole.
    """
    if len(n) <= FEW:
        a, p = n[:, None], pos[:, None]
        ok = (np.minimum(a - p, n - pos) >= least_overlap(a, n, percent)) & (100 * np.minimum(a, n) >= percent * np.maximum(a, n))
        ok[np.arange(len(n)), np.arange(len(n))] = False
        return ok.any(1)
    reach = (n - pos) * (100 + percent) // percent - n
    order = np.lexsort((reach, n))
    sizes, first, count = np.unique(n[order], return_index=True, return_counts=True)
    last = first + count - 1
    best = reach[order][last]
    mine = np.searchsorted(sizes, n)
    lo = np.searchsorted(sizes, -(-percent * n // 100))
    hi = np.searchsorted(sizes, np.minimum(100 * n // percent, reach), side="right")
    others = np.maximum(_range_max(best, np.minimum(lo, mine), np.minimum(mine, np.maximum(hi, lo))), _range_max(best, np.maximum(mine + 1, lo), np.maximum(hi, np.maximum(mine + 1, lo))))
    # Among members of its own size, the furthest reach of another one.
    second = np.where(count > 1, reach[order][np.maximum(last - 1, 0)], -1)
    top = np.zeros(len(n), bool)
    top[order[last]] = True
    own = np.where(top, second[mine], best[mine])
    inside = (mine >= lo) & (mine < hi)
    return np.maximum(others, np.where(inside, own, -1)) >= n


def _group_edges(key: np.ndarray) -> np.ndarray:
    return np.concatenate([[0], np.flatnonzero(key[1:] != key[:-1]) + 1, [len(key)]])


def lists_of(sorted_rows: DataFrame, percent: int, split: int) -> DataFrame:
    """(list, cls, c) from rows (tok, cls, n, pos) sorted by token: lists of two or more, equal ones merged, and how many parts each has."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[int] = set()
        held: list[list[np.ndarray]] = []  # of the last token, which may go on

        def emit(tok, cls, n, pos) -> Iterator[pa.RecordBatch]:
            new = np.ones(len(tok), bool)
            new[1:] = (tok[1:] != tok[:-1]) | (cls[1:] != cls[:-1])
            tok, cls, n, pos = tok[new], cls[new], n[new], pos[new]
            cut = _group_edges(tok)
            many = np.flatnonzero(np.diff(cut) > 1)
            keys, members, parts = [], [], []
            for g in many:
                lo, hi = cut[g], cut[g + 1]
                ok = useful(n[lo:hi], pos[lo:hi], percent)
                if ok.any():
                    m = cls[lo:hi][ok]
                    k = int(mix64(np.array([mix64(m.view(np.uint64)).sum(dtype=np.uint64)], np.uint64)).view(np.int64)[0])
                    if k not in seen:
                        seen.add(k)
                        keys.append(np.full(len(m), k))
                        members.append(m)
                        parts.append(np.full(len(m), -(-len(m) // split)))
            if keys:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x).astype(np.int64)) for x in (keys, members, parts)], ["list", "cls", "c"])

        for b in batches:
            if not b.num_rows:
                continue
            cols = [np.asarray(c) for c in b.columns]
            if held and cols[0][-1] == held[0][0][-1]:
                held.append(cols)
                continue
            open_from = int(np.searchsorted(cols[0], cols[0][-1]))
            held.append([c[:open_from] for c in cols])
            yield from emit(*(np.concatenate(x) for x in zip(*held, strict=True)))
            held = [[c[open_from:] for c in cols]]
        if held:
            yield from emit(*(np.concatenate(x) for x in zip(*held, strict=True)))

    return sorted_rows.mapInArrow(run, "list bigint, cls bigint, c bigint").distinct()


def _colored(lists: DataFrame) -> DataFrame:
    return lists.withColumn("color", F.pmod(F.xxhash64("cls"), F.col("c")))


def in_parts(lists: DataFrame) -> DataFrame:
    """(list, lo, hi, color, cls): each part of a list for itself, and one member of each part of a long list together."""
    rows = _colored(lists)
    heads = rows.where("c > 1").groupBy("list", "color").agg(F.min("cls").alias("cls"))
    none = F.lit(-1).cast("long")
    return rows.select("list", F.col("color").alias("lo"), F.col("color").alias("hi"), "color", "cls").union(heads.select("list", none, none, none, "cls"))


def in_squares(rows: DataFrame) -> DataFrame:
    """Rows (key, cls, c, ...) with (lo, hi, color): squares of parts, in one of which each two members meet.

    A list of c parts has c squares for each of them; a member goes to those of its color.
    """
    rows = _colored(rows)
    rows = rows.withColumn("other_part", F.explode(F.sequence(F.lit(0).cast("long"), F.col("c") - 1)))
    return rows.withColumns({"lo": F.least("color", "other_part"), "hi": F.greatest("color", "other_part")}).drop("other_part", "c")


def passing(n1, s1, n2, s2, percent: int) -> np.ndarray:
    """Which pairs may link by length and by the parity bitmaps, as a matrix."""
    a, b = n1[:, None], n2[None]
    ok = 100 * np.minimum(a, b) >= percent * np.maximum(a, b)
    apart = np.zeros(ok.shape, np.int64)
    for w in range(s1.shape[1]):
        apart += np.bitwise_count(s1[:, w][:, None] ^ s2[:, w][None])
    return ok & (apart <= a + b - 2 * least_overlap(a, b, percent))


def forest(adjacent: np.ndarray) -> list[tuple[int, int]]:
    """Edges of a breadth-first spanning forest that starts at nodes of high degree."""
    edges: list[tuple[int, int]] = []
    open_ = adjacent.any(1)
    for root in np.argsort(-adjacent.sum(1), kind="stable"):
        if not open_[root]:
            continue
        open_[root] = False
        queue = [int(root)]
        for u in queue:
            new = np.flatnonzero(adjacent[u] & open_)
            open_[new] = False
            edges += [(u, int(v)) for v in new]
            queue += new.tolist()
    return edges


def _matrix_of(sigs: list[bytes]) -> np.ndarray:
    size = 8 * min(map(len, sigs))
    return np.stack([folded(s, size) for s in sigs])


def candidate_pairs(members: DataFrame, percent: int, by_component: bool) -> DataFrame:
    """(a, b) to verify, from rows (list, lo, hi, color, cls, n, sig[, root]) sorted by square and size.

    Without components, a spanning forest of each list's passing pairs; with
    them, all passing pairs between different components. Long lists are
    compared in square chunks.
    """

    def pairs(cls, n, sigs, root, color) -> Iterator[tuple[int, int]]:
        mixed = color.min() != color.max()  # a square of two colours: only pairs across belong to it
        for i in range(0, len(cls), CHUNK):
            for j in range(i, len(cls), CHUNK):
                x, y = slice(i, i + CHUNK), slice(j, j + CHUNK)
                if 100 * n[x][-1] < percent * n[y][0]:  # sorted by size: nothing further can pass
                    break
                if root is not None and (root[x] == root[x][0]).all() and (root[y] == root[x][0]).all():
                    continue
                both = _matrix_of([*sigs[x], *sigs[y]]) if j > i else _matrix_of(sigs[x])
                k = len(n[x])
                s1, s2 = both[:k], both[k:] if j > i else both
                ok = passing(n[x], s1, n[y], s2, percent)
                if mixed:
                    ok &= color[x][:, None] != color[y][None]
                if root is not None:
                    ok &= root[x][:, None] != root[y][None]
                    if j == i:
                        ok = np.triu(ok, 1)
                    u, v = np.nonzero(ok)
                    yield from zip(cls[x][u].tolist(), cls[y][v].tolist(), strict=True)
                elif j == i:
                    np.fill_diagonal(ok, False)
                    yield from ((int(cls[i + u]), int(cls[i + v])) for u, v in forest(ok))
                else:
                    square = np.zeros((sum(ok.shape),) * 2, bool)
                    square[:k, k:] = ok
                    square |= square.T
                    here = np.concatenate([cls[x], cls[y]])
                    yield from ((int(here[u]), int(here[v])) for u, v in forest(square))

    done: set[tuple[int, int]] = set()  # of a task

    def work(t: pa.Table) -> pa.RecordBatch:
        color = np.asarray(t.column("color"))
        cls, n = np.asarray(t.column("cls")), np.asarray(t.column("n"))
        sigs = t.column("sig").to_pylist()
        root = np.asarray(t.column("root")) if by_component else None
        found: list[tuple[int, int]] = []
        cut = _group_edges(_square_numbers(t, "list"))
        for lo, hi in zip(cut[:-1], cut[1:], strict=True):
            for a, b in pairs(cls[lo:hi], n[lo:hi], sigs[lo:hi], None if root is None else root[lo:hi], color[lo:hi]):
                p = (a, b) if a < b else (b, a)
                if p not in done:
                    done.add(p)
                    found.append(p)
        return pa.RecordBatch.from_arrays([pa.array([x[0] for x in found], pa.int64()), pa.array([x[1] for x in found], pa.int64())], ["a", "b"])

    run = _whole_squares(work, "list")
    return members.mapInArrow(run, "a bigint, b bigint").distinct()


def verified(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Those pairs (u, v) whose sets really link."""
    left = sets.select(F.col("cls").alias("a"), F.col("members").alias("x"))
    right = sets.select(F.col("cls").alias("b"), F.col("members").alias("y"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            keep = []
            for x, y in zip(b.column(2), b.column(3), strict=True):
                p, q = (np.frombuffer(v.as_buffer(), np.uint64) for v in (x, y))
                shared = shared_size(p, q)
                keep.append(100 * shared >= percent * (len(p) + len(q) - shared))
            mask = pa.array(keep, pa.bool_())
            yield pa.RecordBatch.from_arrays([b.column(0).filter(mask), b.column(1).filter(mask)], ["u", "v"])

    return pairs.join(right, "b").join(left, "a").select("a", "b", "x", "y").mapInArrow(run, "u bigint, v bigint")


# ---------------------------------------------------------------- links

def intersections(sets: list[np.ndarray], lo: int) -> np.ndarray:
    """Sizes of the intersections of the first ``lo`` sets with the others (with each other, if there are no others)."""
    size = np.array([len(x) for x in sets])
    both = np.concatenate(sets)
    who = np.repeat(np.arange(len(sets)), size)
    order = np.argsort(both, kind="stable")
    both, who = both[order], who[order]
    new = np.ones(len(both), bool)
    new[1:] = both[1:] != both[:-1]
    count = np.diff(np.append(np.flatnonzero(new), len(both)))
    keep = np.repeat(count > 1, count)  # a shingle of one set alone is in no intersection
    who, column = who[keep], (np.cumsum(new) - 1)[keep]
    column = np.unique(column, return_inverse=True)[1]
    alone = lo == len(sets)
    out = np.zeros((lo, lo if alone else len(sets) - lo), np.float32)
    width = max(64, (1 << 22) // len(sets))
    edges = np.searchsorted(column, np.arange(0, (column[-1] if len(column) else -1) + width + 1, width))
    for a, b, base in zip(edges[:-1], edges[1:], range(0, len(edges) * width, width), strict=False):
        if b > a:
            m = np.zeros((len(sets), width), np.float32)
            m[who[a:b], column[a:b] - base] = 1
            out += m[:lo] @ (m if alone else m[lo:]).T
    return out.astype(np.int64)


def links_of(squares: DataFrame, percent: int) -> DataFrame:
    """(cls, links) from rows (root, lo, hi, color, cls, n, weight, members) sorted by square: documents that each class links to there."""

    def count(across: bool, color: np.ndarray, n: np.ndarray, weight: np.ndarray, sets: list[np.ndarray]) -> np.ndarray:
        if across and color.min() == color.max():  # the other part is empty
            return np.zeros(len(n), np.int64)
        order = np.argsort(color, kind="stable")
        lo = int((color == color[order[0]]).sum())
        shared = intersections([sets[i] for i in order], lo)
        a, b = n[order[:lo]], n[order[lo:]] if lo < len(n) else n[order]
        linked = 100 * shared >= percent * (a[:, None] + b[None] - shared)
        out = np.zeros(len(n), np.int64)
        if lo == len(n):
            np.fill_diagonal(linked, False)
            out[order] = linked @ weight[order]
        else:
            out[order[:lo]], out[order[lo:]] = linked @ weight[order[lo:]], weight[order[:lo]] @ linked
        return out

    def work(t: pa.Table) -> pa.RecordBatch:
        color, n, weight, a, b = (np.asarray(t.column(c)) for c in ("color", "n", "weight", "lo", "hi"))
        sets = [np.frombuffer(x.as_buffer(), np.uint64) for x in t.column("members")]
        cut = _group_edges(_square_numbers(t, "root"))
        found = np.concatenate([count(bool(a[lo] != b[lo]), color[lo:hi], n[lo:hi], weight[lo:hi], sets[lo:hi]) for lo, hi in zip(cut[:-1], cut[1:], strict=True)])
        some = np.flatnonzero(found)
        return pa.RecordBatch.from_arrays([t.column("cls").combine_chunks().take(pa.array(some)), pa.array(found[some])], ["cls", "links"])

    return squares.mapInArrow(_whole_squares(work, "root"), "cls bigint, links bigint").groupBy("cls").agg(F.sum("links").alias("links"))


def _square_numbers(t: pa.Table, key: str) -> np.ndarray:
    k = [np.asarray(t.column(c)) for c in (key, "lo", "hi")]
    new = np.zeros(len(k[0]), np.int64)
    for x in k:
        new[1:] |= x[1:] != x[:-1]
    return np.cumsum(new)


def _whole_squares(work, key: str):
    """A function over sorted batches that calls ``work`` with tables of whole squares, a few megabytes at a time."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        for b in batches:
            if not b.num_rows:
                continue
            held.append(b)
            t = pa.Table.from_batches(held)
            last = int(_group_edges(_square_numbers(t, key))[-2])  # the last square may go on
            if last:
                yield work(t.slice(0, last).combine_chunks())
                held = t.slice(last).combine_chunks().to_batches()
        if held:
            yield work(pa.Table.from_batches(held).combine_chunks())

    return run


# ---------------------------------------------------------------- the join

def _classified(docs: DataFrame, id_col: str, text_col: str, words: int, percent: int, links: bool = False) -> DataFrame:
    """(id, tag, cls, n, root, class_id, component_id, n_links) of each row; root names its component, tag its text."""
    text = F.col(text_col).cast("string")
    texts = docs.select(F.col(id_col).cast("long").alias("id"), text.alias("text"), F.xxhash64(text).alias("tag"))
    plain = texts.select("id", "text")
    total = docs.count()
    sketch = count_sketch(plain, words, bits_for(total, 1, SKETCH_BITS))
    bits = bits_for(total, 4, MAP_BITS)
    told = materialize(describe(texts, sketch, words, percent), "jaccard-docs")
    shared = shared_names(told)
    told = told_apart(told, shared)
    entries = told.select("cls", "n", F.posexplode("prefix").alias("pos", "tok")).select("tok", "cls", "n", F.col("pos").cast("long").alias("pos"))
    lists = materialize(lists_of(entries.repartition("tok").sortWithinPartitions("tok", "cls"), percent, SPLIT), "jaccard-lists")
    classes = told.where("n > 0").groupBy("cls").agg(F.first("n").alias("n"), F.min("id").alias("class_id"), F.count(F.lit(1)).alias("weight"))
    classes = materialize(classes, "jaccard-classes")

    def given(wanted: DataFrame, what: str) -> DataFrame:
        """(cls, n, ``what``) of classes, from one row of each; of a few others, too."""
        owners = classes.join(wanted.distinct(), "cls", "left_semi").select("class_id")
        return told_apart(listed_sets(plain, key_bitmap(owners, bits), words, what), shared).select("cls", "n", what)

    def ends(pairs: DataFrame) -> DataFrame:
        return pairs.select(F.col("a").alias("cls")).union(pairs.select(F.col("b").alias("cls")))

    signed = materialize(given(lists.select("cls"), "sig"), "jaccard-signatures")

    def sorted_members(df: DataFrame) -> DataFrame:
        return df.join(signed, "cls").repartition("list", "lo", "hi").sortWithinPartitions("list", "lo", "hi", "n", "cls")

    first = materialize(candidate_pairs(sorted_members(in_parts(lists)), percent, by_component=False), "jaccard-pairs")
    sets = materialize(given(ends(first), "members"), "jaccard-sets")
    edges = materialize(verified(first, sets, percent), "jaccard-links")
    roots = materialize(components(edges), "jaccard-roots")
    labelled = lists.join(roots.withColumnRenamed("node", "cls"), "cls", "left").withColumn("root", F.coalesce("root", "cls"))
    labelled = materialize(labelled, "jaccard-labelled")
    mixed = labelled.groupBy("list").agg(F.min("root").alias("low"), F.max("root").alias("high")).where("low <> high").select("list")
    open_lists = _with_bits(labelled.select("list", "cls", "c", "root"), key_bitmap(mixed, bits))
    second = materialize(candidate_pairs(sorted_members(in_squares(open_lists)), percent, by_component=True), "jaccard-pairs")
    held = [lists, labelled, signed, first, second, sets]
    if second.limit(1).count():
        # Mostly none: a class with a passing pair in its part of a list has one among the first.
        missing = materialize(ends(second).distinct().join(sets.select("cls"), "cls", "left_anti"), "jaccard-missing")
        few = materialize(_with_bits(sets.select("cls", "members"), key_bitmap(ends(second), bits)), "jaccard-few")
        held += [missing, few]
        if missing.limit(1).count():
            late = materialize(given(missing, "members").join(missing, "cls", "left_semi"), "jaccard-sets")
            held.append(late)
            sets, few = sets.union(late), few.union(late.select("cls", "members"))
        more = materialize(verified(second, few, percent), "jaccard-links")
        if more.limit(1).count():
            roots = materialize(components(edges.union(more)), "jaccard-roots")
    per = classes.join(roots.withColumnRenamed("node", "cls"), "cls", "left").withColumn("root", F.coalesce("root", "cls"))
    per = materialize(per, "jaccard-classes")
    whole = per.groupBy("root").agg(F.min("class_id").alias("component_id"), F.count(F.lit(1)).alias("kinds"), F.sum("n").alias("shingles"))
    label = materialize(join_labels(per, materialize(whole, "jaccard-components"), ["root"], "kinds"), "jaccard-labels")
    if links:
        part = F.greatest(F.ceil(F.col("shingles") / SQUARE_SHINGLES), F.ceil(F.col("kinds") / SPLIT)).cast("long")
        squares = in_squares(label.where("kinds > 1").select("root", "cls", "weight", part.alias("c")))
        squares = squares.join(sets.select("cls", "n", "members"), "cls").select("root", "lo", "hi", "color", "cls", "n", "weight", "members")
        squares = squares.repartition("root", "lo", "hi").sortWithinPartitions("root", "lo", "hi", "cls")
        others = materialize(links_of(squares, percent), "jaccard-counts")
        label = label.join(others, "cls", "left")
    release(*held)
    n_links = (F.col("weight") - 1 + F.coalesce("links", F.lit(0))) if links else F.lit(None).cast("long")
    label = label.select("cls", "root", "class_id", "component_id", "weight", n_links.alias("n_links"))
    light = told.select("id", "tag", "cls", "n")
    out = ["id", "tag", "cls", "n", "root", "class_id", "component_id", "n_links"]
    none = F.lit(None).cast("long")
    empty = light.where("n = 0").select("id", "tag", "cls", "n", none.alias("root"), F.col("id").alias("class_id"), F.col("id").alias("component_id"), F.lit(0).cast("long").alias("n_links"))
    return join_labels(light.where("n > 0"), label, ["cls"], "weight").select(*out).unionByName(empty)


def _with_bits(rows: DataFrame, bitmap: Bitmap) -> DataFrame:
    """Rows whose first column's bit is set."""
    wanted = rows.sparkSession.sparkContext.broadcast(bitmap)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield b.filter(pa.array(wanted.value.has(np.asarray(b.column(0)))))

    return rows.mapInArrow(run, rows.schema)


def jaccard_classes(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", words: int = 4, percent: int = 85) -> DataFrame:
    """(doc_id, n_shingles, component_id, class_id, n_links) of every row of ``docs``; n_links counts the rows it links to."""
    own = _classified(docs, id_col, text_col, words, percent, links=True)
    return own.select(F.col("id").alias("doc_id"), F.col("n").alias("n_shingles"), "component_id", "class_id", "n_links")


def linked_classes(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", words: int = 4, percent: int = 85) -> DataFrame:
    """(doc_id, class_id, component_id) alone, without the pass that counts links."""
    return _classified(docs, id_col, text_col, words, percent).select(F.col("id").alias("doc_id"), "class_id", "component_id")


def keep_one(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", words: int = 5, percent: int = 80) -> DataFrame:
    """``docs`` with one row of each component: that of its smallest id (null last), ties by the text's hash.

    Rows without words are in no group and all stay. Rows that repeat id and text
    are one group.
    """
    rows = materialize(_classified(docs, id_col, text_col, words, percent), "jaccard-rows").where("n > 0")
    best = F.min(F.struct(F.col("id").isNull().alias("none"), "id", "tag")).alias("b")
    chosen = rows.groupBy("root").agg(best).select("b.id", "b.tag")
    id_, tag, hit, order = fresh(docs, "kept_id", "kept_tag", "kept_hit", "kept_order")
    chosen = chosen.select(F.col("id").alias(id_), F.col("tag").alias(tag), F.lit(True).alias(hit))
    text = F.col(text_col).cast("string")
    found = docs.join(chosen, F.col(id_col).cast("long").eqNullSafe(F.col(id_)) & (F.xxhash64(text) == F.col(tag)), "left")
    found = found.where(F.col(hit) | ~F.coalesce(text, F.lit("")).rlike(WORD))
    if rows.groupBy("id", "tag").count().where("count > 1").limit(1).count():
        again = F.row_number().over(W.partitionBy(id_, tag, hit).orderBy(F.lit(0)))
        found = found.withColumn(order, F.when(F.col(hit), again).otherwise(1)).where(F.col(order) == 1)
    return found.select(*docs.columns)
