"""Document fingerprints as invertible Bloom lookup sketches, in DataFrame functions only.

A text's lines are cut where their content says so (``PIECES``: at a blank
between letters of certain kinds or after a stop, some letters after the last
cut), by one rule for texts of every length, and the pieces are hashed to
64-bit digests: an edit changes the pieces around it and no others. A sketch has
three tables of ``SLOTS`` cells (later ones of ``SMALL``); a digest is added to one cell of each: cells
count digests, and xor digests and digests of digests. Sketches of two versions
subtract cell by cell, which leaves only the pieces that differ, and peeling
recovers these: a cell that holds one digest (its second hash agrees) gives it
away, and it is taken out of its other cells. If cells remain, the sketch is
made larger: the digests are dealt to as many sketches as suit the worst case,
all digests differing, and a sketch that still can't be peeled is dealt to four,
``LEVELS`` times at most; past that (never met) the digest sets are compared.
With what only one side has, the likeness is the Jaccard index of the sets.

Everything is built from higher-order functions over arrays inside one
projection; a larger try is only evaluated where the smaller one failed.

``edited_fingerprints`` also makes each document's edited text: its last half
replaced by the beginning of the next document in descending doc_id. For the
next row without a global sort, rows fall into ranges of about ``BUCKET_ROWS``
rows by bounds from a sample of the ids, found by binary search. Rows are
shuffled once by range, and each range gets a copy of the first row of the range
after it. The sample only decides how even the ranges are.

Defined results: a null text is empty; two empty texts are alike (1.0), an
empty and another are not (0.0); equal texts have equal fingerprints; rows that
repeat an id are ordered by their texts' hash; null ids come last; a table of
one row is its own next. Other columns do not matter.

Scale: one shuffle of texts; the sample holds about ``SAMPLED`` ids a range and
at most ``MAX_RANGES`` ranges; the table of ranges' first ids is bounded by the
same number of rows and is broadcast. Rows that repeat an id are told apart by
their texts, so only rows equal in both must share a range.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from skewroute.llm.common import materialize

#: A piece ends after a stop, or where a word that ends in one half of the letters meets one that begins with the other; it holds 130 to 512 code points.
PIECES = r"[^\n]{128,510}?(?:[.!?]|[BDFHJLNPRTVXZbdfhjlnprtvxz](?=[\x20][ACEGIKMOQSUWYacegikmoqsuwy]))[\x20]|[^\n]{1,512}"
SLOTS, SMALL = 8, 4  # cells of a table in the first sketch and in later ones; powers of two
TABLES = 3
ROUNDS = 5
LEVELS = 6
LOAD = 3  # digests a sketch of the second try holds on average
BUCKET_ROWS = 256
MAX_RANGES = 65_536
SAMPLED = 16
WIDTH = 33


def _let(value: Column, body: Callable[[Column], Column]) -> Column:
    """``body`` of a value that is computed once."""
    return F.element_at(F.transform(F.array(value), body), 1)


def paragraph_digests(text: Column) -> Column:
    """Distinct digests of the pieces of a text."""
    pieces = F.regexp_extract_all(F.coalesce(text, F.lit("")), F.lit(PIECES), F.lit(0))
    return F.array_distinct(F.transform(pieces, lambda p: F.xxhash64(p)))


def _places(slots: int) -> Column:
    """(mask, bits) of each cell, table after table: a digest is in the cell if its bits under the mask are these."""
    width = (slots - 1).bit_length()
    pairs = [((slots - 1) << t * width, s << t * width) for t in range(TABLES) for s in range(slots)]
    return F.array(*[F.struct(F.lit(m).cast("long").alias("mask"), F.lit(v).cast("long").alias("bits")) for m, v in pairs])


def _in(x: Column, place: Column) -> Column:
    return x.bitwiseAND(place["mask"]) == place["bits"]


def _xor(a: Column, b: Column) -> Column:
    return a.bitwiseXOR(b)


def cells(digests: Column, slots: int = SLOTS) -> Column:
    """Cells of the sketch of an array of digests."""
    zero = F.lit(0).cast("long")
    return F.transform(
        _places(slots),
        lambda place: _let(
            F.filter(digests, lambda x: _in(x, place)),
            lambda here: F.struct(F.size(here).alias("c"), F.aggregate(here, zero, _xor).alias("k"), F.aggregate(here, zero, lambda a, x: _xor(a, F.xxhash64(x))).alias("h")),
        ),
    )


def less(a: Column, b: Column) -> Column:
    """Cells of one sketch less those of another."""
    return F.zip_with(a, b, lambda x, y: F.struct((x["c"] - y["c"]).alias("c"), _xor(x["k"], y["k"]).alias("k"), _xor(x["h"], y["h"]).alias("h")))


def peel(start: Column, slots: int = SLOTS) -> Column:
    """(plus, minus, clean): how many digests either side alone has, and whether nothing remains."""
    places = _places(slots)

    def a_round(state: Column, _: Column) -> Column:
        pure = F.filter(state["cells"], lambda c: (F.abs(c["c"]) == 1) & (F.xxhash64(c["k"]) == c["h"]))
        found = F.array_distinct(F.transform(pure, lambda c: F.struct(c["c"].alias("c"), c["k"].alias("k"))))

        def without(found: Column) -> Column:
            def cell(c: Column, place: Column) -> Column:
                mine = F.filter(found, lambda f: _in(f["k"], place))
                take = lambda a, f: F.struct((a["c"] - f["c"]).alias("c"), _xor(a["k"], f["k"]).alias("k"), _xor(a["h"], F.xxhash64(f["k"])).alias("h"))
                return F.when((c["c"] == 0) & (c["k"] == 0), c).otherwise(F.aggregate(mine, c, take))

            more = F.size(F.filter(found, lambda f: f["c"] == 1))
            return F.when(F.size(found) == 0, state).otherwise(
                F.struct(F.zip_with(state["cells"], places, cell).alias("cells"), (state["plus"] + more).alias("plus"), (state["minus"] + F.size(found) - more).alias("minus"))
            )

        return _let(found, without)

    first = F.struct(start.alias("cells"), F.lit(0).alias("plus"), F.lit(0).alias("minus"))
    empty = lambda s: F.forall(s["cells"], lambda c: (c["c"] == 0) & (c["k"] == 0) & (c["h"] == 0))
    return F.aggregate(F.sequence(F.lit(1), F.lit(ROUNDS)), first, a_round, lambda s: F.struct(s["plus"].alias("plus"), s["minus"].alias("minus"), empty(s).alias("clean")))


def _shifted(x: Column, bits: Column | int) -> Column:
    return F.call_function("shiftrightunsigned", x, F.lit(bits) if isinstance(bits, int) else bits)


def _exact(pair: Column) -> Column:
    """(plus, minus) of a pair of arrays by comparing them."""
    return F.struct(F.size(F.array_except(pair["a"], pair["b"])).alias("plus"), F.size(F.array_except(pair["b"], pair["a"])).alias("minus"))


def _dealt(pair: Column, parts: Column, which: Callable[[Column], Column]) -> Column:
    """A pair of arrays as an array of pairs, part by part."""
    own = lambda xs, g: F.filter(xs, lambda x: which(x) == g)
    return F.transform(F.sequence(F.lit(0).cast("long"), parts - 1), lambda g: F.struct(own(pair["a"], g).alias("a"), own(pair["b"], g).alias("b")))


def difference(a: Column, b: Column, parts: Column) -> Column:
    """(plus, minus) of two arrays of digests by about that number of sketches.

    Digests are dealt in two steps, so that the work grows with n^1.5 at most. Pairs
    of parts whose sketches can't be peeled are dealt to four for the next round.
    """
    side = F.ceil(F.sqrt(parts)).cast("long")
    modulo = lambda bits: lambda x: F.pmod(_shifted(x, bits), side)
    whole = F.struct(a.alias("a"), b.alias("b"))
    first = F.flatten(F.transform(_let(whole, lambda w: _dealt(w, side, modulo(12))), lambda p: _dealt(p, side, modulo(36))))
    small = lambda xs: cells(xs, SMALL)
    count = lambda xs, n: F.aggregate(xs, F.lit(0), lambda acc, x: acc + x[n])

    def a_level(state: Column, level: Column) -> Column:
        tried = F.transform(state["open"], lambda p: F.struct(p.alias("p"), peel(less(_let(p["a"], small), _let(p["b"], small)), SMALL).alias("t")))
        quarter = lambda x: _shifted(x, F.lit(62) - 2 * level).bitwiseAND(F.lit(3).cast("long"))

        def after(tried: Column) -> Column:
            good = F.transform(F.filter(tried, lambda x: x["t"]["clean"]), lambda x: x["t"])
            rest = F.transform(F.filter(tried, lambda x: ~x["t"]["clean"]), lambda x: _dealt(x["p"], F.lit(4).cast("long"), quarter))
            return _let(good, lambda g: F.struct(F.flatten(rest).alias("open"), (state["plus"] + count(g, "plus")).alias("plus"), (state["minus"] + count(g, "minus")).alias("minus")))

        return F.when(F.size(state["open"]) == 0, state).otherwise(_let(tried, after))

    def finish(state: Column) -> Column:
        left = F.transform(state["open"], _exact)
        return F.struct((state["plus"] + count(left, "plus")).alias("plus"), (state["minus"] + count(left, "minus")).alias("minus"))

    start = F.struct(first.alias("open"), F.lit(0).alias("plus"), F.lit(0).alias("minus"))
    return F.aggregate(F.sequence(F.lit(1), F.lit(LEVELS)), start, a_level, finish)


def likeness(a: Column, b: Column, cells_a: Column, cells_b: Column) -> Column:
    """Jaccard index of two arrays of digests with these sketches, from what peeling recovers."""
    enough = F.ceil((F.size(a) + F.size(b) + 1) / F.lit(LOAD))
    apart = _let(peel(less(cells_a, cells_b)), lambda t: F.when(t["clean"], F.struct(t["plus"].alias("plus"), t["minus"].alias("minus"))).otherwise(difference(a, b, enough)))
    of_all = lambda d: F.when(F.size(a) + d["minus"] == 0, F.lit(1.0)).otherwise((F.size(a) - d["plus"]) / (F.size(a) + d["minus"]))
    return _let(apart, of_all)


def fingerprint(sketch: Column) -> Column:
    """A sketch as text: count, digests and second digests of its cells in hex."""
    return F.array_join(F.transform(sketch, lambda c: F.concat_ws("-", c["c"].cast("string"), F.hex(c["k"]), F.hex(c["h"]))), ".")


def _sort_key(null: Column, order: Column, tie: Column) -> Column:
    """``WIDTH`` bytes that sort like (null, order, tie)."""
    ranked = lambda x: F.lpad(F.hex(x.bitwiseXOR(F.lit(-(2**63)).cast("long"))), 16, "0")
    return F.concat(null.cast("int").cast("string"), ranked(order), ranked(tie)).cast("binary")


def _range_of(key: Column, bounds: list[bytes]) -> Column:
    """How many of the sorted bounds are not above the key: a binary search in one literal of fixed-width entries."""
    steps = [1 << i for i in reversed(range(len(bounds).bit_length()))] or [1]
    padded = F.lit(b"".join(bounds) + b"~" * WIDTH * (2 * steps[0] - len(bounds)))
    entry = lambda i: F.substring(padded, i * WIDTH + 1, F.lit(WIDTH))
    return F.aggregate(F.array(*map(F.lit, steps)), F.lit(0), lambda at, step: F.when(entry(at + step - 1) <= key, at + step).otherwise(at))


def with_next(docs: DataFrame, bucket_rows: int = BUCKET_ROWS) -> DataFrame:
    """(bucket, k, id, text, guest): sorted by (guest, k) within a bucket, the next row is the next document."""
    rows = docs.select(F.col("doc_id").cast("long").alias("id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    # Ascending order of (null last, complement of the id, hash of the text) is descending order of ids.
    key = _sort_key(F.col("id").isNull(), F.coalesce(F.bitwise_not("id"), F.lit(0).cast("long")), F.xxhash64("text"))
    rows = rows.select(key.alias("k"), "id", "text")
    n = docs.count()
    ranges = max(1, min(MAX_RANGES, -(-n // bucket_rows)))
    bounds: list[bytes] = []
    if ranges > 1:
        stride = max(1, n // (ranges * SAMPLED))
        some = sorted(bytes(r[0]) for r in rows.where(F.pmod(F.xxhash64("k"), F.lit(stride)) == 0).select("k").collect())
        bounds = sorted({some[i * len(some) // ranges] for i in range(1, ranges)} if some else [])
    rows = rows.withColumn("bucket", _range_of(F.col("k"), bounds))
    # The first row of each range, and the range before it (cyclically) that it also visits.
    firsts = rows.groupBy("bucket").agg(F.min("k").alias("first"))
    order = W.orderBy("bucket")
    every = order.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    firsts = materialize(firsts.select(F.coalesce(F.lag("bucket").over(order), F.last("bucket").over(every)).alias("to"), "first"), "iblt-firsts")
    guests = rows.join(F.broadcast(firsts), F.col("k") == F.col("first")).select("k", "id", "text", F.col("to").alias("bucket"), F.lit(1).alias("guest"))
    return rows.select("k", "id", "text", "bucket", F.lit(0).alias("guest")).unionByName(guests)


def edited_fingerprints(docs: DataFrame, bucket_rows: int = BUCKET_ROWS) -> DataFrame:
    """One row a document: n_chars, edited_sha256, both fingerprints and both likenesses."""
    order = W.partitionBy("bucket").orderBy("guest", "k")
    rows = with_next(docs, bucket_rows).withColumn("after", F.lead("text").over(order)).where("guest = 0")
    n = F.char_length("text")
    half = F.floor(n / 2).cast("int")
    edited = F.concat(F.substring(F.col("text"), F.lit(1), n - half), F.substring(F.col("after"), F.lit(1), half))
    rows = rows.select("id", n.cast("long").alias("n_chars"), paragraph_digests(F.col("text")).alias("own"), paragraph_digests(F.col("after")).alias("next"), edited.alias("edited"))
    rows = rows.withColumn("changed", paragraph_digests(F.col("edited")))
    rows = rows.withColumns({f"{c}_cells": cells(F.col(c)) for c in ("own", "next", "changed")})
    # One expression for both likenesses.
    sides = F.array(*[F.struct(F.col(c).alias("d"), F.col(f"{c}_cells").alias("c")) for c in ("changed", "next")])
    rows = rows.withColumn("near", F.transform(sides, lambda x: likeness(F.col("own"), x["d"], F.col("own_cells"), x["c"])))
    return rows.select(
        F.col("id").alias("doc_id"), "n_chars", F.sha2("edited", 256).alias("edited_sha256"),
        fingerprint(F.col("own_cells")).alias("fingerprint"), fingerprint(F.col("changed_cells")).alias("edited_fingerprint"),
        F.col("near")[0].alias("near_edited"), F.col("near")[1].alias("near_next"),
    )
