"""Grouping keys: one positive LONG from one or more attributes.

Routing stays correct if two attribute values share an integer (routing is a
function of the integer); state must be grouped on the attributes themselves.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

SEPARATOR = "\x1f"


def key_of(*cols: Column | str, how: str = "int", radices: tuple[int, ...] = ()) -> Column:
    """The key of a row.

    ``int``: one integer attribute, shifted by one so that 0 becomes 1.
    ``pack``: several bounded integers in positional notation (``radices``).
    ``md5_60``: 60 bits of an md5 over any attributes; the same in any SQL.
    ``xxhash64``: a faster 62-bit hash, Spark only.
    """
    c = [F.col(x) if isinstance(x, str) else x for x in cols]
    if how == "int":
        (one,) = c
        return one.cast("long") + 1
    if how == "pack":
        if len(radices) != len(c):
            raise ValueError("one radix for each attribute")
        out = F.lit(0).cast("long")
        for x, r in zip(c, radices, strict=True):
            out = out * r + x.cast("long")
        return out + 1
    if how == "md5_60":
        text = F.concat_ws(SEPARATOR, *[x.cast("string") for x in c])
        return F.conv(F.substring(F.md5(text), 1, 15), 16, 10).cast("long") + 1
    if how == "xxhash64":
        return F.pmod(F.xxhash64(*c), F.lit(2**62)) + 1
    raise ValueError(f"unknown kind of key: {how}")


def with_dictionary_key(df: DataFrame, *cols: str, name: str = "key") -> DataFrame:
    """Keys 1..n by the order of the values: an explicit dictionary, for domains known to be small (they are ranked in one task)."""
    ranks = df.select(*cols).distinct().withColumn(name, F.dense_rank().over(W.orderBy(*cols)).cast("long"))
    match = [F.col(f"l.{c}").eqNullSafe(F.col(f"r.{c}")) for c in cols]
    cond = match[0]
    for m in match[1:]:
        cond &= m
    return df.alias("l").join(ranks.alias("r"), cond).select("l.*", f"r.{name}")


def md5_sql(expr: str) -> str:
    """The ``md5_60`` key in DuckDB."""
    return f"(CAST(('0x' || substr(md5({expr}), 1, 15)) AS BIGINT) + 1)"
