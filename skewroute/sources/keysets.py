"""Key streams of the given tables: (pos, key) and the same in SQL.

``pos`` orders a stream; its first 80 % (by value of pos, a cutoff that needs no
sort) are for learning, the rest for validation.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from skewroute.functions.keys import key_of, md5_sql
from skewroute.sources import grid, synthetic
from skewroute.sources.io import table


@dataclass(frozen=True)
class KeySet:
    name: str
    frame: Callable[[SparkSession, str], DataFrame]
    sql: str


def _simple(name: str, tab: str, pos: str, key: Callable[[], Column], key_sql: str) -> KeySet:
    return KeySet(name, lambda s, d: table(s, d, tab).select(F.col(pos).cast("long").alias("pos"), key().alias("key")), f"SELECT CAST({pos} AS BIGINT) AS pos, {key_sql} AS key FROM {tab}")


def _exploded(name: str, tab: str, pos: str, array: Callable[[], Column], array_sql: str) -> KeySet:
    def frame(s: SparkSession, d: str) -> DataFrame:
        rows = table(s, d, tab).select(F.col(pos).cast("long").alias("pos"), F.explode(array()).alias("x")).where("x <> ''")
        return rows.select("pos", key_of("x", how="md5_60").alias("key"))

    return KeySet(name, frame, f"SELECT pos, {md5_sql('x')} AS key FROM (SELECT CAST({pos} AS BIGINT) AS pos, unnest({array_sql}) AS x FROM {tab}) WHERE x <> ''")


def _ints(name: str, tab: str, pos: str, col: str) -> KeySet:
    return _simple(name, tab, pos, lambda: key_of(col), f"CAST({col} AS BIGINT) + 1")


def _texts(name: str, tab: str, pos: str, *cols: str) -> KeySet:
    sql = " || chr(31) || ".join(f"CAST({c} AS VARCHAR)" for c in cols)
    return _simple(name, tab, pos, lambda: key_of(*cols, how="md5_60"), md5_sql(sql))


KEYSETS: dict[str, KeySet] = {
    k.name: k
    for k in (
        _ints("partkey", "lineitem", "l_orderkey", "l_partkey"),
        _ints("suppkey", "lineitem", "l_orderkey", "l_suppkey"),
        _ints("orderkey", "lineitem", "l_orderkey", "l_orderkey"),
        _texts("flagstatus", "lineitem", "l_orderkey", "l_returnflag", "l_linestatus"),
        _ints("custkey", "orders", "o_orderkey", "o_custkey"),
        _ints("user", "events", "event_id", "user_id"),
        _texts("event_type", "events", "event_id", "event_type"),
        _texts("composite", "events", "event_id", "user_id", "event_type"),
        KeySet("grid", lambda s, d: grid.cells(table(s, d, "events")).select("pos", "key"), f"SELECT pos, key FROM ({grid.CELLS_SQL})"),
        _texts("lang", "documents", "doc_id", "lang"),
        _exploded("words", "documents", "doc_id", lambda: F.split(F.lower("text"), r"\s+"), r"string_split_regex(lower(text), '\s+')"),
        _exploded("lines", "documents", "doc_id", lambda: F.split("text", "\n"), "string_split(text, chr(10))"),
        _exploded("chars", "documents", "doc_id", lambda: F.split("text", ""), "string_split(text, '')"),
        _exploded("conv_words", "conversations", "conv_id", lambda: F.split(F.lower("text"), r"\s+"), r"string_split_regex(lower(text), '\s+')"),
        _simple("hosts", "pages", "page_id", lambda: key_of(F.regexp_extract("url", r"^[a-z]+://([^/?#]+)", 1), how="md5_60"), md5_sql("regexp_extract(url, '^[a-z]+://([^/?#]+)', 1)")),
        _ints("label", "embeddings", "vec_id", "label"),
        _texts("names", "part", "p_partkey", "p_name"),
        _texts("brands", "part", "p_partkey", "p_brand"),
        _simple("price", "lineitem", "l_orderkey", lambda: F.round(F.col("l_extendedprice") * 100).cast("long") + 1, "CAST(round(l_extendedprice * 100) AS BIGINT) + 1"),
        *(KeySet(n, (lambda a: lambda s, d: synthetic.zipf_keys(table(s, d, "events"), "event_id", a))(a), synthetic.zipf_sql("events", "event_id", a)) for n, a in (("zipf1", 1.0), ("zipf2", 2.0), ("zipf3", 3.0), ("zipf_half", 0.5))),
        KeySet("uniform", lambda s, d: synthetic.uniform_keys(table(s, d, "events"), "event_id"), synthetic.uniform_sql("events", "event_id")),
        KeySet("normal", lambda s, d: synthetic.normal_keys(table(s, d, "events"), "event_id"), synthetic.normal_sql("events", "event_id")),
    )
}
