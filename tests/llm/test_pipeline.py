"""The pipeline's stages on small tables, each against what it should leave."""

from __future__ import annotations

import importlib

import duckdb
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from skewroute.llm import jaccard, mixing, pieces, pii
from skewroute.llm.queries import ORACLE_SQL, QUERIES

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def stages(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    out = [docs]
    for _, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, SF).cache()
        out.append(docs)
    return out


def test_columns_and_sizes(stages):
    for df in stages[1:-1]:
        assert df.columns == stages[0].columns
    n = [df.count() for df in stages]
    assert n[0] > n[1] >= n[2] == n[3] and n[4] == n[5]


def test_awkward_rows_go_through(spark, tmp_path):
    """Nulls in any column, empty and very long texts, repeated rows and ids, further columns with clashing names; then an empty table."""
    schema = "doc_id long, text string, lang string, source string, n_chars long, spans string, kept int, root long, mix int, bucket int, label int"
    some = spark.read.parquet(f"{SF}/documents.parquet").limit(60).collect()
    more = ("s", 1, None, 3, 4, 5)
    rows = [(r["doc_id"], r["text"], r["lang"], r["source"], r["n_chars"], *more) for r in some]
    long_ = " ".join(f"word{i} and{i % 7}" for i in range(150_000))
    rows += [(None, None, None, None, None, *more), (None, rows[0][1], None, None, None, *more), (9001, "", "en", "a", 0, *more), (9002, long_, "en", None, 1, *more), (9003, " \n\t", None, "a", None, *more)]
    rows += [rows[3], rows[3], (rows[4][0], "another text under an id that is taken", "en", "a", 1, *more)]
    docs = spark.createDataFrame(rows, schema).repartition(3)
    before = {(r["doc_id"], r["text"]) for r in docs.select("doc_id", "text").collect()}
    for table in (docs, docs.limit(0)):
        for name, stage in corpus_pipeline.STAGES[:-1]:
            out = stage(spark, table, SF)
            assert out.columns == table.columns, name
            path = str(tmp_path / f"{name}-{id(table)}")
            out.write.parquet(path)
            table = spark.read.parquet(path)
            if name == "near_duplicates":
                kept = [(r["doc_id"], r["text"]) for r in table.select("doc_id", "text").collect()]
                assert set(kept) <= before and len([x for x in kept if x[1] and x[1].strip()]) == len({x for x in kept if x[1] and x[1].strip()})
        got = corpus_pipeline.STAGES[-1][1](spark, table, SF).collect()
        assert len(got) == table.count() and all(r["round_trip"] for r in got)


def test_quality_keeps_good(spark, stages):
    labels = spark.read.parquet(f"{SF}/labels.parquet")
    good = stages[0].join(labels.where("quality = 1"), "doc_id").select("doc_id")
    assert good.join(stages[1], "doc_id", "left_anti").count() <= 0.03 * good.count()


def test_no_near_duplicates_stay(stages):
    again = jaccard.jaccard_classes(stages[2], words=5, percent=80)
    assert again.where("doc_id <> component_id").count() == 0


def test_no_plain_identifiers_stay(stages):
    left = pii.find_personal_data(stages[3]).agg(*[F.sum(f"n_{k}").alias(k) for k in pii.KINDS]).first()
    assert sum(left) == 0


def test_mixture_and_pieces(stages):
    want = {r["doc_id"]: r["copies"] for r in mixing.mix_table(stages[3]).collect()}
    got = {r["doc_id"]: r["count"] for r in stages[4].groupBy("doc_id").count().collect()}
    assert got == {i: n for i, n in want.items() if n}
    p = pieces.pieces(pieces.default_model())
    texts = {r["doc_id"]: r["text"] for r in stages[4].collect()}
    for r in stages[5].collect():
        assert r["round_trip"] and p.decode(r["ids"]) == texts[r["doc_id"]]


@pytest.mark.parametrize("name", sorted(ORACLE_SQL))
def test_queries_match_sql(spark, name):
    con = duckdb.connect()
    for t in ("documents", "embeddings", "pages"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{SF}/{t}.parquet')")
    df = QUERIES[name](spark, SF)
    want = con.execute(f"SELECT {', '.join(df.columns)} FROM ({ORACLE_SQL[name]})").fetchall()
    assert sorted(map(repr, (tuple(r) for r in df.collect()))) == sorted(map(repr, want))


def test_entry_lists_them():
    e = importlib.import_module("__spark_entry__")
    assert {f"op{n}_" for n in range(1, 11)} <= {q.split("_")[0] + "_" for q in e.queries() if q.startswith("op")} and "pipeline" in e.queries()
