"""A training corpus from raw documents, stage by stage.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; the next one
reads it back from Parquet. All but the last keep the columns of ``documents``.

1. ``quality``: the co-trained classifier rejects documents.
2. ``near_duplicates``: of documents linked by five-word shingles at 0.8, one stays.
3. ``personal_data``: identifiers, disguised ones too, are replaced by their kind.
4. ``mixture``: each document is emitted as often as its source's weight asks.
5. ``pieces``: texts become SentencePiece ids (and must decode to themselves).

Defined results: a null text counts as empty; empty texts are never near-duplicates
and come out of the mixture as often as their source's rate says. A null id,
language, source or length is a value like others. Rows that repeat an id with the same text
are near-duplicates of each other, with another text documents of their own. Further
columns go through all stages but the last, whatever their names. Very long texts are
taken whole. An empty table passes through, with the columns it had.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from skewroute.llm import cotrain, jaccard, mixing, pieces, pii
from skewroute.llm.common import materialize, table


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return cotrain.keep_good(docs, cotrain.fit_model(docs, table(spark, sf_dir, "labels")))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return jaccard.keep_one(docs, words=5, percent=80)


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    clean = pii.redact_documents(docs)
    return clean.withColumn("n_chars", F.char_length("text").cast("long"))


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixing.emit(docs)


def encoded(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return pieces.encode_documents(docs)


STAGES = [("quality", quality), ("near_duplicates", near_duplicates), ("personal_data", personal_data), ("mixture", mixture), ("pieces", encoded)]

#: Trained models and similarity components are beyond SQL; tests hold each stage against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir), f"corpus-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
