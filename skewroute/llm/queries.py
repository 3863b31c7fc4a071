"""The registered ``opN_*`` queries and, where SQL can say it, their oracles."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from skewroute.llm import arc, cotrain, iblt, jaccard, knn, maskedlm, mixing, passages, pieces, pii
from skewroute.llm.common import table


def op1_masked_pll(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return maskedlm.score(docs, maskedlm.train(docs))


def op2_voronoi_knn(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = table(spark, sf_dir, "embeddings")
    return knn.voronoi_top_k(vectors, vectors.where(F.col("vec_id") % 50 == 0))


def op3_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix_table(table(spark, sf_dir, "documents"))


def op4_pii_offsets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.find_personal_data(table(spark, sf_dir, "documents"))


def op5_ngram_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard.jaccard_classes(table(spark, sf_dir, "documents"), words=4, percent=85)


def op6_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pieces.encode_documents(table(spark, sf_dir, "documents"))


def op7_cotraining(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return cotrain.score_documents(docs, cotrain.fit_model(docs, table(spark, sf_dir, "labels")))


def op8_rlindex_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return passages.remove_repeats(table(spark, sf_dir, "documents"))


def op9_arc_to_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return arc.archive_pages(spark, table(spark, sf_dir, "pages"))


def op10_iblt_fingerprint(spark: SparkSession, sf_dir: str) -> DataFrame:
    return iblt.edited_fingerprints(table(spark, sf_dir, "documents"))


QUERIES = {f.__name__: f for f in (op1_masked_pll, op2_voronoi_knn, op3_source_mix, op4_pii_offsets, op5_ngram_jaccard, op6_sentencepiece, op7_cotraining, op8_rlindex_dedup, op9_arc_to_warc, op10_iblt_fingerprint)}
ORACLE_SQL = {"op2_voronoi_knn": knn.KNN_SQL, "op3_source_mix": mixing.MIX_SQL, "op9_arc_to_warc": arc.ARCHIVE_SQL}
