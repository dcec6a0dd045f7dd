"""A training corpus from ``documents``, in stages that each read what the one before wrote."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from chronopane.llm import entropy_mix, pii_spans, rule_ensemble, sentencepiece_codec, simhash_vp
from chronopane.llm.common import shared_dir


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier doesn't reject.

    Null and empty texts have a score like any other; repeated rows stay or go together; a table
    without rows gives one without rows; other columns pass through.
    """
    return rule_ensemble.accepted(docs, rule_ensemble.fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates, that with the least id.

    Texts without words are one group. Of rows with equal ids and texts one stays; rows with a null
    id all stay; other columns pass through.
    """
    return simhash_vp.keep_first(docs)


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal data replaced by the names of their kinds; n_chars follows.

    A null text stays null, with a null n_chars; every row stays, however often it is repeated.
    """
    return pii_spans.redact(docs).withColumn("n_chars", F.length("text").cast("long")).select(*docs.columns)


def mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sources mixed to their targets: documents dropped, kept or repeated.

    Null sources are one source; rows with equal ids are taken equally often.
    """
    return entropy_mix.take(docs)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Digests of each document's tokens and of what they decode to; null and empty texts have no tokens."""
    return sentencepiece_codec.digests(sentencepiece_codec.encode_decode(docs, check=True))


STAGES = [("quality classifier", quality), ("near-duplicates", near_duplicates), ("personal data", personal_data), ("mixing", mixing), ("tokens", tokens)]

#: No stage but the plainest can be told in SQL: a learned model, hash fingerprints and merges.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages, each written as Parquet to the shared folder and read again."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    folder = shared_dir(spark)
    for k, (_, stage) in enumerate(STAGES):
        stage(spark, docs, sf_dir).write.parquet(f"{folder}/{k}")
        docs = spark.read.parquet(f"{folder}/{k}")
    return docs
