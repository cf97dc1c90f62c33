"""A training-corpus pipeline: five operators, each stage written and read again as the next one's documents.

Defined results, stage by stage: `quality` scores null and empty texts like any other and drops what scores below one
half; `near_dedup` treats texts without words as one group and keeps the least id (null ids last) of each group, one of
repeated rows; `decontaminate` keeps null and empty texts; `surrogates` keeps null texts and every row; `encode` gives
null and empty texts no ids. Texts are taken whole at any length, empty tables pass through, further columns (whatever
their names) go at the first stage.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tailaudit.llm import bpe, cotrain, decontam, pii, simhash
from tailaudit.llm.common import drop_cut, read, shared_dir

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the co-trained classifier keeps."""
    model = cotrain.fit(docs, read(spark, sf_dir, "labels"))
    return cotrain.score(docs, model).where("quality_keep").select(*COLUMNS)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates."""
    return simhash.keep_one(docs).select(*COLUMNS)


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no benchmark item."""
    return decontam.clean(docs.select(*COLUMNS), read(spark, sf_dir, "benchmark"))


def surrogates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document, personal data and secrets replaced; n_chars follows the text."""
    out = pii.replace(docs.select(*COLUMNS), out="text")
    return out.withColumn("n_chars", F.coalesce(F.length("text").cast("bigint"), F.col("n_chars"))).select(*COLUMNS)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of every document, and digests of ids and decoded text."""
    return bpe.digests(bpe.decode(bpe.encode(docs, keep=["doc_id"])))


STAGES = [("quality", quality), ("near_dedup", near_dedup), ("decontaminate", decontaminate), ("surrogates", surrogates), ("encode", encode)]

ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over `documents`; each result is written as Parquet to the shared folder and read again.

    A stage's folder goes once the next stage is written; the last one stays behind the returned frame.
    """
    docs, last = read(spark, sf_dir, "documents"), None
    for name, stage in STAGES:
        path = f"{shared_dir(spark)}/stage-{name}-{uuid.uuid4().hex}"
        stage(spark, docs, sf_dir).write.parquet(path)
        if last is not None:
            drop_cut(last)
        docs = last = spark.read.parquet(path)
    return docs
