"""A corpus pipeline of five stages, each on all that its predecessor kept."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from areasearch.llm import exact_dedup, jaccard, langid, mixing, packing
from areasearch.llm.common import documents, shared_dir


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows whose language the filter knows; it is fitted on labelled rows of the documents themselves."""
    return langid.accepted(docs, langid.fit(docs), least_share=langid.LEAST_SHARE)


def distinct_texts(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of equal texts."""
    return exact_dedup.keep_distinct(docs)


def distinct_shingles(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of near duplicates: five-word shingles, similarity 0.8 or more."""
    return jaccard.keep_first(docs, k=5, percent=80)


def mixed_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each row as often as its source's share asks for."""
    return mixing.mix(docs)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of the mixed documents with their ids and their places in windows of 1024 ids."""
    return packing.pack(docs.select("doc_id", "text"), carried=50_000)  # workers go on to other stages


STAGES = [
    ("language_id", language_id),
    ("exact_dedup", distinct_texts),
    ("jaccard_join", distinct_shingles),
    ("mixing", mixed_sources),
    ("packing", packed),
]

#: Fitted models and token ids are beyond SQL; tests compare with a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    for i, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i < len(STAGES) - 1:
            path = f"{shared_dir(spark)}/pipeline-{name}-{uuid.uuid4().hex}"
            docs.write.parquet(path)
            docs = spark.read.parquet(path)
    return docs
