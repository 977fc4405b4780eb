"""Cleaning and packing of the documents: quality, toxicity, near duplicates, packing.

Each stage gets what its predecessor wrote as Parquet; all but the last return
the columns of documents.
"""

from __future__ import annotations

from edgeldp import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from edgeldp.llm import jaccard, packing, quality, toxicity
from edgeldp.session import scratch


def quality_classifier(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the convolutional network predicts to be good; it learns from the labelled ones among them."""
    return quality.keep_good(docs, quality.train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))


def toxicity_filter(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the spelling models don't predict to be toxic; they learn from the labelled ones among them."""
    return toxicity.keep_ordinary(docs, toxicity.train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))


def ngram_jaccard_join(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document, that of the smallest doc_id, of each group of copies and near copies."""
    return jaccard.keep_one(docs)


def best_fit_packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of all documents with their sequences and offsets."""
    return packing.pack(docs, _tokenizer_assets.path("byte_bpe_50k.json"), 2048)


STAGES = [("quality_classifier", quality_classifier), ("toxicity", toxicity_filter), ("ngram_jaccard_join", ngram_jaccard_join), ("best_fit_packing", best_fit_packing)]

#: Classifiers, chosen paths and tokens are beyond SQL; tests/llm compares the stages with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        path = scratch(spark, name)
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return docs
