"""The registered queries: each applies one operator, with production parameters, to its whole table."""

from __future__ import annotations

from edgeldp import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from . import bpe, chat, jaccard, lm, matroska, packing, quality, topk, toxicity, warc


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_bpe_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.round_trip(_table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"))


def op2_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    return toxicity.scores(docs, toxicity.train(docs, _table(spark, sf_dir, "labels")))


def op3_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    said = "</s>[INST] ok [/INST]"
    rows = _table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    more = spark.createDataFrame([(-1, 0, "user", said), (-1, 1, "assistant", said)], "conv_id long, turn long, role string, text string")
    path = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")
    return chat.read_back(chat.format_conversations(rows.unionByName(more), path), path)


def op4_quality_cnn(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    return quality.scores(docs, quality.train(docs, _table(spark, sf_dir, "labels")))


def op5_deleted_interpolation(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lm.scores(_table(spark, sf_dir, "documents"))


def op6_warc_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.round_trip(_table(spark, sf_dir, "pages"), least_bytes=0)


def op7_chosen_path_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard.groups(_table(spark, sf_dir, "documents"))


def op8_matroska_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    return matroska.digests(_table(spark, sf_dir, "documents"))


def op9_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(_table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"), 2048)


def op10_exact_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return topk.top_k(_table(spark, sf_dir, "embeddings"), k=10, every=100)


QUERIES = {
    f.__name__: f
    for f in (op1_bpe_round_trip, op2_toxicity, op3_chat_format, op4_quality_cnn, op5_deleted_interpolation, op6_warc_round_trip, op7_chosen_path_join, op8_matroska_media, op9_best_fit_packing, op10_exact_top_k)
}

ORACLES: dict[str, str] = {}
