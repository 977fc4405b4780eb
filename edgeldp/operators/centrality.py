"""Degree and eigenvector centrality, walks."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import cut, written
from .collector import mirror


def degree(degrees: DataFrame, value: str = "d") -> DataFrame:
    return degrees.select("rank", F.col(value).cast("double").alias("centrality"))


def _step(arcs: DataFrame, vector: DataFrame) -> DataFrame:
    """rank and the sum of x over its neighbours."""
    return arcs.join(vector.select(F.col("rank").alias("b"), "x"), "b").groupBy(F.col("a").alias("rank")).agg(F.sum("x").alias("y"))


def eigenvector(nodes: DataFrame, edges: DataFrame, k: int, eps1: float | None = None, normalize: bool = True) -> DataFrame:
    """rank and centrality after k products with the matrix, from all ones, scaled to the largest 1.

    With ``eps1`` each product with the observed matrix is debiased by a
    rank-one term, so the matrix is never made dense.
    """
    arcs, nodes = mirror(written(edges)), cut(nodes.select("rank"))
    vector = nodes.select("rank", F.lit(1.0).alias("x"))
    q = 0.0 if eps1 is None else 1 / (1 + math.exp(eps1))
    for turn in range(k):
        rows = vector.join(_step(arcs, vector), "rank", "left").select("rank", "x", F.coalesce("y", F.lit(0.0)).alias("y"))
        if eps1 is not None:
            rows = rows.crossJoin(F.broadcast(vector.agg(F.sum("x").alias("s")))).withColumn("y", (F.col("y") - q * (F.col("s") - F.col("x"))) / (1 - 2 * q))
        if normalize:
            rows = rows.crossJoin(F.broadcast(rows.agg(F.max(F.abs("y")).alias("m")))).withColumn("y", F.when(F.col("m") > 0, F.col("y") / F.col("m")).otherwise(0.0))
        vector = rows.select("rank", F.col("y").alias("x"))
        if turn < k - 1:
            vector = written(vector)  # each step reads it three times, so an uncut plan would grow threefold
    return vector.select("rank", F.col("x").alias("centrality"))


def walks(nodes: DataFrame, edges: DataFrame, k: int, source: int) -> DataFrame:
    """rank and the number of k-step walks to it from the source: one row of the k-th power."""
    arcs = mirror(edges)
    vector = nodes.where(F.col("rank") == source).select("rank", F.lit(1).cast("long").alias("x"))
    for _ in range(k):
        vector = _step(arcs, vector).withColumnRenamed("y", "x")
    return vector.select("rank", F.col("x").alias("walks"))


def top_k(scores: DataFrame, k: int, value: str = "centrality") -> DataFrame:
    return scores.orderBy(F.desc(value), "rank").limit(k)
