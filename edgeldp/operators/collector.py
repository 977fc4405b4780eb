"""Collector side: mirror, count, calibrate and refine reports; nothing here sees the true graph."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import formulas as f


def mirror(edges: DataFrame) -> DataFrame:
    """Both directions (a, b) of each observed edge."""
    return edges.select(F.col("u").alias("a"), F.col("v").alias("b")).union(edges.select("v", "u"))


def merge_duplicate_bits(bits: DataFrame, how: str = "mean") -> DataFrame:
    """One value per unordered pair from the two answers of the full matrix: mean, and, or, or that of the lower rank."""
    low = F.when(F.col("owner") < F.col("partner"), F.col("bit"))
    value = {"mean": F.avg("bit"), "and": F.min("bit").cast("double"), "or": F.max("bit").cast("double"), "upper": F.max(low).cast("double")}[how]
    return bits.groupBy(F.least("owner", "partner").alias("u"), F.greatest("owner", "partner").alias("v")).agg(value.alias("bit"))


def observed(nodes: DataFrame, edges: DataFrame) -> DataFrame:
    """rank and observed degree of every node."""
    ends = edges.select(F.explode(F.array("u", "v")).alias("rank")).groupBy("rank").agg(F.count(F.lit(1)).alias("ones"))
    return nodes.select("rank").join(ends, "rank", "left").select("rank", F.coalesce("ones", F.lit(0)).cast("long").alias("ones"))


def density(edges: DataFrame, n: int) -> DataFrame:
    """edges and density of the observed graph, one row."""
    return edges.agg(F.count(F.lit(1)).alias("edges")).select("edges", (F.col("edges") / (n * (n - 1) / 2)).alias("density"))


def degrees_from_bits(obs: DataFrame, n: int, eps1: float, calibrated: bool = True) -> DataFrame:
    """rank, ones, d_bits."""
    value = f.degree_from_bits(F.col("ones"), n, eps1) if calibrated else F.col("ones").cast("double")
    return obs.select("rank", "ones", value.alias("d_bits"))


def refined_degrees(obs: DataFrame, noisy: DataFrame, n: int, eps1: float, eps2: float, kind: str = "printed") -> DataFrame:
    """rank, ones, d_bits, d_noisy, d_star."""
    both = degrees_from_bits(obs, n, eps1).join(noisy.select("rank", "d_noisy"), "rank")
    return both.withColumn("d_star", f.refine(F.col("d_bits"), F.col("d_noisy"), n, eps1, eps2, kind))


def edge_count(edges: DataFrame, n: int, eps1: float) -> DataFrame:
    """l_obs and l_est, one row."""
    total = edges.agg(F.count(F.lit(1)).alias("l_obs"))
    return total.withColumn("l_est", f.debias(F.col("l_obs"), n * (n - 1) / 2, eps1))


def neighbour_degree_sum(edges: DataFrame, obs: DataFrame) -> DataFrame:
    """rank and the sum of (observed degree - 1) over its observed neighbours."""
    arcs = mirror(edges).join(obs.select(F.col("rank").alias("b"), "ones"), "b")
    sums = arcs.groupBy(F.col("a").alias("rank")).agg(F.sum(F.col("ones") - 1).alias("wedge"))
    return obs.select("rank").join(sums, "rank", "left").select("rank", F.coalesce("wedge", F.lit(0)).alias("wedge"))


def edge_count_unary(edges: DataFrame, n: int, eps1: float) -> DataFrame:
    """Unbiased number of edges from bits of the unary mechanism."""
    return edges.agg(f.unary_debias(F.count(F.lit(1)), n * (n - 1) / 2, eps1).alias("l_est"))
