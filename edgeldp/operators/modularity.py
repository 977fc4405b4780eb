"""Modularity of communities: exact, and estimated from reports.  A node may be in several communities."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import formulas as f
from ..graph import LdpGraph


def internal(edges: DataFrame, membership: DataFrame) -> DataFrame:
    """community and the number of edges with both ends in it."""
    left = edges.join(membership.select(F.col("rank").alias("u"), "community"), "u")
    both = left.join(membership.select(F.col("rank").alias("v"), "community"), ["v", "community"])
    return both.groupBy("community").agg(F.count(F.lit(1)).alias("l"))


def _combine(membership: DataFrame, inner: DataFrame, degrees: DataFrame, value: str) -> DataFrame:
    mass = membership.join(degrees.select("rank", F.col(value).cast("double").alias("deg")), "rank").groupBy("community").agg(F.count(F.lit(1)).alias("n_c"), F.sum("deg").alias("k_c"))
    total = degrees.agg((F.sum(value) / 2.0).alias("edges"))
    rows = mass.join(inner, "community", "left").select("community", "n_c", "k_c", F.coalesce("l", F.lit(0)).alias("l"))
    return rows.crossJoin(F.broadcast(total))


def exact(g: LdpGraph, membership: DataFrame) -> DataFrame:
    """community, n_c, l_c, k_c, q_c."""
    rows = _combine(membership, internal(g.edges, membership), g.degrees(), "d")
    return rows.select("community", "n_c", F.col("l").cast("double").alias("l_c"), "k_c", f.modularity(F.col("l").cast("double"), F.col("k_c"), F.col("edges")).alias("q_c"))


def estimate(edges: DataFrame, degrees: DataFrame, membership: DataFrame, eps1: float, degree: str = "d_star") -> DataFrame:
    """The same from observed edges and reported degrees: integers are summed first, calibrated once for each community."""
    rows = _combine(membership, internal(edges, membership), degrees, degree)
    l_c = f.debias(F.col("l"), F.col("n_c") * (F.col("n_c") - 1) / 2, eps1)
    return rows.select("community", "n_c", l_c.alias("l_c"), "k_c", f.modularity(l_c, F.col("k_c"), F.col("edges")).alias("q_c"))


def total(q: DataFrame) -> DataFrame:
    return q.agg(F.sum("q_c").alias("q"))
