"""Similarity of nodes by their neighbours."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import formulas as f
from . import collector
from .collector import mirror


def common(edges: DataFrame, pairs: DataFrame) -> DataFrame:
    """u, v and how many neighbours they share, for the pairs asked for."""
    arcs = mirror(edges)
    left = pairs.join(arcs.toDF("u", "w"), "u")
    both = left.join(arcs.toDF("v", "w"), ["v", "w"]).groupBy("u", "v").agg(F.count(F.lit(1)).alias("c"))
    return pairs.join(both, ["u", "v"], "left").select("u", "v", F.coalesce("c", F.lit(0)).cast("long").alias("common"))


def sharing(edges: DataFrame) -> DataFrame:
    """u < v and how many neighbours they share, for all pairs that share one."""
    arcs = mirror(edges)
    return arcs.toDF("u", "w").join(arcs.toDF("v", "w"), "w").where("u < v").groupBy("u", "v").agg(F.count(F.lit(1)).alias("common"))


def every_pair(nodes: DataFrame) -> DataFrame:
    """All pairs u < v of ranks from 1 on."""
    last = F.broadcast(nodes.agg(F.max("rank").alias("n")))
    return nodes.select(F.col("rank").alias("u")).crossJoin(last).where("u < n").select("u", F.explode(F.sequence(F.col("u") + 1, F.col("n"))).alias("v"))


def structural(edges: DataFrame, pairs: DataFrame | None, degrees: DataFrame, value: str = "d", closed: bool = False) -> DataFrame:
    """common / sqrt(d_u d_v); for rows of zeros and ones that is also their cosine.  ``closed``: each node is its own neighbour too.

    No pairs: all that share a neighbour (or, if closed, an edge); the score of any other is 0.
    """
    if pairs is not None:
        rows = common(edges, pairs)
    else:
        rows = sharing(edges)
        if closed:
            rows = rows.unionByName(edges.select("u", "v", F.lit(0).cast("long").alias("common"))).groupBy("u", "v").agg(F.max("common").alias("common"))
    d = degrees.select("rank", F.col(value).cast("double").alias("deg"))
    rows = rows.join(d.toDF("u", "du"), "u").join(d.toDF("v", "dv"), "v")
    shared, add = F.col("common").cast("double"), 0.0
    if closed:
        rows = rows.join(edges.withColumn("e", F.lit(2.0)), ["u", "v"], "left")
        shared, add = shared + F.coalesce("e", F.lit(0.0)), 1.0
    size = F.sqrt((F.col("du") + add) * (F.col("dv") + add))
    return rows.select("u", "v", shared.alias("common"), F.when(size > 0, shared / size).otherwise(0.0).alias("score"))


def private(edges: DataFrame, pairs: DataFrame | None, degrees: DataFrame, n: int, eps1: float, value: str = "d_star", floor: float = 1.0) -> DataFrame:
    """The same from reports: the count of shared neighbours is unbiased, since each pair has its own bit.

    No pairs: all of them, since pairs that share no reported neighbour have an estimate too.
    """
    obs = collector.observed(degrees.select("rank"), edges)
    if pairs is not None:
        rows = common(edges, pairs)
    else:
        rows = every_pair(degrees).join(sharing(edges), ["u", "v"], "left").select("u", "v", F.coalesce("common", F.lit(0)).cast("long").alias("common"))
    rows = rows.join(edges.withColumn("e", F.lit(1)), ["u", "v"], "left")
    rows = rows.join(obs.toDF("u", "ou"), "u").join(obs.toDF("v", "ov"), "v")
    d = degrees.select("rank", F.greatest(F.col(value), F.lit(floor)).alias("deg"))
    rows = rows.join(d.toDF("u", "du"), "u").join(d.toDF("v", "dv"), "v")
    q, e = f.flip(eps1), F.coalesce("e", F.lit(0))
    shared = (F.col("common") - q * (F.col("ou") + F.col("ov") - e * 2) + (n - 2) * q * q) / F.pow(F.lit(2.0) * f.keep(eps1) - 1.0, F.lit(2.0))
    return rows.select("u", "v", shared.alias("common"), (shared / F.sqrt(F.col("du") * F.col("dv"))).alias("score"))


def top_k(scores: DataFrame, k: int) -> DataFrame:
    """The k most similar v of each u."""
    best = Window.partitionBy("u").orderBy(F.desc("score"), "v")
    return scores.withColumn("place", F.row_number().over(best)).where(F.col("place") <= k)


def top_k_all(scores: DataFrame, nodes: DataFrame, k: int) -> DataFrame:
    """The k most similar of all other nodes, for each node; ``scores`` has each pair u < v of a score above 0.

    A node with less than k such pairs is filled up with its first others at 0,
    which are among the first 2k ranks.
    """
    rows = scores.select("u", "v", "score").union(scores.select("v", "u", "score"))
    few = nodes.select(F.col("rank").alias("u")).join(rows.groupBy("u").agg(F.count(F.lit(1)).alias("c")), "u", "left").where(F.coalesce("c", F.lit(0)) < k).select("u")
    fill = few.crossJoin(F.broadcast(nodes.where(F.col("rank") <= 2 * k).select(F.col("rank").alias("v")))).where("u <> v")
    return top_k(rows.union(fill.join(rows, ["u", "v"], "left_anti").select("u", "v", F.lit(0.0))), k)
