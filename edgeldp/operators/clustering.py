"""Clustering coefficients: exact, and estimated from reports."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import formulas as f
from ..graph import LdpGraph
from ..session import written
from . import collector, triangles


def exact(g: LdpGraph, kernel: str = "wedges") -> DataFrame:
    """rank, d, t, cc; below two neighbours the coefficient is 0."""
    if g.cliques is not None:
        t = triangles.in_clustered(g)
    else:
        t = triangles.count(g.edges, 0 if kernel == "wedges" else g.n(), kernel)
    rows = g.degrees().join(t, "rank", "left").select("rank", "d", F.coalesce("t", F.lit(0)).cast("long").alias("t"))
    return rows.withColumn("cc", F.when(F.col("d") < 2, 0.0).otherwise(2.0 * F.col("t") / (F.col("d") * (F.col("d") - 1))))


def average(cc: DataFrame) -> DataFrame:
    """nodes, average, transitivity, one row."""
    wedges = F.sum(F.col("d") * (F.col("d") - 1) / 2)
    return cc.agg(F.count(F.lit(1)).alias("nodes"), F.avg("cc").alias("average"), (F.sum("t") / wedges).alias("transitivity"))


def estimate(edges: DataFrame, degrees: DataFrame, n: int, eps1: float, calibration: str = "mean_field", degree: str = "d_star", density: str = "from_degrees", floor: float = 2.0, clip: bool = True, kernel: str = "auto") -> DataFrame:
    """rank, t_obs, t_cal, cc from observed edges and a table of degrees.

    ``density`` of the observed graph: from the reported degrees, or counted.
    The scalar of it is a broadcast row and no trip to the driver.
    """
    t = triangles.count(edges, n, kernel)
    rows = degrees.select("rank", F.col(degree).alias("deg")).join(t, "rank", "left").select("rank", "deg", F.coalesce("t", F.lit(0)).cast("long").alias("t_obs"))
    if calibration == "mean_field":
        if density == "observed":
            one = collector.density(edges, n).select(F.col("density").alias("g"))
        else:
            one = degrees.agg((F.sum(degree) / (float(n) * (n - 1))).alias("g")).select(f.observed_density(F.col("g"), eps1).alias("g"))
        rows = rows.crossJoin(F.broadcast(one)).withColumn("t_cal", f.triangles_mean_field(F.col("t_obs"), F.col("deg"), n, eps1, F.col("g")))
    elif calibration == "moment":
        obs = written(collector.observed(degrees.select("rank"), edges))  # small by its files: arcs meet it where they are
        known = written(obs.join(collector.neighbour_degree_sum(edges, obs), "rank"))  # no broadcast waits for the triangles' tasks
        rows = rows.join(known, "rank").withColumn("t_cal", f.triangles_moment(F.col("t_obs"), F.col("ones"), F.col("wedge"), edges.count(), n, eps1))
    else:
        raise ValueError(f"no such calibration: {calibration}")
    return rows.select("rank", "t_obs", "t_cal", f.clustering_ratio(F.col("t_cal"), F.col("deg"), floor, clip).alias("cc"))
