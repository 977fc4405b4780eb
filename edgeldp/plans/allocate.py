"""Shares of the budget: one scalar problem, solved on the driver; its value enters later plans as a literal."""

from __future__ import annotations

import math
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import formulas as f

STEPS = 1000


def clustering_loss(alpha: float, eps: float, d: float) -> float:
    x = math.exp(alpha * eps)
    return (x + 2) / (x**3 * (x - 1) ** 2) * (1 + 8 * (10 * d * d - 10 * d + 3) / (d * d * (d - 1) * (d - 1) * ((1 - alpha) * eps) ** 2))


def modularity_loss(alpha: float, eps: float, n: float, edges: float, noise_growth: str = "printed") -> float:
    s, p = ((1 - alpha) * eps) ** 2, 1 / (1 + math.exp(-alpha * eps))
    grown = n * n if noise_growth == "printed" else n
    return (s * edges**2 + 6 * grown) / (s * edges**4) * (1 / (16 * (p - 0.5) ** 2) - (2 * edges / (n * (n - 1)) - 0.5) ** 2)


def minimise(loss: Callable[[float], float], solver: str = "grid") -> float:
    """The share in (0, 1) with the least loss: on a grid, by golden section within its best cell, or by Newton's method from there."""
    best = min(range(1, STEPS), key=lambda k: loss(k / STEPS)) / STEPS
    if solver == "grid":
        return best
    a, b = max(best - 1 / STEPS, 1e-6), min(best + 1 / STEPS, 1 - 1e-6)
    if solver == "golden":
        ratio = (math.sqrt(5) - 1) / 2
        while b - a > 1e-9:
            c, d = b - ratio * (b - a), a + ratio * (b - a)
            a, b = (a, d) if loss(c) < loss(d) else (c, b)
        return (a + b) / 2
    if solver == "newton":
        x, h = best, 1e-4
        for _ in range(20):
            up, mid, down = (math.log(loss(min(max(y, 1e-6), 1 - 1e-6))) for y in (x + h, x, x - h))
            curve = (up - 2 * mid + down) / h**2
            if curve <= 0:
                break
            x = min(max(x - (up - down) / (2 * h) / curve, a), b)
        return x
    raise ValueError(f"no such solver: {solver}")


def clustering(d: float, eps: float, solver: str = "grid") -> float:
    """Share for bits given a representative degree (of at least 2)."""
    d = max(d, 2.0)
    return minimise(lambda a: clustering_loss(a, eps, d), solver)


def modularity(n: float, edges: float, eps: float, noise_growth: str = "printed", solver: str = "grid") -> float:
    edges = max(edges, 1.0)
    return minimise(lambda a: modularity_loss(a, eps, n, edges, noise_growth), solver)


def curve(spark: SparkSession, metric: str, eps: float, steps: int = 100, **known: float) -> DataFrame:
    """alpha and loss on a grid."""
    rows = spark.range(1, steps).select((F.col("id") / steps).alias("alpha"))
    if metric == "clustering":
        return rows.withColumn("loss", f.clustering_loss(F.col("alpha"), eps, known["d"]))
    return rows.withColumn("loss", f.modularity_loss(F.col("alpha"), eps, known["n"], known["edges"]))
