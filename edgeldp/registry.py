"""All queries of the engine by name, and their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from .operators import clustering
from .plans import pipeline
from .queries import base, collection, estimates, relational, sweeps, workloads
from .sources import builders

__all__ = ["collection", "estimates", "flagship", "oracle_sql", "queries", "relational", "sweeps", "workloads"]


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Private clustering coefficients of all customers, with the whole protocol at a budget of 4."""
    reports = pipeline.collect(builders.customer_affinity(spark, sf_dir), 4.0, prf=base.PRF)
    return pipeline.estimate_clustering(reports, calibration="moment")


def queries() -> dict[str, base.Query]:
    return dict(base.QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(base.ORACLES)
