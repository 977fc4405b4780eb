"""Where queries and their SQL are registered."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.prf import Prf
from ..graph import LdpGraph, clustered
from ..session import cut
from ..sources import builders

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}
PRF = Prf(7)
#: Budgets of the fixed queries: bits and degree.
E1, E2 = 3.0, 1.0


def query(name: str, sql: str | None = None):
    def keep(f: Query) -> Query:
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return keep


def r6(c: str | Column, name: str | None = None) -> Column:
    out = F.round(F.col(c) if isinstance(c, str) else c, 6)
    return out.alias(name or (c if isinstance(c, str) else "value"))


def supplier(spark: SparkSession, d: str) -> LdpGraph:
    return builders.supplier_clearance(spark, d)


def customer(spark: SparkSession, d: str) -> LdpGraph:
    return builders.customer_affinity(spark, d)


def planted(spark: SparkSession, d: str, g: LdpGraph) -> DataFrame:
    return builders.planted(spark, d).join(g.nodes, "node_id").select("rank", "community")


def kept(g: LdpGraph) -> LdpGraph:
    """The same graph read from files, for queries that use it often."""
    if g.cliques is not None:
        return clustered(cut(g.nodes), cut(g.cliques), cut(g.cross))
    return LdpGraph(cut(g.nodes), cut(g.edges))


def fifths(g: LdpGraph) -> DataFrame:
    """Five communities of a small graph, by rank."""
    return g.nodes.select("rank", (F.col("rank") % 5).alias("community"))
