"""Metrics as sums of terms, compiled to DataFrame plans.

A term is a projection of a power of the matrix with an aggregation and its
calibration, times a projection of the degrees with an aggregation, with a sign.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import formulas as f
from ..operators import modularity, triangles


@dataclass(frozen=True)
class Cell:
    """One cell (row, column) of the matrix."""

    row: int
    column: int


@dataclass(frozen=True)
class Diagonal:
    """The diagonal of the third power, by node: twice the triangles."""


@dataclass(frozen=True)
class Row:
    row: int


@dataclass(frozen=True)
class Column_:
    column: int


@dataclass(frozen=True)
class SubMatrix:
    """Sums of the sub-matrices of communities."""


@dataclass(frozen=True)
class Element:
    """A node's own degree."""


@dataclass(frozen=True)
class SubVector:
    """The degrees of a community."""


@dataclass(frozen=True)
class All:
    """All degrees."""


identity: Callable[[Column], Column] = lambda x: x
half: Callable[[Column], Column] = lambda x: x / 2.0
pair_reciprocal: Callable[[Column], Column] = lambda d: F.lit(1.0) / (d * (d - 1.0))
half_sum_reciprocal: Callable[[Column], Column] = lambda s: F.lit(2.0) / s


@dataclass(frozen=True)
class Term:
    degree_projection: object
    degree_agg: Callable[..., Column]
    matrix_projection: object | None = None
    matrix_agg: Callable[[Column], Column] = identity
    power: int = 1
    sign: float = 1.0


@dataclass(frozen=True)
class MetricSpec:
    name: str
    terms: tuple[Term, ...]


one: Callable[[Column], Column] = lambda d: F.lit(1.0)

DEGREE = MetricSpec("degree", (Term(Element(), identity),))
CLUSTERING = MetricSpec("clustering", (Term(Element(), pair_reciprocal, Diagonal(), identity, 3),))
MODULARITY = MetricSpec("modularity", (Term(All(), half_sum_reciprocal, SubMatrix(), half), Term(SubVector(), lambda c, s: c * c / (s * s), sign=-1.0)))


def matrix_projection(edges: DataFrame, what: object, membership: DataFrame | None = None, n: int = 0) -> DataFrame:
    """key and value of the projection of the observed matrix (first power but for the diagonal)."""
    arcs = edges.select(F.col("u").alias("a"), F.col("v").alias("b")).union(edges.select("v", "u"))
    if isinstance(what, Diagonal):
        return triangles.count(edges, n).select(F.col("rank").alias("key"), (F.col("t") * 2).cast("double").alias("value"))
    if isinstance(what, SubMatrix):
        return modularity.internal(edges, membership).select(F.col("community").alias("key"), (F.col("l") * 2).cast("double").alias("value"))
    if isinstance(what, Cell):
        return arcs.where((F.col("a") == what.row) & (F.col("b") == what.column)).select(F.col("b").alias("key"), F.lit(1.0).alias("value"))
    if isinstance(what, Row):
        return arcs.where(F.col("a") == what.row).select(F.col("b").alias("key"), F.lit(1.0).alias("value"))
    if isinstance(what, Column_):
        return arcs.where(F.col("b") == what.column).select(F.col("a").alias("key"), F.lit(1.0).alias("value"))
    raise TypeError(what)


def evaluate(spec: MetricSpec, edges: DataFrame, degrees: DataFrame, n: int, eps1: float, membership: DataFrame | None = None, value: str = "d_star") -> DataFrame:
    """key and the estimated metric of each node or community."""
    d = degrees.select("rank", F.col(value).cast("double").alias("deg"))
    total = d.agg(F.sum("deg").alias("s"))
    if membership is None:
        base = d.select(F.col("rank").alias("key"), "deg", F.lit(None).cast("long").alias("n_c"), F.lit(None).cast("double").alias("c"))
    else:
        base = membership.join(d, "rank").groupBy(F.col("community").alias("key")).agg(F.sum("deg").alias("c"), F.count(F.lit(1)).alias("n_c")).withColumn("deg", F.lit(None).cast("double"))
    rows = base.crossJoin(F.broadcast(total)).withColumn("density", f.observed_density(F.col("s") / (float(n) * (n - 1)), eps1))
    out = F.lit(0.0)
    for k, term in enumerate(spec.terms):
        g = {Element: lambda: term.degree_agg(F.col("deg")), All: lambda: term.degree_agg(F.col("s")), SubVector: lambda: term.degree_agg(F.col("c"), F.col("s"))}[type(term.degree_projection)]()
        if term.matrix_projection is not None:
            name = f"m{k}"
            rows = rows.join(matrix_projection(edges, term.matrix_projection, membership, n).withColumnRenamed("value", name), "key", "left")
            raw = F.coalesce(name, F.lit(0.0))
            if isinstance(term.matrix_projection, Diagonal):
                calibrated = 2.0 * f.triangles_mean_field(raw / 2.0, F.col("deg"), n, eps1, F.col("density"))
            else:
                calibrated = f.debias(term.matrix_agg(raw), F.col("n_c") * (F.col("n_c") - 1) / 2, eps1)
                if isinstance(term.matrix_projection, Cell | Row | Column_):  # single bits; there is none where row and column meet
                    p = term.matrix_projection
                    there = F.col("key") == p.column if isinstance(p, Cell) else F.col("key") != (p.row if isinstance(p, Row) else p.column)
                    calibrated = F.when(there, term.matrix_agg(f.debias(raw, 1.0, eps1))).otherwise(0.0)
            g = g * calibrated
        out = out + term.sign * g
    return rows.select("key", out.alias("value"))
