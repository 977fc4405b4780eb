"""Triangles at each node: by wedges, by neighbour arrays, by packed bits, or by sampled pairs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import formulas as f
from ..functions.prf import Prf
from ..graph import LdpGraph
from . import packed as bits


def by_wedges(edges: DataFrame) -> DataFrame:
    """Each triangle u < v < w once: two edges out of u, closed by an equi-join."""
    wedge = edges.alias("x").join(edges.alias("y"), F.col("x.u") == F.col("y.u")).where("x.v < y.v").select(F.col("x.u").alias("a"), F.col("x.v").alias("u"), F.col("y.v").alias("v"))
    closed = wedge.join(edges, ["u", "v"])
    return closed.select(F.explode(F.array("a", "u", "v")).alias("rank")).groupBy("rank").agg(F.count(F.lit(1)).alias("t"))


def in_clustered(g: LdpGraph) -> DataFrame:
    """rank and t in a graph of cliques and edges between them, without making the cliques' pairs.

    The ends of a triangle are in one clique, or two of them are neighbours, in one clique, of a third outside, or all are in different ones.
    """
    inside = g.cliques.join(g.clique_sizes(), "clique").select("rank", ((F.col("size") - 1) * (F.col("size") - 2) / 2).cast("long").alias("t"))
    arcs = g.cross.select(F.col("u").alias("a"), F.col("v").alias("b")).union(g.cross.select("v", "u"))
    met = arcs.join(g.cliques.select(F.col("rank").alias("b"), "clique"), "b").select("a", "b", "clique")
    counts = met.groupBy("a", "clique").agg(F.count(F.lit(1)).alias("m")).where("m > 1")
    outside = counts.select(F.col("a").alias("rank"), (F.col("m") * (F.col("m") - 1) / 2).cast("long").alias("t"))
    members = met.join(counts, ["a", "clique"]).select(F.col("b").alias("rank"), (F.col("m") - 1).alias("t"))
    parts = inside.union(outside).union(members).union(by_wedges(g.cross))
    return parts.groupBy("rank").agg(F.sum("t").cast("long").alias("t")).where("t > 0")


def by_arrays(edges: DataFrame) -> DataFrame:
    """Sorted neighbour arrays met at each edge; for middle degrees."""
    arcs = edges.select(F.col("u").alias("a"), F.col("v").alias("b")).union(edges.select("v", "u"))
    near = arcs.groupBy("a").agg(F.collect_list("b").alias("near"))
    both = edges.join(near.toDF("u", "nu"), "u").join(near.toDF("v", "nv"), "v")
    share = both.select("u", "v", F.size(F.array_intersect("nu", "nv")).cast("long").alias("s"))
    return share.select(F.explode(F.array("u", "v")).alias("rank"), "s").groupBy("rank").agg((F.sum("s") / 2).cast("long").alias("t")).where("t > 0")


def fitting(m: int, n: int) -> str:
    """The kernel for m edges of n nodes: compares the wedges that the join would make, and send, with the
    word operations of the packed product, a row of words for each edge.
    """
    return "wedges" if 2.0 * m * m / max(n, 1) * 40 <= float(m) * n / 64 + 1e8 else "packed"


def count(edges: DataFrame, n: int, kernel: str = "auto") -> DataFrame:
    """rank and t (nodes without triangles are absent).

    ``auto`` takes what ``fitting`` says.
    """
    if kernel == "auto":
        kernel = fitting(edges.count(), n)
    if kernel == "wedges":
        return by_wedges(edges)
    if kernel == "arrays":
        return by_arrays(edges)
    if kernel == "packed":
        return bits.triangles(bits.pack(edges), n)
    raise ValueError(f"no such kernel: {kernel}")


def sampled(nodes: DataFrame, edges: DataFrame, n: int, eps1: float, draws: int, prf: Prf = Prf()) -> DataFrame:
    """rank and an unbiased calibrated triangle count from ``draws`` keyed pairs of other nodes for each node.

    Each of the three bits is debiased by itself, so the cost is nodes * draws
    lookups, whatever the density.
    """
    pick = lambda tag: (F.floor(prf.uniform(tag, "rank", "k") * (n - 1)) + 1).cast("long")
    rows = nodes.select("rank", F.explode(F.sequence(F.lit(1), F.lit(draws))).alias("k"))
    rows = rows.select("rank", "k", pick("j").alias("j"), pick("w").alias("w"))
    skip = lambda c: F.when(F.col(c) >= F.col("rank"), F.col(c) + 1).otherwise(F.col(c))
    rows = rows.select("rank", "k", skip("j").alias("j"), skip("w").alias("w"))
    side = lambda a, b: F.struct(F.least(a, b).alias("u"), F.greatest(a, b).alias("v"))
    sides = rows.where("j <> w").select("rank", "k", F.explode(F.array(side("rank", "j"), side("rank", "w"), side("j", "w"))).alias("s")).select("rank", "k", "s.u", "s.v")
    hit = sides.join(edges.withColumn("bit", F.lit(1.0)), ["u", "v"], "left").withColumn("x", f.debias(F.coalesce("bit", F.lit(0.0)), 1.0, eps1))
    each = hit.groupBy("rank", "k").agg(F.product("x").alias("p"))
    total = each.groupBy("rank").agg(F.sum("p").alias("p"))
    pairs = (n - 1) * (n - 1) / 2
    return nodes.select("rank").join(total, "rank", "left").select("rank", (F.coalesce("p", F.lit(0.0)) * pairs / draws).alias("t"))
