"""Undirected simple graphs as two DataFrames."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: Ids that one task ranks; the number of such ranges is what one small task adds up.
RANGE_BITS = 16


@dataclass(frozen=True)
class LdpGraph:
    """``nodes`` (node_id, rank 1..n) and canonical ``edges`` (u < v, both ranks).

    Where the edges are those of disjoint cliques and others between them, ``cliques`` (rank, clique)
    and ``cross`` (u, v) say so, and what can be counted is counted without making the pairs.
    """

    nodes: DataFrame
    edges: DataFrame
    cliques: DataFrame | None = None
    cross: DataFrame | None = None

    def n(self) -> int:
        return self.nodes.count()

    def degrees(self) -> DataFrame:
        """rank and true degree of every node; isolated ones have 0."""
        if self.cliques is not None:
            few = LdpGraph(self.nodes, self.cross).degrees().withColumnRenamed("d", "far")
            near = self.cliques.join(self.clique_sizes(), "clique").select("rank", (F.col("size") - 1).alias("near"))
            return few.join(near, "rank", "left").select("rank", (F.col("far") + F.coalesce("near", F.lit(0))).cast("long").alias("d"))
        ends = self.edges.select(F.explode(F.array("u", "v")).alias("rank")).groupBy("rank").agg(F.count(F.lit(1)).alias("d"))
        return self.nodes.select("rank").join(ends, "rank", "left").select("rank", F.coalesce("d", F.lit(0)).cast("long").alias("d"))

    def clique_sizes(self) -> DataFrame:
        return self.cliques.groupBy("clique").agg(F.count(F.lit(1)).alias("size"))

    def edge_count(self) -> DataFrame:
        """One row: edges."""
        if self.cliques is None:
            return self.edges.agg(F.count(F.lit(1)).alias("edges"))
        inside = self.clique_sizes().agg(F.coalesce(F.sum(F.col("size") * (F.col("size") - 1) / 2), F.lit(0)).cast("long").alias("inside"))
        return self.cross.agg(F.count(F.lit(1)).alias("far")).crossJoin(inside).select((F.col("far") + F.col("inside")).alias("edges"))

    def isolated(self) -> DataFrame:
        return self.nodes.join(self.edges.select(F.explode(F.array("u", "v")).alias("rank")).distinct(), "rank", "left_anti")

    def subgraph(self, kept: DataFrame) -> "LdpGraph":
        """The graph among the kept node_ids, ranked anew."""
        nodes = densify(self.nodes.join(kept.select("node_id").distinct(), "node_id", "left_semi").select("node_id"))
        old = self.nodes.withColumnRenamed("rank", "old").join(nodes, "node_id").select("old", "rank")
        if self.cliques is not None:
            few = LdpGraph(self.nodes, self.cross).subgraph(kept).edges
            return clustered(nodes, self.cliques.withColumnRenamed("rank", "old").join(old, "old").select("rank", "clique"), few)
        ends = self.edges.join(old.select(F.col("old").alias("u"), F.col("rank").alias("a")), "u").join(old.select(F.col("old").alias("v"), F.col("rank").alias("b")), "v")
        return LdpGraph(nodes, ends.select(F.least("a", "b").alias("u"), F.greatest("a", "b").alias("v")))


def densify(ids: DataFrame) -> DataFrame:
    """node_id and its rank from 1, in the order of the ids, without a window over all rows.

    Ids are ranked within ranges; the counts of the ranges before are added.
    """
    rows = ids.select(F.col("node_id").cast("long")).where("node_id IS NOT NULL").distinct().withColumn("range", F.shiftright("node_id", RANGE_BITS))
    before = Window.partitionBy(F.shiftright("range", RANGE_BITS)).orderBy("range").rowsBetween(Window.unboundedPreceding, -1)
    counts = rows.groupBy("range").agg(F.count(F.lit(1)).alias("c"))
    inner = counts.withColumn("inner", F.coalesce(F.sum("c").over(before), F.lit(0))).withColumn("far", F.shiftright("range", RANGE_BITS))
    far = counts.groupBy(F.shiftright("range", RANGE_BITS).alias("far")).agg(F.sum("c").alias("f"))
    outer = far.alias("x").join(far.alias("y"), F.col("y.far") < F.col("x.far"), "left").groupBy(F.col("x.far").alias("far")).agg(F.coalesce(F.sum("y.f"), F.lit(0)).alias("outer"))
    first = inner.join(outer, "far").select("range", (F.col("inner") + F.col("outer")).alias("first"))
    own = Window.partitionBy("range").orderBy("node_id")
    return rows.withColumn("own", F.row_number().over(own)).join(first, "range").select("node_id", (F.col("own") + F.col("first")).cast("long").alias("rank"))


def canonicalize(arcs: DataFrame, a: str = "src", b: str = "dst") -> DataFrame:
    """Undirected edges (u < v) of directed arcs: no loops, no repeats, no nulls."""
    return arcs.select(F.least(a, b).alias("u"), F.greatest(a, b).alias("v")).where(F.col(a).isNotNull() & F.col(b).isNotNull() & (F.col("u") < F.col("v"))).distinct()


#: Pairs of clique members that one task makes, about, and parts that a clique's left ends are dealt to.
TASK_PAIRS, CLIQUE_PARTS = 1 << 22, 16


def clustered(nodes: DataFrame, cliques: DataFrame, cross: DataFrame) -> LdpGraph:
    """A graph of disjoint cliques (rank, clique) and edges between different ones."""
    left = cliques.select("clique", F.col("rank").alias("u"), F.pmod("u", F.lit(CLIQUE_PARTS)).alias("part"))
    right = cliques.select("clique", F.col("rank").alias("v"), F.explode(F.sequence(F.lit(0).cast("long"), F.lit(CLIQUE_PARTS - 1).cast("long"))).alias("part"))
    sizes = cliques.groupBy("clique").agg(F.count(F.lit(1)).alias("c"))
    tasks = max(1, -(-int(sizes.agg(F.sum(F.col("c") * F.col("c") / 2)).first()[0] or 0) // TASK_PAIRS))
    both = left.repartition(tasks, "clique", "part").join(right.repartition(tasks, "clique", "part"), ["clique", "part"])
    return LdpGraph(nodes, both.where("u < v").select("u", "v").union(cross.select("u", "v")), cliques, cross)


def build(ids: DataFrame, pairs: DataFrame) -> LdpGraph:
    """A graph over all ids (column node_id) from pairs (a, b) of them in any order."""
    nodes = densify(ids)
    ends = canonicalize(pairs, "a", "b")
    rank = lambda name, as_: nodes.select(F.col("node_id").alias(name), F.col("rank").alias(as_))
    edges = ends.join(rank("u", "ru"), "u").join(rank("v", "rv"), "v").select(F.col("ru").alias("u"), F.col("rv").alias("v"))
    return LdpGraph(nodes, edges)
