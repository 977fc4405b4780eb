"""Repairs of the second round's findings: what is sent between tasks, and results that stay the same."""

import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from edgeldp import registry
from edgeldp.functions import formulas as f
from edgeldp.functions.prf import Prf
from edgeldp.graph import LdpGraph, clustered
from edgeldp.operators import clustering, community, measures, packed, perturb, triangles
from edgeldp.sources import builders


def graph(spark, n, edges):
    nodes = spark.createDataFrame([(k, k) for k in range(1, n + 1)], "node_id long, rank long")
    return LdpGraph(nodes, spark.createDataFrame(edges, "u long, v long"))


def ring(n, near=(1, 2, 5)):
    return sorted({(min(i, j), max(i, j)) for i in range(1, n + 1) for k in near for j in [(i - 1 + k) % n + 1] if i != j})


def rows(df):
    return sorted(map(tuple, df.collect()))


@pytest.mark.parametrize("n", [1, 2, 7, 60, 61])
@pytest.mark.parametrize("prf", [Prf(7), Prf(3, "xxhash64")])
def test_observed_edges_are_the_ones_of_the_half_matrix(spark, n, prf):
    g = graph(spark, n, ring(n) if n > 2 else [])
    assert rows(perturb.observed_edges(g, 1.0, prf)) == rows(perturb.ones(perturb.half_matrix(g, 1.0, prf)))


def test_below_is_the_comparison_of_the_uniform(spark):
    prf, pairs = Prf(7), spark.range(5000).select(F.col("id").alias("u"), (F.col("id") * 7).alias("v"))
    for limit in (F.lit(0.0), f.flip(3.0), F.lit(0.5), F.lit(1.0)):
        assert pairs.where(prf.below(limit, "bit", "u", "v") != (prf.uniform("bit", "u", "v") < limit)).count() == 0


def test_pairs_are_dropped_where_they_are_made(spark):
    """After the pairs are made nothing is sent but ones."""
    plan = perturb.observed_edges(graph(spark, 60, ring(60)), 3.0, Prf(7))._jdf.queryExecution().executedPlan().toString()
    made = plan.index("Generate explode(sequence")
    assert "Exchange" not in plan[:made] and "Join" not in plan[:made]


@pytest.mark.parametrize("size", [(64, 64), (1024, 8192)])
def test_triangles_by_bits_in_blocks_of_any_size(spark, monkeypatch, size):
    """Blocks are as large as a task holds, and a row's bits are put together in one task."""
    monkeypatch.setattr(packed, "BLOCK_ROWS", size[0])
    monkeypatch.setattr(packed, "MOST_ROWS", size[1])
    edges = graph(spark, 300, ring(300, (1, 2, 3, 7, 100))).edges
    assert rows(packed.triangles(packed.pack(edges), 300)) == rows(triangles.by_wedges(edges))
    plan = packed.pack(edges)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") == 1 and plan.index("Exchange") > plan.index("bitmap_construct_agg")


def test_gains_of_both_directions(spark):
    """gains are joined once for each edge."""
    g = graph(spark, 30, ring(30))
    gains = community.first_gains(g.edges, g.degrees(), "d", 3.0)
    got = {(r.a, r.b): r.gain for r in gains.collect()}
    assert len(got) == 2 * len(ring(30)) and all(got[b, a] == x for (a, b), x in got.items())
    plan = gains._jdf.queryExecution().optimizedPlan().toString()
    assert "Union" not in plan


@pytest.mark.parametrize("name", ["cc_loss_curve", "mod_loss_curve", "protocol_cost", "uplink_cost", "w10_variance", "w14_cases"])
def test_spark_reads_a_table(spark, name):
    """F26 to F31."""
    assert registry.queries()[name](spark, "/root/testdata/sf0.001").inputFiles()


def cliques(spark):
    """Cliques of 6, 5, 1 and two nodes in none, and edges between them that make all kinds of triangles."""
    of = {r: "a" for r in range(1, 7)} | {r: "b" for r in range(7, 12)} | {12: "c"}
    cross = [(1, 7), (1, 8), (2, 7), (3, 12), (7, 12), (3, 7), (12, 13), (1, 13), (13, 14)]
    nodes = spark.createDataFrame([(k, k) for k in range(1, 15)], "node_id long, rank long")
    g = clustered(nodes, spark.createDataFrame(list(of.items()), "rank long, clique string"), spark.createDataFrame(cross, "u long, v long"))
    return g, LdpGraph(g.nodes, g.edges)


def test_counts_without_the_pairs_of_cliques(spark):
    """Degrees, edges, triangles, subgraphs and contractions as from the edges themselves."""
    g, plain = cliques(spark)
    assert g.edges.count() == g.edges.distinct().count() == 15 + 10 + 9 == g.edge_count().first()[0]
    assert rows(g.degrees()) == rows(plain.degrees())
    assert rows(triangles.in_clustered(g)) == rows(triangles.by_wedges(plain.edges))
    assert rows(clustering.exact(g)) == rows(clustering.exact(plain))
    kept = g.nodes.where("rank NOT IN (2, 8)")
    a, b = g.subgraph(kept), plain.subgraph(kept)
    assert rows(a.edges) == rows(b.edges) and a.edge_count().first()[0] == b.edges.count()
    members = g.nodes.select("rank", (F.col("rank") % 3).alias("community"))
    assert rows(community.contract(g.cross, members, g.cliques)) == rows(community.contract(plain.edges, members))
    plan = clustering.exact(g)._jdf.queryExecution().optimizedPlan().toString()
    assert "part#" not in plan  # the pairs are not made


def test_factorials_without_a_table(spark):
    """no join and no broadcast for each logarithm of a factorial."""
    got = spark.createDataFrame([(k,) for k in (0, 1, 2, 31, 32, 33, 1000, 10**6, 10**9)], "k long").select("k", measures.log_factorial(F.col("k")).alias("x")).collect()
    assert all(r.x == pytest.approx(math.lgamma(r.k + 1), rel=1e-14, abs=1e-14) for r in got)
    both = spark.range(1, 60).select(F.col("id").alias("rank"), (F.col("id") % 3).alias("community")), spark.range(1, 60).select(F.col("id").alias("rank"), (F.col("id") % 4).alias("community"))
    assert "Window" not in measures.ami(*both)._jdf.queryExecution().optimizedPlan().toString()


def test_similar_vectors_of_all_blocks(spark, monkeypatch):
    """blocks meet once, whatever their number."""
    rng = np.random.default_rng(2)
    x = rng.normal(size=(101, 4)).astype(np.float32)
    want = [(i + 1, j + 1) for i in range(101) for j in range(i + 1, 101) if np.dot(*x[[i, j]].astype(float)) >= 0.5 * np.sqrt((x[i].astype(float) ** 2).sum() * (x[j].astype(float) ** 2).sum())]
    df = spark.createDataFrame([(i + 1, r.tolist()) for i, r in enumerate(x)] + [(102, [1.0])], "rank long, e array<float>")
    for size, held in ((2048, 16), (10, 2), (9, 3)):
        monkeypatch.setattr(builders, "BLOCK_VECTORS", size)
        monkeypatch.setattr(builders, "HELD_BLOCKS", held)
        assert rows(builders.similar_vectors(df, 102, 0.5)) == want
