"""Pairs answered in tiles of the matrix: the same draws as pair by pair, and nothing sent but edges and counts."""

import pytest
from pyspark.sql import functions as F

from edgeldp.functions import digests
from edgeldp.functions import formulas as f
from edgeldp.functions.prf import Prf
from edgeldp.graph import LdpGraph
from edgeldp.operators import perturb
from edgeldp.queries import collection, sweeps


def graph(spark, n, near=(1, 2, 5)):
    nodes = spark.createDataFrame([(k, k) for k in range(1, n + 1)], "node_id long, rank long")
    edges = sorted({(min(i, j), max(i, j)) for i in range(1, n + 1) for k in near for j in [(i - 1 + k) % n + 1] if i != j})
    return LdpGraph(nodes, spark.createDataFrame(edges, "u long, v long"))


def rows(df):
    return sorted(map(tuple, df.collect()))


@pytest.fixture(params=[(64, 128), (128, 512), (2048, 32768)])
def tiles(request, monkeypatch):
    monkeypatch.setattr(perturb, "TILE_ROWS", request.param[0])
    monkeypatch.setattr(perturb, "TILE_COLUMNS", request.param[1])


@pytest.mark.parametrize("chunk", [64, 32768])
def test_digests_of_arrays_are_those_of_the_library(chunk, monkeypatch):
    monkeypatch.setattr(digests, "CHUNK", chunk)
    draws = digests.PairDraws(7, "bit", 5, 1234)
    for u in (4, 9, 10, 99, 100, 777, 1233):
        got = {v + k: int(x) for v, high in draws.high(u, max(5, u + 1)) for k, x in enumerate(high)}
        assert got == {v: digests.bits52(f"7|bit|{u}|{v}".encode()) >> 20 for v in range(max(5, u + 1), 1235)}
        v, high = next(draws.high(u, max(5, u + 1)))
        whole = [digests.bits52(f"7|bit|{u}|{v + k}".encode()) for k in range(len(high))]
        for bound in (whole[0], whole[0] + 1, 0, 1 << 52):  # ties of the upper bits too
            assert draws.below(u, v, high, bound).tolist() == [x < bound for x in whole]


def test_edges_and_ones_of_tiles(spark, monkeypatch, tiles):
    """F9, F13, F15, F18."""
    g, prf = graph(spark, 301), Prf(7)
    draws = {"half": (("bit", 1.0),), "both": (("bit", 0.5), ("bitR", 0.5))}
    want = rows(perturb.observed_edges(g, 1.0, prf)), rows(perturb.node_ones(g, draws, prf))
    bits = perturb.true_bits(g, prf).withColumn("y", prf.uniform("bitR", "u", "v"))
    answer = lambda x, e: f.response(F.col("truth"), F.col(x), e)
    plain = bits.select(F.explode(F.array("u", "v")).alias("rank"), answer("x", 1.0).alias("h"), (answer("x", 0.5) + answer("y", 0.5)).alias("b"))
    assert want[1] == rows(plain.groupBy("rank").agg(F.sum("h"), F.sum("b")))
    monkeypatch.setattr(perturb, "TASK_PAIRS", 0)
    assert perturb.in_tiles(g, prf) and not perturb.in_tiles(g, Prf(7, "xxhash64"))
    assert rows(perturb.observed_edges(g, 1.0, prf)) == want[0]
    assert rows(perturb.node_ones(g, draws, prf)) == want[1]


@pytest.mark.parametrize("query", [sweeps.degree_sources, sweeps.full_vs_half, collection.degree_bits_raw])
def test_no_answer_leaves_its_task(spark, monkeypatch, query):
    """the pairs are not made as rows."""
    monkeypatch.setattr(perturb, "TASK_PAIRS", 0)
    plan = query(spark, "/root/testdata/sf0.001")._jdf.queryExecution().optimizedPlan().toString()
    assert "MapInArrow" in plan and "explode(sequence(1" not in plan


def test_small_graphs_without_pairs(spark, monkeypatch):
    monkeypatch.setattr(perturb, "TASK_PAIRS", -1)
    g = LdpGraph(spark.createDataFrame([(5, 1)], "node_id long, rank long"), spark.createDataFrame([], "u long, v long"))
    assert rows(perturb.node_ones(g, {"a": (("bit", 1.0),)}, Prf(7))) == [(1, 0)] and rows(perturb.observed_edges(g, 1.0, Prf(7))) == []


def test_moments_send_no_arcs(spark):
    """arcs are summed up beside the nodes' counts, and nothing but triangles is left for the last job."""
    from edgeldp.operators import clustering

    g = graph(spark, 60)
    degrees = g.degrees().select("rank", F.col("d").cast("double").alias("d_star"))
    found = clustering.estimate(perturb.observed_edges(g, 3.0, Prf(7)), degrees, 60, 3.0, "moment", kernel="wedges")
    plan = found._jdf.queryExecution().optimizedPlan().toString()
    assert found.count() == 60 and "ones#" in plan and "explode(array" in plan
    assert "Cross" not in plan and plan.count("explode(array") == 2  # degrees and triangles
