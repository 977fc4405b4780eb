"""Tiles of a clustered graph: the same draws, but its cliques' pairs are neither made nor sent."""

import pytest

from edgeldp.functions.prf import Prf
from edgeldp.graph import LdpGraph, clustered
from edgeldp.operators import perturb
from edgeldp.queries import sweeps

DRAWS = {"half": (("bit", 1.0),), "both": (("bit", 0.5), ("bitR", 0.5))}


def rows(df):
    return sorted(map(tuple, df.collect()))


@pytest.fixture
def cliques(spark):
    n = 301
    nodes = spark.createDataFrame([(k, k) for k in range(1, n + 1)], "node_id long, rank long")
    known = {k: "abcd"[k * k % 7 % 4] for k in range(1, n + 1) if k % 11 and not 130 <= k <= 260}
    cross = [(u, u + 5) for u in range(1, n - 4) if known.get(u) is None or known.get(u) != known.get(u + 5)]
    return clustered(nodes, spark.createDataFrame(list(known.items()), "rank long, clique string"), spark.createDataFrame(cross, "u long, v long"))


@pytest.mark.parametrize("tile", [(64, 64, 1024), (64, 128, 1024), (64, 512, 1), (2048, 32768, 1024)])
def test_cliques_in_tiles(spark, monkeypatch, cliques, tile):
    """right with tiles of all shapes, nodes without a clique and blocks without any."""
    prf, plain = Prf(7), LdpGraph(cliques.nodes, cliques.edges)
    want = rows(perturb.observed_edges(plain, 1.0, prf)), rows(perturb.node_ones(plain, DRAWS, prf))
    for name, value in zip(("TILE_ROWS", "TILE_COLUMNS", "MOST_TILES"), tile):
        monkeypatch.setattr(perturb, name, value)
    monkeypatch.setattr(perturb, "TASK_PAIRS", 0)
    assert rows(perturb.observed_edges(cliques, 1.0, prf)) == want[0]
    assert rows(perturb.node_ones(cliques, DRAWS, prf)) == want[1] == rows(perturb.node_ones(plain, DRAWS, prf))


@pytest.mark.parametrize("query", [sweeps.degree_sources, sweeps.full_vs_half])
def test_counts_are_not_refused(spark, monkeypatch, query):
    """where counts alone leave a task, any number of pairs is answered, and no clique's pairs are joined."""
    want = rows(query(spark, "/root/testdata/sf0.001"))
    monkeypatch.setattr(perturb, "TASK_PAIRS", 0)
    monkeypatch.setattr(perturb, "DENSE_PAIRS", 100)
    found = query(spark, "/root/testdata/sf0.001")
    assert rows(found) == want
    plan = found._jdf.queryExecution().optimizedPlan().toString()
    assert "pmod" not in plan and "parquet" not in plan  # the tables are planned once, not by each step


def test_edges_are_refused_still(cliques, monkeypatch):
    monkeypatch.setattr(perturb, "TASK_PAIRS", 0)
    monkeypatch.setattr(perturb, "DENSE_PAIRS", 100)
    with pytest.raises(perturb.TooManyPairs):
        perturb.observed_edges(cliques, 1.0, Prf(7))
