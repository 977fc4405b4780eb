"""Rounds of the parallel kernel on arrays."""

import numpy as np
import pytest

from edgeldp.graph import LdpGraph
from edgeldp.operators import community, modularity


def rows(df):
    return sorted(map(tuple, df.collect()))


def blocks(spark, n, groups, seed):
    rng = np.random.default_rng(seed)
    pairs = [(u, v) for u in range(1, n + 1) for v in range(u + 1, n + 1) if rng.random() < (0.6 if u % groups == v % groups else 0.05)]
    nodes = spark.createDataFrame([(r, r) for r in range(1, n + 1)], "node_id long, rank long").coalesce(1)
    return LdpGraph(nodes, spark.createDataFrame(pairs, "u long, v long").coalesce(1))


@pytest.mark.parametrize("eps", [None, 3.0])
def test_rounds_on_arrays_make_the_same_moves(spark, monkeypatch, eps):
    """F24."""
    g = blocks(spark, 24, 3, 1)
    run = lambda: rows(community.detect(g.nodes, g.edges, g.degrees(), "d", eps, kernel="parallel"))
    got = run()
    monkeypatch.setattr(community, "ARRAY_ARCS", -1)
    assert got == run()


def test_rounds_of_larger_graphs_end(spark, monkeypatch):
    """before, every round was some jobs of Spark."""
    monkeypatch.setattr(community, "_level", None)
    g = blocks(spark, 400, 8, 2)
    both = [modularity.total(modularity.exact(g, community.detect(g.nodes, g.edges, g.degrees(), "d", kernel=kernel))).first()[0] for kernel in ("sequential", "parallel")]
    assert both[1] >= 0.95 * both[0] > 0.3
