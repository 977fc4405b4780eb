"""The parallel kernels end where nothing moves, and say so if they can't."""

from __future__ import annotations

import re

import pytest

from edgeldp.operators import community


def cliques(spark, sizes):
    """Cliques joined in a chain."""
    pairs, first = [], 1
    for size in sizes:
        pairs += [(u, v) for u in range(first, first + size) for v in range(u + 1, first + size)]
        if first > 1:
            pairs.append((first - 1, first))
        first += size
    nodes = spark.createDataFrame([(r,) for r in range(1, first)], "rank long").coalesce(1)
    edges = spark.createDataFrame(pairs, "u long, v long").coalesce(1)
    ends = [x for p in pairs for x in p]
    degrees = spark.createDataFrame([(r, ends.count(r)) for r in range(1, first)], "rank long, d long").coalesce(1)
    return nodes, edges, degrees


def test_parallel_kernel_ends_at_the_cliques(spark):
    nodes, edges, degrees = cliques(spark, (7, 7))
    got = {r["rank"]: r["community"] for r in community.detect(nodes, edges, degrees, "d", kernel="parallel").collect()}
    assert got == {r: 1 if r <= 7 else 8 for r in range(1, 15)}
    with pytest.raises(community.Unfinished):
        community.detect(nodes, edges, degrees, "d", kernel="parallel", rounds=2)


def test_propagation_ends_on_two_sides(spark, monkeypatch):
    monkeypatch.setattr(community, "TOGETHER", 3)
    nodes = spark.createDataFrame([(1,), (2,)], "rank long")
    edges = spark.createDataFrame([(1, 2)], "u long, v long")
    got = community.propagate(nodes, edges, 50).collect()
    assert len({r["community"] for r in got}) == 1


def test_parallel_kernel_is_as_good_as_the_sequential_one(spark):
    from edgeldp.graph import LdpGraph
    from edgeldp.operators import modularity

    nodes, edges, degrees = cliques(spark, (6, 5, 4, 6))
    both = []
    for kernel in ("sequential", "parallel"):
        found = community.detect(nodes, edges, degrees, "d", kernel=kernel)
        both.append(modularity.total(modularity.exact(LdpGraph(nodes, edges), found)).first()[0])
    assert both[1] >= 0.95 * both[0] > 0.5


def test_steps_of_a_loop_do_not_grow_their_estimated_size(spark, capsys):
    from edgeldp.session import written

    state, other = spark.range(20).toDF("rank"), spark.range(20).toDF("rank")
    for _ in range(4):
        state = written(state.join(other, "rank").select("rank"))
    state.explain("cost")
    found = re.findall(r"sizeInBytes=([0-9.]+) (B|KiB)", capsys.readouterr().out)
    assert found and len(found[0][0]) < 8
