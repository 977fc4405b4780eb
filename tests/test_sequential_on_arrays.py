"""The sequential kernel on arrays makes the moves of a plain replay, and the private communities need no row for each pair."""

import numpy as np
import pytest

from edgeldp.graph import LdpGraph
from edgeldp.operators import community, perturb
from edgeldp.queries import estimates


def plain_moves(near, size, k, edges, q, span):
    n = len(near)
    label, total, members, moved = list(range(n)), list(k), list(size), True
    while moved:
        moved = False
        for i in range(n):
            own, links = label[i], {}
            for j, w in near[i].items():
                links[label[j]] = links.get(label[j], 0.0) + w
            stay = (links.get(own, 0.0) - q * size[i] * (members[own] - size[i])) / span / edges - k[i] * (total[own] - k[i]) / (2 * edges * edges)
            best, to = 1e-12, own
            for c in sorted(links):
                if c != own:
                    gain = (links[c] - q * size[i] * members[c]) / span / edges - k[i] * total[c] / (2 * edges * edges) - stay
                    if gain > best + 1e-15:
                        best, to = gain, c
            if to == own and -stay > best and members[own] > size[i]:
                to = next((c for c in range(n) if members[c] == 0), own)
            if to != own:
                for c, sign in ((own, -1), (to, 1)):
                    total[c] += sign * k[i]
                    members[c] += sign * size[i]
                label[i], moved = to, True
    return label


def plain(k, edges, eps):
    """The first node of each node's community."""
    q, span = community.rates(eps)
    n, total = len(k), sum(k) / 2
    near = [{} for _ in range(n)]
    for u, v in edges:
        near[u][v] = near[v][u] = 1.0
    size, k, label = [1.0] * n, list(k), list(range(n))
    while True:
        found = plain_moves(near, size, k, total, q, span)
        number = {c: i for i, c in enumerate(dict.fromkeys(found))}
        if len(number) == len(near):
            return [label.index(c) for c in label]
        label = [number[found[x]] for x in label]
        fresh, sizes, degrees = [{} for _ in number], [0.0] * len(number), [0.0] * len(number)
        for i, links in enumerate(near):
            a = number[found[i]]
            sizes[a] += size[i]
            degrees[a] += k[i]
            for j, w in links.items():
                b = number[found[j]]
                if a != b:
                    fresh[a][b] = fresh[a].get(b, 0.0) + w
        near, size, k = fresh, sizes, degrees


@pytest.mark.parametrize("eps", [None, 1.0, 3.0])
@pytest.mark.parametrize("seed", range(6))
def test_arrays_make_the_moves_of_a_plain_replay(eps, seed):
    """F25."""
    rng = np.random.default_rng(seed)
    n, groups = int(rng.integers(2, 150)), int(rng.integers(1, 9))
    near, far = (0.5, 0.05) if seed % 2 else (0.3, 0.2)
    edges = [(u, v) for u in range(n) for v in range(u + 1, n) if rng.random() < (near if u % groups == v % groups else far)]
    k = np.bincount(np.array(edges, int).reshape(-1), minlength=n) + (rng.laplace(0, 3, n) if eps else 0.0) + 0.5
    near = [[v if u == i else u for u, v in edges if i in (u, v)] for i in range(n)]
    begin, stop, ends = np.zeros(n, int), np.zeros(n, int), []
    for i in rng.permutation(n).tolist():  # neighbours come in any order
        begin[i], stop[i] = len(ends), len(ends) + len(near[i])
        ends += rng.permutation(near[i]).astype(int).tolist()
    assert community.louvain(k, begin, stop, np.array(ends, np.int32), eps, 1000).tolist() == plain(k.tolist(), edges, eps)


def test_sequential_kernel_of_any_ranks(spark, monkeypatch):
    """nodes without edges, ranks with gaps, some tasks that bring neighbours together."""
    monkeypatch.setattr(community, "PART_ARCS", 5)
    nodes = spark.createDataFrame([(r,) for r in (2, 5, 7, 11, 12, 13, 99)], "rank long")
    edges = spark.createDataFrame([(2, 5), (2, 7), (5, 7), (11, 12), (11, 13), (12, 13), (7, 11)], "u long, v long")
    degrees = spark.createDataFrame([(2, 2), (5, 2), (7, 3), (11, 3), (12, 2), (13, 2), (99, 0)], "rank long, d long")
    got = sorted(map(tuple, community.detect(nodes, edges, degrees, "d").collect()))
    assert got == [(2, 2), (5, 2), (7, 2), (11, 11), (12, 11), (13, 11), (99, 99)]
    assert community.detect(nodes.limit(0), edges.limit(0), degrees.limit(0), "d").collect() == []
    with pytest.raises(Exception, match="an edge ends at no node"):
        community.detect(nodes.where("rank <> 12"), edges, degrees, "d").collect()
    with pytest.raises(Exception, match="nodes still move"):
        community.detect(nodes, edges, degrees, "d", rounds=1).collect()


def test_private_communities_make_no_row_for_a_pair(spark, monkeypatch):
    """before, each pair was a row, joined with the edges."""
    nodes = spark.createDataFrame([(r, r) for r in range(1, 61)], "node_id long, rank long")
    cliques = nodes.selectExpr("rank", "cast(rank % 4 as string) AS clique")
    pairs = [(u, v) for u in range(1, 61) for v in range(u + 4, 61, 4)]
    g = LdpGraph(nodes, spark.createDataFrame(pairs, "u long, v long"), cliques, spark.createDataFrame([(1, 2)], "u long, v long"))
    monkeypatch.setattr(estimates, "customer", lambda spark, d: g)
    want = sorted(map(tuple, estimates.louvain_private(spark, "").collect()))
    monkeypatch.setattr(perturb, "TASK_PAIRS", 0)
    monkeypatch.setattr(perturb, "owned_pairs", None)
    monkeypatch.setattr(perturb, "true_bits", None)
    got = sorted(map(tuple, estimates.louvain_private(spark, "").collect()))
    assert got == want == [(r, (r - 1) % 4 + 1) for r in range(1, 61)]
