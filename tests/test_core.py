import math
import random

import pytest
from pyspark.sql import functions as F

from edgeldp.functions import formulas as f
from edgeldp.functions.prf import Prf
from edgeldp.graph import LdpGraph, build, densify
from edgeldp.operators import clustering, collector, community, measures, modularity, packed, perturb, triangles
from edgeldp.plans import allocate, budget
from edgeldp.session import cut

FIXTURES = {
    "tail": (4, [(1, 2), (1, 3), (2, 3), (3, 4)]),
    "k4": (4, [(1, 2), (1, 3), (1, 4), (2, 3), (2, 4), (3, 4)]),
    "bridge": (6, [(1, 2), (1, 3), (2, 3), (4, 5), (4, 6), (5, 6), (3, 4)]),
    "empty": (5, []),
}


def make(spark, n, edges):
    return build(spark.range(1, n + 1).withColumnRenamed("id", "node_id"), spark.createDataFrame(edges, "a long, b long"))


def values(df, key, value):
    return {r[key]: r[value] for r in df.collect()}


def test_worked_examples(spark):
    g = make(spark, *FIXTURES["tail"])
    cc = clustering.exact(g)
    assert values(cc, "rank", "cc") == {1: 1.0, 2: 1.0, 3: pytest.approx(1 / 3), 4: 0.0}
    assert values(clustering.exact(make(spark, *FIXTURES["k4"])), "rank", "t") == {k: 3 for k in range(1, 5)}
    g = make(spark, *FIXTURES["bridge"])
    halves = g.nodes.select("rank", (F.col("rank") > 3).cast("long").alias("community"))
    q = modularity.exact(g, halves)
    assert all(v == pytest.approx(5 / 28) for v in values(q, "community", "q_c").values())
    g = make(spark, *FIXTURES["empty"])
    assert set(values(clustering.exact(g), "rank", "cc").values()) == {0.0} and g.isolated().count() == 5


def test_ids_are_ranked_in_order(spark):
    ids = [5, -3, 5, None, 1 << 40, 70000, 65536, 65535, 0]
    got = values(densify(spark.createDataFrame([(i,) for i in ids], "node_id long")), "node_id", "rank")
    assert got == {x: k + 1 for k, x in enumerate(sorted({i for i in ids if i is not None}))}


def test_every_pair_has_one_owner(spark):
    for n in (1, 2, 3, 4, 5, 12, 13):
        rows = perturb.owned_pairs(spark.range(1, n + 1).withColumnRenamed("id", "rank"), n).collect()
        assert sorted((r.u, r.v) for r in rows) == [(i, j) for i in range(1, n + 1) for j in range(i + 1, n + 1)]
        for r in rows:
            assert r.owner == (r.u if 2 * (r.v - r.u) <= n else r.v)


def test_kernels_agree(spark):
    rng = random.Random(3)
    edges = [(i, j) for i in range(1, 61) for j in range(i + 1, 61) if rng.random() < 0.3]
    g = make(spark, 60, edges)
    want = values(triangles.by_wedges(g.edges), "rank", "t")
    for kernel in ("arrays", "packed", "auto"):
        assert values(triangles.count(g.edges, 60, kernel), "rank", "t") == want
    assert values(packed.degrees(packed.pack(g.edges)), "rank", "ones") == values(collector.observed(g.nodes, g.edges), "rank", "ones")


def test_variance_example(spark):
    row = spark.range(1).select(f.bit_variance(1e6, 100.0, 8.0).alias("v")).first()
    assert row.v == pytest.approx(435.68, abs=0.01)


def test_shares_of_the_budget():
    for eps, want in ((1, 0.816), (2, 0.895), (4, 0.944), (8, 0.972)):
        for solver in ("grid", "golden", "newton"):
            assert allocate.clustering(43.69, eps, solver) == pytest.approx(want, abs=2e-3)
    for eps, want in ((1, 0.806), (2, 0.876), (4, 0.923), (8, 0.908)):
        assert allocate.modularity(4039, 88234, eps) == pytest.approx(want, abs=2e-3)


def test_edge_counts_are_unbiased(spark):
    g = make(spark, *FIXTURES["bridge"])
    g = LdpGraph(cut(g.nodes), cut(g.edges))
    total, runs = 0.0, 60
    for seed in range(runs):
        total += collector.edge_count(perturb.ones(perturb.half_matrix(g, 2.0, Prf(seed, "xxhash64"))), 6, 2.0).first().l_est
    spread = math.sqrt(15 * 0.105 / (0.762**2) / runs)
    assert abs(total / runs - 7) < 4 * spread


def test_sparse_reports_have_the_same_rates(spark):
    rng = random.Random(5)
    edges = [(i, j) for i in range(1, 201) for j in range(i + 1, 201) if rng.random() < 0.1]
    g, eps = make(spark, 200, edges), 3.0
    keep, pairs = math.exp(eps) / (1 + math.exp(eps)), 199 * 100
    want = len(edges) * keep + (pairs - len(edges)) * (1 - keep)
    got = perturb.half_matrix(g, eps, Prf(1), layout="sparse")
    assert got.count() == pytest.approx(want, abs=5 * math.sqrt(want)) and got.distinct().count() == got.count()


def test_reports_repeat(spark):
    g = make(spark, *FIXTURES["k4"])
    assert perturb.half_matrix(g, 1.0, Prf(3)).exceptAll(perturb.half_matrix(g, 1.0, Prf(3))).isEmpty()


def test_large_budgets_give_the_truth(spark):
    g = make(spark, *FIXTURES["bridge"])
    edges = perturb.ones(perturb.half_matrix(g, 30.0))
    assert edges.exceptAll(g.edges).isEmpty() and g.edges.exceptAll(edges).isEmpty()
    found = community.detect(g.nodes, g.edges, g.degrees(), "d")
    assert values(found, "rank", "community") == {1: 1, 2: 1, 3: 1, 4: 4, 5: 4, 6: 4}


def test_agreement_measures(spark):
    a = spark.createDataFrame([(k, k // 3) for k in range(9)], "rank long, community long")
    b = spark.createDataFrame([(k, 7 - k // 3) for k in range(9)], "rank long, community long")
    assert measures.ari(a, b).first()[0] == pytest.approx(1.0) and measures.ami(a, b).first()[0] == pytest.approx(1.0)


def test_composition_and_gate(spark):
    plan = budget.split(4.0, 0.5)
    nodes = spark.createDataFrame([(1, 3.0), (2, 5.0)], "node_id long, eps_u double")
    assert [float(r.eps_total) for r in budget.compose(budget.ledger(spark, nodes, plan)).collect()] == [4.0, 4.0]
    assert [r.node_id for r in budget.admit(nodes, plan).collect()] == [2]
    assert budget.collector_cost("full", 1.0, 1.0) == 3.0 and budget.edge_odds("half", 1.0) == pytest.approx(math.e)
