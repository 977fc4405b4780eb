"""Results for all nodes and edges, compared with brute force."""

from __future__ import annotations

import __spark_entry__ as contract

SF = "/root/testdata/sf0.001"


def run(spark, name):
    return [r.asDict() for r in contract.queries()[name](spark, SF).collect()]


def neighbours(spark):
    from edgeldp.sources import builders

    g = builders.supplier_clearance(spark, SF)
    near = {r["rank"]: set() for r in g.nodes.collect()}
    for r in g.edges.collect():
        near[r["u"]].add(r["v"])
        near[r["v"]].add(r["u"])
    return near


def test_similarity_of_all_nodes(spark):
    near = neighbours(spark)
    score = lambda u, v: len(near[u] & near[v]) / (len(near[u]) * len(near[v])) ** 0.5 if near[u] and near[v] else 0.0
    want = {(u, v): round(score(u, v), 6) for u in near for v in near if u < v}
    for name, column in (("struct_sim_exact_all", "score"), ("cosine_sim_all", "cosine")):
        got = {(r["u"], r["v"]): r[column] for r in run(spark, name)}
        assert got == {p: s for p, s in want.items() if s > 0}
    got = {(r["u"], r["place"]): (r["v"], r["score"]) for r in run(spark, "similar_top_k_all")}
    for u in near:
        best = sorted((v for v in near if v != u), key=lambda v: (-score(u, v), v))[:5]
        assert [got[u, k + 1] for k in range(len(best))] == [(v, round(score(u, v), 6)) for v in best]
    assert len(got) == sum(min(5, len(near) - 1) for _ in near)


def test_private_similarity_of_all_pairs(spark):
    n = len(neighbours(spark))
    rows = {(r["u"], r["v"]): r for r in run(spark, "struct_sim_private_all")}
    assert len(rows) == n * (n - 1) // 2
    few = run(spark, "struct_sim_private")
    few = [r for r in few if r["u"] < r["v"]]  # at ten nodes the sample also asks for the last one itself
    assert few and all(rows[r["u"], r["v"]] == r for r in few)


def test_allocations_and_budgets_of_the_survey(spark):
    assert {(r["method"], r["eps"]) for r in run(spark, "w2_alpha_cc_optimal")} == {("optimal", e) for e in (2.0, 4.0, 8.0)}
    assert {(r["method"], r["eps"]) for r in run(spark, "w2b_alpha_mod_more")} == {(m, e) for m in ("0.5", "0.7", "optimal") for e in (2.0, 4.0, 8.0)}
    assert {r["source"] for r in run(spark, "w5_sizes")} == {"truth", "eps 8", "eps 1"}


def test_frequent_lines_make_edges(spark):
    from edgeldp.sources import builders

    hot = "a line that very many documents have"
    texts = [hot] * 51 + [hot + "\nanother line that two documents have", "x\nanother line that two documents have", "a line of its own that no other has"]
    g = builders.line_graph(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"))
    assert {r["node_id"]: r["d"] for r in g.nodes.join(g.degrees(), "rank").collect()} == {i: 51 for i in range(51)} | {51: 52, 52: 1, 53: 0}
