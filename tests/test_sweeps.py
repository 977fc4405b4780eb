"""Sweeps over budgets against their SQL, and what they must show."""

from __future__ import annotations

from pathlib import Path

import duckdb
import pytest

import __spark_entry__ as contract

SF = "/root/testdata/sf0.001"
NAMES = ("degree_sources", "w3_mod_planted", "w11_edges_all", "full_vs_half", "edge_bias", "w7_uplink")


@pytest.fixture(scope="module")
def results(spark):
    return {name: [r.asDict() for r in contract.queries()[name](spark, SF).collect()] for name in NAMES}


@pytest.mark.parametrize("name", NAMES)
def test_sql_agrees(results, name):
    con = duckdb.connect()
    for file in Path(SF).glob("*.parquet"):
        con.execute(f"CREATE VIEW {file.stem} AS SELECT * FROM '{file}'")
    want = con.execute(contract.oracle_sql()[name]).fetch_df().to_dict("records")
    rows = lambda found: sorted(tuple((k, round(v, 5) if isinstance(v, float) else v) for k, v in sorted(r.items())) for r in found)
    assert rows(results[name]) == rows(want) and want


def test_refined_degrees_are_no_worse_than_their_worse_source(results):
    for r in results["degree_sources"]:
        assert r["mse_star"] <= 1.001 * max(r["mse_bits"], r["mse_noisy"])


def test_edge_counts_are_unbiased_with_the_variance_of_theory(results):
    for r in results["edge_bias"]:
        # by theory's error of the mean: on a small graph 40 runs may all be without a flip
        assert abs(r["bias"]) <= 4 * (r["theory"] / 40) ** 0.5
        assert 0.4 * r["theory"] <= r["variance"] <= 2 * r["theory"] or r["theory"] < 1
        assert r["within"] >= 0.95


def test_half_a_matrix_beats_all_of_it_at_equal_cost(results):
    error = {(r["protocol"], r["eps"]): r["degree_mse"] for r in results["full_vs_half"]}
    assert all(error["half", e] < error["full_halved", e] for p, e in error if p == "half")
