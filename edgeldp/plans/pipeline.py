"""The whole protocol: pilot, allocation, collection, refinement, estimate."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame

from ..functions.prf import Prf
from ..graph import LdpGraph
from ..operators import clustering, collector, modularity, perturb
from ..session import cut, written
from . import allocate, budget


@dataclass(frozen=True)
class Reports:
    """All that the collector has: nodes, observed edges, degrees, and the public parameters."""

    nodes: DataFrame
    edges: DataFrame
    degrees: DataFrame
    n: int
    plan: budget.BudgetPlan
    alpha: float


def collect(g: LdpGraph, eps: float, metric: str = "clustering", allocation: str | float = "optimal", prf: Prf = Prf(), pilot: float = budget.PILOT_SHARE, protocol: str = "half", layout: str = "pairs", mechanism: str = "response", variance: str = "printed", representative: str = "d_mean") -> Reports:
    """Reports of all users, written once so that nothing is drawn twice, and refined degrees."""
    if mechanism != "response":
        raise ValueError("estimates are calibrated for randomised response; unary bits are debiased by collector.edge_count_unary")
    n = g.n()
    if allocation == "optimal":
        stats = budget.pilot_stats(g, eps, pilot, prf)
        rest = eps * (1 - pilot)
        alpha = allocate.clustering(getattr(stats, representative), rest) if metric == "clustering" else allocate.modularity(n, stats.edges, rest)
    else:
        alpha, pilot = float(allocation), 0.0
    plan = budget.split(eps, alpha, pilot)
    if protocol == "full":
        merged = collector.merge_duplicate_bits(perturb.full_matrix(g, plan.bits, prf, halve_budget=True), "upper")
        edges, eps1 = merged.where("bit = 1").select("u", "v"), plan.bits / 2
    elif layout == "sparse":
        edges, eps1 = perturb.sparse_half_matrix(g, plan.bits, prf), plan.bits
    else:
        edges, eps1 = perturb.observed_edges(g, plan.bits, prf), plan.bits
    plan = budget.BudgetPlan(plan.pilot, eps1, plan.degree)
    edges = written(edges)
    noisy = cut(perturb.degree_noise(g.degrees(), plan.degree, prf).select("rank", "d_noisy"))
    obs = collector.observed(g.nodes, edges)
    degrees = cut(collector.refined_degrees(obs, noisy, n, eps1, plan.degree, variance))
    return Reports(g.nodes.select("rank"), edges, degrees, n, plan, alpha)


def estimate_clustering(r: Reports, calibration: str = "mean_field", degree: str = "d_star", **how) -> DataFrame:
    return clustering.estimate(r.edges, r.degrees, r.n, r.plan.bits, calibration, degree, **how)


def estimate_modularity(r: Reports, membership: DataFrame, degree: str = "d_star") -> DataFrame:
    return modularity.estimate(r.edges, r.degrees, membership, r.plan.bits, degree)
