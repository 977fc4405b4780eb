"""Privacy budgets: plans, composition, permission, the pilot round, and what a collector can learn."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.prf import Prf
from ..graph import LdpGraph
from ..operators import perturb

PILOT_SHARE = 0.1
LEDGER = "principal long, mechanism string, epsilon decimal(18,9), epoch long"


@dataclass(frozen=True)
class BudgetPlan:
    """Budget of the pilot round, of the bits, and of the degree."""

    pilot: float
    bits: float
    degree: float

    @property
    def total(self) -> float:
        return self.pilot + self.bits + self.degree


@dataclass(frozen=True)
class PilotStats:
    d_mean: float
    d_median: float
    d_mode: float
    edges: float


def split(eps: float, alpha: float, pilot: float = PILOT_SHARE) -> BudgetPlan:
    rest = eps * (1 - pilot)
    return BudgetPlan(eps * pilot, alpha * rest, (1 - alpha) * rest)


def compose(ledger: DataFrame) -> DataFrame:
    """Sequential composition: the sum for each principal."""
    return ledger.groupBy("principal").agg(F.sum("epsilon").alias("eps_total"))


def ledger(spark: SparkSession, nodes: DataFrame, plan: BudgetPlan, epoch: int = 0) -> DataFrame:
    """What each user spends in one collection; mirroring, refining and calibrating cost nothing."""
    parts = F.array(*[F.struct(F.lit(m).alias("mechanism"), F.lit(e).cast("decimal(18,9)").alias("epsilon")) for m, e in (("pilot", plan.pilot), ("bits", plan.bits), ("degree", plan.degree))])
    return nodes.select(F.col("node_id").alias("principal"), F.explode(parts).alias("p")).select("principal", "p.mechanism", "p.epsilon", F.lit(epoch).cast("long").alias("epoch"))


def collector_cost(protocol: str, eps1: float, eps2: float, sensitivity: float = 2.0) -> float:
    """What is lost about one edge by a collector who sees the reports of both ends."""
    bits = {"half": eps1, "full": 2 * eps1, "full_halved": eps1, "none": 0.0}[protocol]
    return bits + 2 * eps2 / sensitivity


def audit(protocol: str, sensitivity: float) -> dict[str, bool]:
    """Which correlations the plan covers: bits with bits, degrees with degrees, bits with degrees (by composition)."""
    return {"bits-bits": protocol in ("half", "full_halved"), "degree-degree": sensitivity >= 2, "bits-degree": True}


def pilot(g: LdpGraph, eps: float, fraction: float = PILOT_SHARE, prf: Prf = Prf()) -> DataFrame:
    """d_mean, d_median, d_mode and edges from a first round of noisy degrees, one row."""
    noisy = perturb.degree_noise(g.degrees(), eps * fraction, prf, tag="pilot")
    whole = noisy.groupBy(F.round("d_noisy").alias("r")).agg(F.count(F.lit(1)).alias("c")).agg(F.max(F.struct("c", -F.col("r"))).alias("m"))
    return noisy.agg(F.avg("d_noisy").alias("d_mean"), F.expr("percentile(d_noisy, 0.5)").alias("d_median"), (F.sum("d_noisy") / 2.0).alias("edges")).crossJoin(F.broadcast(whole.select((-F.col("m.col2")).alias("d_mode")))).select("d_mean", "d_median", "d_mode", "edges")


def pilot_stats(g: LdpGraph, eps: float, fraction: float = PILOT_SHARE, prf: Prf = Prf()) -> PilotStats:
    row = pilot(g, eps, fraction, prf).first()
    return PilotStats(*(float(x) if x is not None else 0.0 for x in row))


def admit(nodes: DataFrame, plan: BudgetPlan) -> DataFrame:
    """Users whose own limit ``eps_u`` allows the plan."""
    return nodes.where(F.col("eps_u") >= F.lit(plan.total))


def edge_odds(mechanism: str, eps: float) -> float:
    """Largest ratio of probabilities of an output for two bit vectors that differ in one edge, seen by the collector."""
    return math.exp(2 * eps if mechanism == "full" else eps)


def node_odds(mechanism: str, eps: float, n: int) -> float:
    """The same for any two vectors of a node with n - 1 possible neighbours."""
    bits = {"half": n // 2, "full": n - 1}[mechanism]
    return math.exp(eps * bits)
