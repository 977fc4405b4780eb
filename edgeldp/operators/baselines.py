"""What the framework is compared with."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import formulas as f
from ..functions.prf import Prf
from ..graph import LdpGraph
from ..session import cut, written
from . import clustering, collector, modularity, perturb


def bits_only_reports(g: LdpGraph, eps: float, prf: Prf = Prf(), degree: str = "calibrated") -> tuple[DataFrame, DataFrame]:
    """Observed edges with the whole budget, and degrees from them (``naive``: uncalibrated sums)."""
    edges = written(perturb.observed_edges(g, eps, prf))
    obs = collector.observed(g.nodes, edges)
    return edges, collector.degrees_from_bits(obs, g.n(), eps, degree == "calibrated")


def bits_only_clustering(g: LdpGraph, eps: float, prf: Prf = Prf(), degree: str = "calibrated", **how) -> DataFrame:
    edges, degrees = bits_only_reports(g, eps, prf, degree)
    return clustering.estimate(edges, degrees, g.n(), eps, degree="d_bits", **how)


def bits_only_modularity(g: LdpGraph, membership: DataFrame, eps: float, prf: Prf = Prf(), degree: str = "calibrated") -> DataFrame:
    edges, degrees = bits_only_reports(g, eps, prf, degree)
    return modularity.estimate(edges, degrees, membership, eps, "d_bits")


def dedicated_clustering(g: LdpGraph, eps: float, sensitivity: float = 1.0, prf: Prf = Prf()) -> DataFrame:
    """The true coefficient plus Laplace noise: knows the truth, good for this metric only."""
    noise = f.laplace(prf.uniform("dcc", "rank", F.lit(0)), sensitivity / eps)
    return clustering.exact(g).select("rank", (F.col("cc") + noise).alias("cc"))


def dedicated_modularity(g: LdpGraph, membership: DataFrame, eps: float, share: float = 0.5, prf: Prf = Prf()) -> DataFrame:
    """Each user sends noisy counts of its links inside its communities and of all its links."""
    inside = g.edges.join(membership.select(F.col("rank").alias("u"), "community"), "u").join(membership.select(F.col("rank").alias("v"), "community"), ["v", "community"])
    own = inside.select("community", F.explode(F.array("u", "v")).alias("rank")).groupBy("community", "rank").agg(F.count(F.lit(1)).alias("own"))
    rows = membership.join(own, ["community", "rank"], "left").join(g.degrees(), "rank")
    noisy_in = F.coalesce("own", F.lit(0)) + f.laplace(prf.uniform("dmi", "rank", "community"), 2 / (share * eps))
    noise = f.laplace(prf.uniform("dmd", "rank", F.lit(0)), 2 / ((1 - share) * eps))
    total = g.degrees().agg((F.sum(F.col("d") + noise) / 2.0).alias("edges"))
    sums = rows.groupBy("community").agg(F.count(F.lit(1)).alias("n_c"), (F.sum(noisy_in) / 2.0).alias("l_c"), F.sum(F.col("d") + noise).alias("k_c"))
    return sums.crossJoin(F.broadcast(total)).select("community", "n_c", "l_c", "k_c", f.modularity(F.col("l_c"), F.col("k_c"), F.col("edges")).alias("q_c"))


def _group_degrees(g: LdpGraph, groups: DataFrame, k: int, eps: float, prf: Prf, tag: str) -> DataFrame:
    """rank and ``features``: noisy counts of its neighbours in each group."""
    arcs = collector.mirror(g.edges).join(groups.toDF("b", "group"), "b").groupBy(F.col("a").alias("rank"), "group").agg(F.count(F.lit(1)).alias("c"))
    grid = g.nodes.select("rank", F.explode(F.sequence(F.lit(0), F.lit(k - 1))).alias("group"))
    rows = grid.join(arcs, ["rank", "group"], "left")
    noisy = F.coalesce("c", F.lit(0)) + f.laplace(prf.uniform(tag, "rank", "group"), 2 / eps)
    return rows.groupBy("rank").agg(F.array_sort(F.collect_list(F.struct("group", noisy.alias("c")))).alias("s")).select("rank", F.transform("s", lambda x: x["c"]).alias("features"))


def synthetic_graph(g: LdpGraph, eps: float, groups: int = 16, rounds: int = 2, prf: Prf = Prf(), transitivity: float | None = None) -> LdpGraph:
    """A graph made from noisy degree vectors: random groups first, then groups of similar vectors.

    Each pair of groups gets as many links as its noisy counts add up to; inside
    a group, nodes of similar degree first form blocks that are linked with
    probability cc^(1/3).
    """
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    part = g.nodes.select("rank", F.floor(prf.uniform("group", "rank", F.lit(0)) * groups).cast("int").alias("group"))
    for turn in range(rounds):
        vectors = cut(_group_degrees(g, part, groups, eps / rounds, prf, f"syn{turn}"))
        if turn < rounds - 1:
            data = vectors.withColumn("v", array_to_vector("features"))
            part = cut(KMeans(k=groups, seed=prf.seed, maxIter=10, featuresCol="v", predictionCol="group").fit(data).transform(data).select("rank", "group"))
    cc = transitivity if transitivity is not None else clustering.average(clustering.exact(g)).first()["average"] or 0.0
    inside = max(min(float(cc), 1.0), 0.0) ** (1 / 3)
    return LdpGraph(g.nodes, cut(_generate(vectors.join(part, "rank"), g.n(), inside, prf)))


#: Nodes that one task links, about: larger groups are dealt by salts, whose counts are matched each for itself.
SALT_NODES = 1 << 16


def _generate(vectors: DataFrame, n: int, inside: float, prf: Prf) -> DataFrame:
    """u < v: links for each pair of groups, as many as the counts of both sides say on average."""
    salts = -(-n // SALT_NODES)
    rows = vectors.select("rank", F.col("group").alias("own"), F.posexplode("features").alias("other", "c"))
    rows = rows.select("rank", F.least("own", "other").alias("a"), F.greatest("own", "other").alias("b"), (F.col("own") <= F.col("other")).alias("left"), "c")
    rows = rows.withColumn("salt", F.pmod(F.xxhash64("rank", "a", "b"), F.lit(salts)))

    def link(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("rank")
        a, b, salt = (int(pdf[c].iloc[0]) for c in ("a", "b", "salt"))
        rng = np.random.Generator(np.random.Philox(key=prf.words("link", a, b, salt)))
        rank, c = pdf["rank"].to_numpy(np.int64), pdf["c"].to_numpy(np.float64)
        total = max(0, round(float(c.sum()) / 2))
        if a == b:
            u, v = _inner_links(rank, _shares(c, 2 * total, rng), inside, rng)
        else:
            left = pdf["left"].to_numpy()
            u, v = (np.repeat(rank[side], _shares(c[side], total, rng)) for side in (left, ~left))
            m = min(len(u), len(v))
            u, v = rng.permutation(u)[:m], rng.permutation(v)[:m]
        u, v = _untangle(u, v, a != b, rng)
        return pd.DataFrame({"u": np.minimum(u, v), "v": np.maximum(u, v)})

    return rows.groupBy("a", "b", "salt").applyInPandas(link, "u long, v long").distinct()


def _shares(weights: np.ndarray, total: int, rng: np.random.Generator) -> np.ndarray:
    """``total`` ends dealt in proportion to the weights, each within one of its share."""
    w = np.maximum(weights, 0.0)
    if not total or not w.sum():
        return np.zeros(len(w), np.int64)
    places = np.floor(np.concatenate([[0.0], np.cumsum(w) / w.sum()]) * total + rng.random())
    places[-1] = places[0] + total
    return np.diff(places).astype(np.int64)


def _inner_links(rank: np.ndarray, stubs: np.ndarray, inside: float, rng: np.random.Generator) -> tuple[np.ndarray, np.ndarray]:
    """Links inside a group: blocks of nodes with about as many ends as the block has nodes, then the ends that are left, paired at random."""
    order = np.argsort(stubs, kind="stable")
    rank, rest, at = rank[order], stubs[order].copy(), 0
    us, vs = [], []
    while at < len(rank):
        size = int(min(len(rank) - at, rest[at] + 1))
        i, j = np.triu_indices(size, 1)
        hit = rng.random(len(i)) < inside
        i, j = i[hit] + at, j[hit] + at
        rest -= np.bincount(np.concatenate([i, j]), minlength=len(rank))
        us.append(rank[i])
        vs.append(rank[j])
        at += max(size, 1)
    ends = rng.permutation(np.repeat(rank, np.maximum(rest, 0)))
    half = len(ends) // 2
    return np.concatenate([*us, ends[:half]]), np.concatenate([*vs, ends[half : 2 * half]])


def _untangle(u: np.ndarray, v: np.ndarray, apart: bool, rng: np.random.Generator, rounds: int = 30) -> tuple[np.ndarray, np.ndarray]:
    """Loops and repeated links exchange ends with random other links; the few that still are left go."""
    u, v = u.copy(), v.copy()
    for turn in range(rounds + 1):
        low, high = np.minimum(u, v), np.maximum(u, v)
        order = np.lexsort((high, low))
        again = np.zeros(len(u), bool)
        again[order[1:]] = (low[order][1:] == low[order][:-1]) & (high[order][1:] == high[order][:-1])
        bad = np.flatnonzero(again | (u == v))
        if not len(bad) or turn == rounds:
            return np.delete(u, bad), np.delete(v, bad)
        some = np.unique(np.concatenate([bad, rng.integers(0, len(u), len(bad))]))
        if not apart:
            turned = some[rng.random(len(some)) < 0.5]
            u[turned], v[turned] = v[turned], u[turned]
        v[some] = v[rng.permutation(some)]
    return u, v


def uniform_error_floor(truth: DataFrame) -> DataFrame:
    """MSE of predicting 0 for everyone, to be shown beside other errors."""
    return truth.agg(F.avg(F.col("cc") * F.col("cc")).alias("mse"))


def laplace_scale(eps: float, sensitivity: float) -> float:
    return sensitivity / eps if eps > 0 else math.inf
