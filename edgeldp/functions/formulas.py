"""Closed forms as Columns: response, noise, calibration, variance, losses.

Arguments are Columns or numbers; everything stays inside generated code.
"""

from __future__ import annotations

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

Num = Column | float | int


def col(x: Num) -> Column:
    return x if isinstance(x, Column) else F.lit(float(x))


def keep(eps: Num) -> Column:
    """Probability that a bit is reported as it is."""
    e = F.exp(col(eps))
    return e / (F.lit(1.0) + e)


def flip(eps: Num) -> Column:
    return F.lit(1.0) / (F.lit(1.0) + F.exp(col(eps)))


def response(bit: Column, u: Column, eps: Num) -> Column:
    return F.when(u < flip(eps), F.lit(1) - bit).otherwise(bit).cast("int")


def unary_response(bit: Column, u: Column, eps: Num) -> Column:
    """Unary encoding: a one stays with probability 1/2, a zero turns with the flip probability."""
    return F.when(F.when(bit == 1, u < 0.5).otherwise(u < flip(eps)), F.lit(1)).otherwise(F.lit(0)).cast("int")


def laplace(u: Column, scale: Num) -> Column:
    """Laplace noise by the inverse distribution function."""
    c = u - 0.5 + 2.0**-53
    return -col(scale) * F.signum(c) * F.ln(F.lit(1.0) - F.lit(2.0) * F.abs(c))


def two_sided_geometric(u: Column, v: Column, scale: Num) -> Column:
    """Integer noise: the difference of two geometric variables with ratio exp(-1/scale)."""
    rate = -F.lit(1.0) / col(scale)
    one = lambda x: F.floor(F.ln(F.lit(1.0) - x) / rate)
    return one(u) - one(v)


def debias(ones: Num, pairs: Num, eps: Num) -> Column:
    """Unbiased count of ones among ``pairs`` responses."""
    return (col(ones) - flip(eps) * col(pairs)) / (F.lit(2.0) * keep(eps) - 1.0)


def unary_debias(ones: Num, pairs: Num, eps: Num) -> Column:
    return (col(ones) - flip(eps) * col(pairs)) / (F.lit(0.5) - flip(eps))


def degree_from_bits(ones: Num, n: Num, eps: Num, include_self: bool = False) -> Column:
    return debias(ones, col(n) if include_self else col(n) - 1.0, eps)


def bit_variance(n: Num, d: Num, eps: Num, kind: str = "printed") -> Column:
    """Variance of the degree from bits: with the population term, or for fixed bits only."""
    k = keep(eps)
    noise = col(n) * k * flip(eps) / F.pow(F.lit(2.0) * k - 1.0, F.lit(2.0))
    if kind == "conditional":
        return noise
    if kind != "printed":
        raise ValueError(f"no such variance: {kind}")
    return noise + col(d) * (F.lit(1.0) - col(d) / col(n))


def refine(d_bits: Column, d_noisy: Column, n: Num, eps1: Num, eps2: Num, kind: str = "printed") -> Column:
    """Most likely degree given a Gaussian and a Laplace observation: the noisy one, clamped about that from bits."""
    known = F.least(F.greatest(d_noisy, F.lit(0.0)), col(n) - 1.0)
    half = bit_variance(n, known, eps1, kind) * col(eps2) / 2.0
    return F.least(F.greatest(d_noisy, d_bits - half), d_bits + half)


def edge_posterior(density: Num, eps: Num) -> Column:
    """Probability that an observed edge is one."""
    hit = col(density) * keep(eps)
    return hit / (hit + (F.lit(1.0) - col(density)) * flip(eps))


def observed_density(density: Num, eps: Num) -> Column:
    return col(density) * keep(eps) + (F.lit(1.0) - col(density)) * flip(eps)


def triangle_cases(t: Num, d: Num, n: Num, eps: Num, density: Num) -> tuple[Column, Column, Column]:
    """Expected observed triangles at a node: both, one, or none of the others are true neighbours.

    ``density`` is that of the observed graph.
    """
    p, q, t, d, n, g = keep(eps), flip(eps), col(t), col(d), col(n), col(density)
    both = t * p * p * p + (d * (d - 1.0) / 2.0 - t) * p * p * q
    one = d * (n - d - 1.0) * p * q * g
    none = (n - d - 1.0) * (n - d - 2.0) / 2.0 * q * q * g
    return both, one, none


def triangles_mean_field(t_obs: Num, d: Num, n: Num, eps: Num, density: Num) -> Column:
    """The true count at which the three cases add up to the observed one."""
    p = keep(eps)
    known = triangle_cases(0.0, d, n, eps, density)
    return (col(t_obs) - known[0] - known[1] - known[2]) / (p * p * (F.lit(2.0) * p - 1.0))


def triangles_moment(t_obs: Num, deg: Num, wedge: Num, edges: Num, n: Num, eps: Num) -> Column:
    """Unbiased whatever the local density: each bit of a triangle is debiased by itself.

    ``deg``: observed degree; ``wedge``: sum of (observed degree - 1) over observed neighbours; ``edges``: observed edges.
    """
    q, t, d, w, e, n = flip(eps), col(t_obs), col(deg), col(wedge), col(edges), col(n)
    two = d * (d - 1.0) / 2.0 + w
    one = (n - 2.0) * d + e - d
    all_ = (n - 1.0) * (n - 2.0) / 2.0
    return (t - q * two + q * q * one - q * q * q * all_) / F.pow(F.lit(2.0) * keep(eps) - 1.0, F.lit(3.0))


def clustering_ratio(t: Column, d: Column, floor: float = 2.0, clip: bool = True) -> Column:
    """2t/(d(d-1)) with degrees below ``floor`` raised to it, and clipped to [0, 1] if wanted."""
    low = F.greatest(d, F.lit(float(floor)))
    out = F.lit(2.0) * t / (low * (low - 1.0))
    return F.least(F.greatest(out, F.lit(0.0)), F.lit(1.0)) if clip else out


def edge_count_variance(pairs: Num, density: Num, eps: Num) -> Column:
    """Variance of a calibrated edge count with the population term."""
    return col(pairs) * (F.lit(1.0) / (F.lit(16.0) * F.pow(keep(eps) - 0.5, F.lit(2.0))) - F.pow(col(density) - 0.5, F.lit(2.0)))


def clustering_loss(alpha: Num, eps: Num, d: Num) -> Column:
    """What the budget share for bits makes of the second moment of a clustering coefficient, up to constants."""
    x, e, d = F.exp(col(alpha) * col(eps)), col(eps), col(d)
    bits = (x + 2.0) / (F.pow(x, F.lit(3.0)) * F.pow(x - 1.0, F.lit(2.0)))
    deg = F.lit(8.0) * (F.lit(10.0) * d * d - F.lit(10.0) * d + 3.0) / (d * d * (d - 1.0) * (d - 1.0) * F.pow((F.lit(1.0) - col(alpha)) * e, F.lit(2.0)))
    return bits * (F.lit(1.0) + deg)


def clustering_second_moment(alpha: Num, eps: Num, d: Num, n: Num) -> Column:
    d_, n_ = col(d), col(n)
    rest = (n_ - d_ - 1.0) * (n_ - d_ - 2.0)
    return F.lit(4.0) * rest * rest / (F.lit(2.0) * (n_ - 1.0) * (n_ - 2.0) * d_ * d_ * (d_ - 1.0) * (d_ - 1.0)) * clustering_loss(alpha, eps, d)


def modularity_loss(alpha: Num, eps: Num, n: Num, edges: Num, noise_growth: str = "printed") -> Column:
    """The same for modularity; the noise of the total degree grows with n squared as printed, or with n."""
    n_, edges_ = col(n), col(edges)
    s = F.pow((F.lit(1.0) - col(alpha)) * col(eps), F.lit(2.0))
    grown = n_ * n_ if noise_growth == "printed" else n_
    inverse = (s * edges_ * edges_ + F.lit(6.0) * grown) / (s * F.pow(edges_, F.lit(4.0)))
    density = F.lit(2.0) * edges_ / (n_ * (n_ - 1.0))
    return inverse * edge_count_variance(1.0, density, col(alpha) * col(eps))


def modularity_second_moment(alpha: Num, eps: Num, n: Num, edges: Num, n_c: Num) -> Column:
    """All terms as printed, for one community; a diagnostic only, since the last ones don't depend on alpha in the end."""
    a, n_, m, c = (F.lit(1.0) - col(alpha)) * col(eps), col(n), col(edges), col(n_c)
    share = c * c / (n_ * n_) * m
    variance = edge_count_variance(c * (c - 1.0) / 2.0, F.lit(2.0) * m / (n_ * (n_ - 1.0)), col(alpha) * col(eps))
    first = F.lit(1.0) / (m * m) + F.lit(6.0) * n_ * n_ / (a**2 * m**4)
    second = c * c * (F.lit(1.0) / n_**4 + F.lit(32.0) / (n_**2 * a**2 * m**2) + F.lit(264.0) / (a**4 * m**4) + F.lit(480.0) * n_**2 / (a**6 * m**6))
    cross = c * c * (F.lit(1.0) / (n_**2 * m) + F.lit(14.0) / (a**2 * m**3) + F.lit(24.0) * n_**2 / (a**4 * m**5))
    return (share * share + variance) * first + second - F.lit(2.0) * share * cross


def modularity(l_c: Column, k_c: Column, edges: Column) -> Column:
    return l_c / edges - F.pow(k_c / (F.lit(2.0) * edges), F.lit(2.0))


#: SQL functions by name, arguments and body.
SQL_FUNCTIONS = {
    "ldp_keep": ("eps DOUBLE", "exp(eps) / (1 + exp(eps))"),
    "ldp_flip": ("eps DOUBLE", "1 / (1 + exp(eps))"),
    "ldp_debias": ("ones DOUBLE, pairs DOUBLE, eps DOUBLE", "(ones - pairs / (1 + exp(eps))) / (2 * exp(eps) / (1 + exp(eps)) - 1)"),
    "ldp_degree_variance": ("n DOUBLE, d DOUBLE, eps DOUBLE", "n * exp(eps) / pow(1 + exp(eps), 2) / pow(2 * exp(eps) / (1 + exp(eps)) - 1, 2) + d * (1 - d / n)"),
    "ldp_refine": ("d_bits DOUBLE, d_noisy DOUBLE, half DOUBLE", "least(greatest(d_noisy, d_bits - half), d_bits + half)"),
    "ldp_laplace": ("u DOUBLE, scale DOUBLE", "-scale * signum(u - 0.5) * ln(1 - 2 * abs(u - 0.5))"),
    "ldp_posterior": ("density DOUBLE, eps DOUBLE", "density * exp(eps) / (density * exp(eps) + 1 - density)"),
}


def register(spark: SparkSession) -> None:
    """Temporary SQL functions, so that plain SQL over reports can calibrate."""
    for name, (args, body) in SQL_FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS DOUBLE RETURN {body}")
