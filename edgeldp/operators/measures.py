"""Accuracy and cost measures."""

from __future__ import annotations

import math
import time
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def mse(truth: DataFrame, estimate: DataFrame, key: str, value: str = "cc") -> DataFrame:
    both = truth.select(key, F.col(value).alias("a")).join(estimate.select(key, F.col(value).alias("b")), key)
    return both.agg(F.avg((F.col("a") - F.col("b")) * (F.col("a") - F.col("b"))).alias("mse"))


def relative_error(truth: Column, estimate: Column) -> Column:
    """|q - q~| / |q|; null where q is 0."""
    return F.when(truth != 0, F.abs(truth - estimate) / F.abs(truth))


def contingency(a: DataFrame, b: DataFrame) -> DataFrame:
    """x, y, n: nodes in community x of one and y of the other partition."""
    return a.select("rank", F.col("community").alias("x")).join(b.select("rank", F.col("community").alias("y")), "rank").groupBy("x", "y").agg(F.count(F.lit(1)).alias("n"))


def ari(a: DataFrame, b: DataFrame) -> DataFrame:
    """Adjusted Rand index, one row."""
    cells = contingency(a, b)
    two = lambda c: F.col(c) * (F.col(c) - 1) / 2.0
    both = cells.agg(F.coalesce(F.sum(two("n")), F.lit(0.0)).alias("s"), F.sum("n").alias("all"))
    side = lambda c: cells.groupBy(c).agg(F.sum("n").alias("m")).agg(F.coalesce(F.sum(two("m")), F.lit(0.0)).alias(f"s{c}"))
    row = both.crossJoin(side("x")).crossJoin(side("y"))
    expected = F.col("sx") * F.col("sy") / (F.col("all") * (F.col("all") - 1) / 2.0)
    most = (F.col("sx") + F.col("sy")) / 2.0
    return row.select(F.when(most == expected, 1.0).otherwise((F.col("s") - expected) / (most - expected)).alias("ari"))


#: Below this ln k! comes from a table, beyond from its series.
EXACT_FACTORIALS = 32


def log_factorial(k: Column) -> Column:
    """ln k! to the accuracy of doubles."""
    x = k.cast("double")
    small = F.element_at(F.array(*[F.lit(math.lgamma(i + 1.0)) for i in range(EXACT_FACTORIALS)]), (k + 1).cast("int"))
    series = 1 / (12 * x) - 1 / (360 * x * x * x) + 1 / (1260 * F.pow(x, F.lit(5.0))) - 1 / (1680 * F.pow(x, F.lit(7.0)))
    return F.when(k < EXACT_FACTORIALS, small).otherwise((x + 0.5) * F.ln(x) - x + F.lit(0.5 * math.log(2 * math.pi)) + series)


def log_factorials(spark, n: int) -> DataFrame:
    """k and ln k! for 0..n, by prefix sums within and over blocks of 1024."""
    k = spark.range(0, n + 1).select(F.col("id").alias("k"), F.floor(F.col("id") / 1024).alias("b"), F.when(F.col("id") > 1, F.ln(F.col("id").cast("double"))).otherwise(0.0).alias("x"))
    inner = F.sum("x").over(Window.partitionBy("b").orderBy("k"))
    blocks = k.groupBy("b").agg(F.sum("x").alias("t")).withColumn("g", F.floor(F.col("b") / 65536))
    before = F.coalesce(F.sum("t").over(Window.partitionBy("g").orderBy("b").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0))
    return k.withColumn("inner", inner).join(blocks.select("b", before.alias("first")), "b").select("k", (F.col("inner") + F.col("first")).alias("lf"))


#: Tasks that share the overlaps of all pairs of sizes.
GRID_TASKS = 64


def ami(a: DataFrame, b: DataFrame, average: str = "max") -> DataFrame:
    """Adjusted mutual information (natural logarithms), one row.

    The expectation needs each pair of different community sizes once, with the
    number of community pairs that have them, and the overlaps they allow.
    """
    cells = contingency(a, b)
    n = cells.agg(F.sum("n")).first()[0] or 0
    rows, cols = cells.groupBy("x").agg(F.sum("n").alias("p")), cells.groupBy("y").agg(F.sum("n").alias("q"))
    entropy = lambda df, c: df.agg((-F.sum(F.col(c) / n * F.ln(F.col(c) / n))).alias(f"h{c}"))
    mutual = cells.join(rows, "x").join(cols, "y").agg(F.sum(F.col("n") / n * F.ln(F.col("n") * n / (F.col("p") * F.col("q")))).alias("mi"))
    sizes = rows.groupBy("p").agg(F.count(F.lit(1)).alias("cp")).crossJoin(cols.groupBy("q").agg(F.count(F.lit(1)).alias("cq")))
    low, high = F.greatest(F.lit(1).cast("long"), F.col("p") + F.col("q") - n), F.least("p", "q")
    grid = sizes.select("p", "q", (F.col("cp") * F.col("cq")).alias("times"), low.alias("low"), high.alias("high")).where("low <= high").repartition(GRID_TASKS, "p", "q")
    grid = grid.select("p", "q", "times", F.explode(F.sequence("low", "high")).alias("o"))
    lf = lambda expr: log_factorial(F.expr(expr))
    weight = F.exp(lf("p") + lf("q") + lf(f"{n} - p") + lf(f"{n} - q") - lf(f"{n}L") - lf("o") - lf("p - o") - lf("q - o") - lf(f"{n} - p - q + o"))
    expected = grid.agg(F.sum(F.col("times") * F.col("o") / n * F.ln(F.col("o") * n / (F.col("p") * F.col("q"))) * weight).alias("emi"))
    row = mutual.crossJoin(entropy(rows, "p")).crossJoin(entropy(cols, "q")).crossJoin(expected)
    top = F.greatest("hp", "hq") if average == "max" else (F.col("hp") + F.col("hq")) / 2.0
    gap = top - F.col("emi")
    return row.select(F.when(F.abs(gap) < 1e-12, 1.0).otherwise((F.col("mi") - F.col("emi")) / gap).alias("ami"))


def uplink_kb(n: Column, method: str, degree_bytes: int = 2, groups: int = 16) -> Column:
    """Report of one user in units of 1000 bytes: half a row of bits, with or without a degree; or two rounds of group degrees and noisy memberships."""
    half = F.floor(n / 2) / 8.0
    if method == "bits_only":
        return half / 1000.0
    if method == "framework":
        return (half + degree_bytes) / 1000.0
    return n * (2 + math.ceil(math.log2(groups))) / 8.0 / 1000.0


def timed(make: Callable[[], DataFrame]) -> float:
    """Seconds that it takes to make all rows, none of which are kept."""
    begin = time.perf_counter()
    make().write.format("noop").mode("overwrite").save()
    return time.perf_counter() - begin


def bias(runs: DataFrame, truth: str, estimate: str, *keys: str) -> DataFrame:
    """Mean error, variance and standard error of it over seeds."""
    e = F.col(estimate) - F.col(truth)
    return runs.groupBy(*keys).agg(F.avg(e).alias("bias"), F.var_pop(estimate).alias("variance"), (F.stddev_samp(e) / F.sqrt(F.count(F.lit(1)))).alias("stderr"))


def tail_bound(second_moment: float, beta: float) -> float:
    """Error that is passed with probability at most beta, up to a constant."""
    return math.sqrt(second_moment) * math.log(1 / beta)


def cc_bound(d: float, eps: float, beta: float) -> float:
    return math.sqrt(math.log(1 / beta)) / (d * eps)


def mod_bound(n: float, eps: float, beta: float) -> float:
    return math.sqrt(math.log(1 / beta)) / (n * n * eps)
