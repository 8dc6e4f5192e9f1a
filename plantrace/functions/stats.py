"""Statistics of a study: assignment, paired tests, summaries."""

from __future__ import annotations

import math
from collections.abc import Sequence
from statistics import NormalDist

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

NORMAL = NormalDist()


def latin_assign(spark: SparkSession, participants: int, cases: int, tasks: int, methods: list[str]) -> DataFrame:
    """(participant, task, case_id, method): each participant gets `tasks` of the cases and
    every method equally often; methods and cases rotate, so that each meets each alike."""
    n = len(methods)
    grid = spark.range(participants * tasks).select((F.col("id") / tasks).cast("int").alias("participant"), (F.col("id") % tasks).cast("int").alias("task"))
    case = (F.col("participant") + F.col("task")) % cases
    method = (F.col("participant") + F.col("task") + (F.col("participant") / n).cast("int")) % n
    return grid.select("participant", "task", case.cast("int").alias("case_id"), F.element_at(F.array(*map(F.lit, methods)), (method + 1).cast("int")).alias("method"))


def signed_rank(pairs: DataFrame, a: str, b: str) -> DataFrame:
    """(w_plus, w_minus, n): rank sums of the positive and negative differences a - b; zeros
    go, ties share their mean rank. Ranks come from counts of equal differences, so that only
    distinct absolute values, not rows, are ordered in one place."""
    d = pairs.select((F.col(a) - F.col(b)).alias("d")).where("d <> 0")
    by = d.groupBy(F.abs("d").alias("m")).agg(F.count("*").alias("n"), F.sum(F.when(F.col("d") > 0, 1).otherwise(0)).alias("up"))
    before = F.coalesce(F.sum("n").over(Window.orderBy("m").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    ranked = by.withColumn("rank", before + (F.col("n") + 1) / 2)
    return ranked.agg(F.coalesce(F.sum(F.col("rank") * F.col("up")), F.lit(0.0)).alias("w_plus"), F.coalesce(F.sum(F.col("rank") * (F.col("n") - F.col("up"))), F.lit(0.0)).alias("w_minus"), F.coalesce(F.sum("n"), F.lit(0)).alias("n"))


def wilcoxon(x: Sequence[float], y: Sequence[float]) -> tuple[float, float]:
    """(W+, p that x tends to be greater than y), one-tailed: exact up to 25 differences, else normal with tie correction."""
    d = [a - b for a, b in zip(x, y, strict=True) if a != b]
    order = sorted(map(abs, d))
    rank = {v: (order.index(v) + 1 + len(order) - order[::-1].index(v)) / 2 for v in set(order)}
    w, n = sum(rank[abs(v)] for v in d if v > 0), len(d)
    if n == 0:
        return 0.0, 1.0
    if n <= 25:
        ways = {0: 1}  # twice the rank sum: number of sign patterns
        for v in d:
            r = round(2 * rank[abs(v)])
            ways = {s: ways.get(s, 0) + ways.get(s - r, 0) for s in {*ways, *(s + r for s in ways)}}
        return w, sum(c for s, c in ways.items() if s >= round(2 * w)) / 2**n
    ties = sum(order.count(v) ** 3 - order.count(v) for v in set(order))
    sigma = math.sqrt(n * (n + 1) * (2 * n + 1) / 24 - ties / 48)
    return w, 1 - NORMAL.cdf((w - n * (n + 1) / 4 - 0.5) / sigma)


def polynomial(x: float, *c: float) -> float:
    return sum(k * x**i for i, k in enumerate(c))


def shapiro_wilk(values: Sequence[float]) -> tuple[float, float]:
    """(W, p) of normality, by the published approximation for 4 to 5000 values."""
    x = sorted(values)
    n = len(x)
    if not 4 <= n <= 5000 or x[0] == x[-1]:
        raise ValueError("4 to 5000 values that are not all equal")
    m = [NORMAL.inv_cdf((i + 1 - 0.375) / (n + 0.25)) for i in range(n)]
    mm, u = sum(v * v for v in m), 1 / math.sqrt(n)
    last = m[-1] / math.sqrt(mm) + polynomial(u, 0, 0.221157, -0.147981, -2.071190, 4.434685, -2.706056)
    if n > 5:
        second = m[-2] / math.sqrt(mm) + polynomial(u, 0, 0.042981, -0.293762, -1.752461, 5.682633, -3.582633)
        phi = (mm - 2 * m[-1] ** 2 - 2 * m[-2] ** 2) / (1 - 2 * last**2 - 2 * second**2)
        a = [-last, -second, *[v / math.sqrt(phi) for v in m[2:-2]], second, last]
    else:
        phi = (mm - 2 * m[-1] ** 2) / (1 - 2 * last**2)
        a = [-last, *[v / math.sqrt(phi) for v in m[1:-1]], last]
    mean = sum(x) / n
    w = sum(k * v for k, v in zip(a, x, strict=True)) ** 2 / sum((v - mean) ** 2 for v in x)
    if n <= 11:
        y = -math.log(polynomial(n, -2.273, 0.459) - math.log(1 - w))
        mu, sigma = polynomial(n, 0.5440, -0.39978, 0.025054, -0.0006714), math.exp(polynomial(n, 1.3822, -0.77857, 0.062767, -0.0020322))
    else:
        y, k = math.log(1 - w), math.log(n)
        mu, sigma = polynomial(k, -1.5861, -0.31082, -0.083751, 0.0038915), math.exp(polynomial(k, -0.4803, -0.082676, 0.0030302))
    return w, 1 - NORMAL.cdf((y - mu) / sigma)


def summaries(rows: DataFrame, by: str, value: str) -> DataFrame:
    """Five numbers, mean and count of each group."""
    p = lambda q: F.percentile(value, F.lit(q))
    return rows.groupBy(by).agg(F.min(value).alias("least"), p(0.25).alias("q1"), p(0.5).alias("median"), p(0.75).alias("q3"), F.max(value).alias("most"), F.avg(value).alias("mean"), F.count("*").alias("n"))


def savings(rows: DataFrame, by: str, value: str, baseline: str) -> DataFrame:
    """The share of the baseline's mean that each group saves."""
    means = rows.groupBy(by).agg(F.avg(value).alias("mean"))
    base = means.where(F.col(by) == baseline).select(F.col("mean").alias("base"))
    return means.crossJoin(F.broadcast(base)).select(by, (1 - F.col("mean") / F.col("base")).alias("saved"))  # one row
