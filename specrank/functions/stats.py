"""Significance of paired differences."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .text import stable_hash


def t_tail(t: float, df: int) -> float:
    """Two-sided tail of Student's t by the continued fraction of the incomplete beta function."""
    if df <= 0 or math.isnan(t):
        return float("nan")
    x = df / (df + t * t)
    a, b = df / 2, 0.5
    if x >= 1:
        return 1.0
    if x <= 0:
        return 0.0
    flip = x > (a + 1) / (a + b + 2)
    if flip:
        a, b, x = b, a, 1 - x
    front = math.exp(math.lgamma(a + b) - math.lgamma(a) - math.lgamma(b) + a * math.log(x) + b * math.log(1 - x)) / a
    c, d, f = 1.0, 0.0, 1.0
    for i in range(400):
        m = i // 2
        if i == 0:
            term = 1.0
        elif i % 2 == 0:
            term = m * (b - m) * x / ((a + 2 * m - 1) * (a + 2 * m))
        else:
            term = -(a + m) * (a + b + m) * x / ((a + 2 * m) * (a + 2 * m + 1))
        d = 1 / (1 + term * d or 1e-300)
        c = 1 + term / c or 1e-300
        f *= c * d
        if abs(1 - c * d) < 1e-14:
            break
    p = front * (f - 1)
    return 1 - p if flip else p


def paired_differences(a: DataFrame, b: DataFrame, keys: list[str], value: str) -> DataFrame:
    return a.select(*keys, F.col(value).alias("x")).join(b.select(*keys, F.col(value).alias("y")), keys).withColumn("diff", F.col("x") - F.col("y"))


def paired_t(a: DataFrame, b: DataFrame, keys: list[str], value: str, by: list[str]) -> DataFrame:
    """by, n, mean_diff, t: the statistic is null where all differences are equal."""
    d = paired_differences(a, b, keys, value)
    sd = F.stddev_samp("diff")
    return d.groupBy(*by).agg(F.count("*").alias("n"), F.avg("diff").alias("mean_diff"), F.when(sd > 1e-12, F.avg("diff") / (sd / F.sqrt(F.count("*")))).alias("t"))


def sign_flip(a: DataFrame, b: DataFrame, keys: list[str], value: str, rounds: int = 1000) -> DataFrame:
    """n, mean_diff, p: share of `rounds` random sign patterns (from a hash) with a mean at least as large in absolute value."""
    d = paired_differences(a, b, keys, value)
    seen = d.agg(F.count("*").alias("n"), F.avg("diff").alias("mean_diff"))
    flips = d.crossJoin(F.broadcast(d.sparkSession.range(rounds).withColumnRenamed("id", "round")))
    sign = F.when(stable_hash(F.concat_ws("|", *keys, "round")) % 2 == 0, 1).otherwise(-1)
    means = flips.groupBy("round").agg(F.avg(F.col("diff") * sign).alias("m"))
    return means.crossJoin(F.broadcast(seen)).groupBy("n", "mean_diff").agg(F.avg((F.abs("m") >= F.abs("mean_diff") - 1e-15).cast("double")).alias("p"))
