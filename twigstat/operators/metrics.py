"""Accuracy and cost measures."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def error(sigma: Column, estimate: Column, bound: Column) -> Column:
    """abs(sigma - estimate) over the larger of sigma and the sanity bound."""
    return F.abs(sigma - estimate) / F.greatest(sigma, bound)


def sanity_bound(workload: DataFrame, *keys: str) -> DataFrame:
    """The 10th percentile (nearest rank) of true counts, 10 at least; for each key if given."""
    return workload.groupBy(*keys).agg(F.greatest(F.lit(10.0), F.expr("percentile_disc(0.1) within group (order by sigma)").cast("double")).alias("s"))


def scored(workload: DataFrame, estimates: DataFrame) -> DataFrame:
    """Every query and method with its error; the bound is each size's own."""
    bounds = sanity_bound(workload, "workload", "size")
    joined = workload.join(estimates, "code").join(F.broadcast(bounds), ["workload", "size"])
    return joined.withColumn("err", error(F.col("sigma"), F.col("sigma_hat"), F.col("s")))


def summarise(scores: DataFrame) -> DataFrame:
    return scores.groupBy("workload", "size", "method").agg(
        F.first("s").alias("s"), F.count("*").alias("n"), F.round(F.avg("err"), 6).alias("avg_err"), *(F.round(F.percentile("err", q), 6).alias(name) for name, q in (("p50", 0.5), ("p90", 0.9), ("p99", 0.99)))
    )


def error_cdf(scores: DataFrame, grid=(0.0, 0.01, 0.05, 0.1, 0.2, 0.5, 1.0, 2.0, 5.0, 10.0)) -> DataFrame:
    """The share of queries with an error of at most x, for each method."""
    points = F.explode(F.array(*map(F.lit, grid))).alias("x")
    return scores.select("workload", "method", "err", points).groupBy("workload", "method", "x").agg(F.round(F.avg((F.col("err") <= F.col("x") + 1e-12).cast("double")), 6).alias("share"))


def zero_share(estimates: DataFrame, *keys: str) -> DataFrame:
    """The share of queries answered 0, for each method, and each key if given."""
    return estimates.groupBy(*keys, "method").agg(F.count("*").alias("n"), F.round(F.avg((F.col("sigma_hat") == 0).cast("double")), 6).alias("zero_share"))


def outliers(scores: DataFrame, above: float = 1.0) -> DataFrame:
    """How many errors exceed ``above``, and their part of the mean."""
    far = F.when(F.col("err") > above, F.col("err")).otherwise(0)
    return scores.groupBy("workload", "method").agg(F.count_if(F.col("err") > above).alias("n_above"), F.round(F.coalesce(F.sum(far) / F.nullif(F.sum("err"), F.lit(0)), F.lit(0)), 6).alias("part_of_mean"))


def timed(run: Callable[[], object]) -> tuple[object, float]:
    """What a call returns and its wall-clock seconds."""
    began = time.perf_counter()
    out = run()
    return out, time.perf_counter() - began
