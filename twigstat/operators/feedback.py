"""Upkeep of a summary from observed counts."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from twigstat.functions.storage import Tables


def merge(summary: DataFrame, more: DataFrame) -> DataFrame:
    """The summary of two disjoint forests: counts add up."""
    return summary.unionByName(more).groupBy("code", "size").agg(F.sum("sigma").cast("long").alias("sigma")).select("code", "size", "sigma")


def absorb(summary: DataFrame, observed: DataFrame, max_bytes: int | None = None, paths_only: bool = False) -> DataFrame:
    """Observed counts (code, size, sigma) replace or join the stored ones; beyond ``max_bytes`` the
    least frequent twigs of three or more nodes leave. ``paths_only`` ignores branching twigs.

    Twigs are kept by powers of two of their counts; only the power at which the budget ends is sorted.
    """
    if paths_only:
        observed = observed.where(~F.col("code").contains(","))
    both = summary.join(observed.select("code", F.col("size").alias("seen_size"), F.col("sigma").alias("seen")), "code", "full").select("code", F.coalesce("size", "seen_size").alias("size"), F.coalesce("seen", "sigma").alias("sigma"))
    if max_bytes is None:
        return both
    both = Tables(summary.sparkSession, "absorbed").add(both.withColumn("class", F.when(F.col("size") <= 2, 99).otherwise(F.floor(F.log2(F.greatest("sigma", F.lit(1))))).cast("int")), "rows")
    used, boundary = 0, -1
    for r in both.groupBy("class").agg(F.sum(F.octet_length("code") + 8).alias("bytes")).orderBy(F.desc("class")).collect():
        if used + r.bytes > max_bytes and r["class"] < 99:
            boundary = r["class"]
            break
        used += r.bytes
    order = Window.partitionBy("class").orderBy(F.desc("sigma"), "code").rowsBetween(Window.unboundedPreceding, 0)
    cut = both.where(F.col("class") == boundary).withColumn("used", F.sum(F.octet_length("code") + 8).over(order)).where(F.col("used") <= max_bytes - used)
    return both.where(F.col("class") > boundary).unionByName(cut.drop("used")).drop("class")
