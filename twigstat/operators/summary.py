"""Keeping a summary and looking twigs up in it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: A summary of at most so many bytes may be sent to every task.
BROADCAST_BYTES = 256 * 1024 * 1024


def save(summary: DataFrame, path: str) -> None:
    summary.write.mode("overwrite").partitionBy("size").parquet(path)


def load(spark: SparkSession, path: str, size: int | None = None) -> DataFrame:
    found = spark.read.schema("code string, sigma long, size int").parquet(path)
    return (found if size is None else found.where(F.col("size") == size)).select("code", "size", "sigma")


def nbytes(summary: DataFrame) -> DataFrame:
    """One row: the bytes of all codes and counts."""
    return summary.agg(F.coalesce(F.sum(F.octet_length("code") + 8), F.lit(0)).cast("long").alias("bytes"))


def census(summary: DataFrame) -> DataFrame:
    """(size, n): twigs on each level."""
    return summary.groupBy("size").agg(F.count("*").alias("n")).select(F.col("size").cast("long").alias("size"), "n")


def fits(summary: DataFrame) -> bool:
    return nbytes(summary).first()[0] <= BROADCAST_BYTES


def lookup(codes: DataFrame, summary: DataFrame) -> DataFrame:
    """``codes`` (code) with sigma, 0 where the summary lacks a code: one hash probe each."""
    small = F.broadcast(summary) if fits(summary) else summary
    return codes.join(small.select("code", "sigma"), "code", "left").withColumn("sigma", F.coalesce("sigma", F.lit(0)))


def lookup_prefix(codes: DataFrame, summary: DataFrame) -> DataFrame:
    """The same through a prefix tree's edges: every code is walked character by character, step by step.

    Kept to show its price: one join for each character of the longest code.
    """
    prefixes = summary.select("code", "sigma", F.explode(F.sequence(F.lit(1), F.length("code"))).alias("n")).select(F.expr("substring(code, 1, n)").alias("prefix"), F.when(F.expr("n = length(code)"), F.col("sigma")).alias("sigma"))
    tree = prefixes.groupBy("prefix").agg(F.max("sigma").alias("sigma"))
    walked = codes.select("code", F.explode(F.sequence(F.lit(1), F.length("code"))).alias("n")).withColumn("prefix", F.expr("substring(code, 1, n)")).join(tree, "prefix", "left")
    return walked.groupBy("code").agg(F.coalesce(F.max(F.when(F.expr("n = length(code)"), F.col("sigma"))), F.lit(0)).alias("sigma"))


def as_dict(summary: DataFrame) -> dict[str, int]:
    """The summary on the driver, if it is small enough to be sent to tasks."""
    if not fits(summary):
        raise ValueError("the summary is too large to collect; use the relational estimators")
    return {r.code: r.sigma for r in summary.select("code", "sigma").collect()}
