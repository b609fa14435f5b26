"""Path models: order-m estimates of paths, and a path table with a bucket for rare paths."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twigstat.functions.twig import parse
from twigstat.operators.estimate import estimates

REST = "*"


def path_estimate(paths: DataFrame, summary: DataFrame, m: int) -> DataFrame:
    """(code, sigma_hat) of path twigs by the order-m formula."""
    return estimates(paths, summary, m, ("path",)).select("code", "sigma_hat")


def path_table(nodes: DataFrame, m: int, max_rows: int) -> DataFrame:
    """(path, size, sigma): the most frequent paths of at most m labels; the others of a size share a
    ``*`` row with their average count."""
    level = nodes.select("node_id", F.col("label").alias("path"), "weight", F.col("parent_id").alias("up"))
    parents = nodes.select(F.col("node_id").alias("up"), F.col("label").alias("head"), F.col("parent_id").alias("above"))
    counts = None
    for size in range(1, m + 1):
        part = level.groupBy("path").agg(F.sum("weight").cast("long").alias("sigma")).select("path", F.lit(size).cast("long").alias("size"), "sigma")
        counts = part if counts is None else counts.unionByName(part)
        level = level.join(parents, "up").select("node_id", F.concat("head", F.lit("/"), "path").alias("path"), "weight", F.col("above").alias("up"))
    kept = counts.orderBy(F.desc("sigma"), "path").limit(max_rows)
    rest = counts.join(F.broadcast(kept.select("path")), "path", "left_anti").groupBy("size").agg(F.avg("sigma").alias("sigma")).select(F.lit(REST).alias("path"), "size", "sigma")
    return kept.select("path", "size", F.col("sigma").cast("double").alias("sigma")).unionByName(rest)


def table_estimate(table: dict[tuple[str, int], float], labels: list[str], m: int) -> float:
    """The order-m formula over a path table; what it lacks counts as its size's bucket."""

    def count(part: list[str]) -> float:
        return table.get(("/".join(part), len(part)), table.get((REST, len(part)), 0.0))

    if len(labels) <= m:
        return count(labels)
    value = count(labels[:m])
    for i in range(1, len(labels) - m + 1):
        below = count(labels[i : i + m - 1]) if m > 1 else 1.0
        value = value * count(labels[i : i + m]) / below if below else 0.0
    return value


def table_estimates(paths: DataFrame, table: DataFrame, m: int) -> DataFrame:
    """(code, sigma_hat) of path twigs (code) from a path table, whose rows are bounded by its budget."""
    known = {(r.path, r["size"]): r.sigma for r in table.collect()}

    @F.arrow_udf("double")
    def guess(codes: pa.Array) -> pa.Array:
        return pa.array([table_estimate(known, list(parse(c).labels), m) for c in codes.to_pylist()], pa.float64())

    return paths.select("code", guess("code").alias("sigma_hat"))
