"""Query workloads: twigs that occur, and the same with a label replaced so that they don't."""

from __future__ import annotations

import hashlib
from bisect import bisect_right
from itertools import accumulate

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from twigstat.functions.twig import TwinSiblings, parse
from twigstat.operators import exact

PER_SIZE = 300
SCHEMA = "workload string, query_id string, code string, size int, kind string, sigma long"


def positive(summary: DataFrame, name: str, sizes: range, per_size: int = PER_SIZE) -> DataFrame:
    """All occurring twigs of the given sizes; of many, those with the lowest MD5 digest of their code."""
    order = Window.partitionBy("size").orderBy(F.md5(F.col("code").cast("binary")))
    chosen = summary.where(F.col("size").between(sizes.start, sizes.stop - 1)).withColumn("at", F.row_number().over(order)).where(F.col("at") <= per_size)
    return chosen.select(F.lit(name).alias("workload"), F.concat_ws("-", F.lit(name), "size", "at").alias("query_id"), "code", "size", F.lit("pos").alias("kind"), "sigma")


def uniform(text: str) -> float:
    """A number in [0, 1) from an MD5 digest."""
    return int(hashlib.md5(text.encode()).hexdigest()[:13], 16) / 16**13


def mutated(code: str, labels: list[tuple[str, int]], n_replace: int = 1, seed: str = "") -> str | None:
    """The twig with labels redrawn by frequency (``labels``: label and count, sorted); None if siblings clash or nothing changes."""
    ends = [*accumulate(n for _, n in labels)]
    twig = parse(code)
    for j in range(n_replace):
        spot = int(uniform(f"{seed}node {j} {code}") * len(twig))
        drawn = labels[bisect_right(ends, uniform(f"{seed}label {j} {code}") * ends[-1])][0]
        try:
            twig = twig.relabel(spot, drawn)
        except TwinSiblings:
            return None
    return twig.code if twig.code != parse(code).code else None


def negative(nodes: DataFrame, queries: DataFrame, name: str, n_replace: int = 1, summary: DataFrame | None = None) -> DataFrame:
    """Mutations of ``queries`` that occur nowhere: they are counted in ``nodes``, or looked up in a ``summary``
    that has every occurring twig of their sizes and every label. (Queries are a bounded sample.)"""
    spark = nodes.sparkSession
    if summary is not None:
        labels = sorted((parse(r.code).labels[0], r.sigma) for r in summary.where("size = 1").collect())
    else:
        labels = sorted((r.label, r.n) for r in nodes.groupBy("label").agg(F.sum("weight").alias("n")).collect())
    drawn = {mutated(r.code, labels, n_replace) for r in queries.select("code").collect()} - {None}
    if summary is not None:
        asked = spark.createDataFrame([(c,) for c in sorted(drawn)], "code string")
        none = [r.code for r in asked.join(summary.select("code"), "code", "left_anti").collect()]
    else:
        counted = exact.count_many(nodes, [parse(c) for c in sorted(drawn)]) if drawn else spark.createDataFrame([], "code string, sigma long")
        none = [r.code for r in counted.where("sigma = 0").collect()]
    return spark.createDataFrame([(name, f"{name}-neg-{i}", c, len(parse(c)), "neg", 0) for i, c in enumerate(sorted(none))], SCHEMA)
