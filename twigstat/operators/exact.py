"""Exact counts of twigs, and how often a twig grows by an edge."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from twigstat.functions.storage import Tables
from twigstat.functions.twig import Twig


def rooted_matches(nodes: DataFrame, twig: Twig, i: int = 0) -> DataFrame:
    """(node_id, parent_id, mult, weight, c): the matches of the branch at node i of ``twig`` that each data node roots."""
    out = nodes.where(F.col("label") == twig.labels[i]).select("node_id", "parent_id", "mult", "weight", F.lit(1).cast("long").alias("c"))
    for child in twig.children[i]:
        found = rooted_matches(nodes, twig, child)
        below = found.groupBy(F.col("parent_id").alias("node_id")).agg(F.sum(F.col("c") * F.col("mult")).alias("s"))
        out = out.join(below, "node_id").select("node_id", "parent_id", "mult", "weight", (F.col("c") * F.col("s")).alias("c"))
    return out


def count_matches(nodes: DataFrame, twig: Twig) -> DataFrame:
    """One row: (code, sigma)."""
    return rooted_matches(nodes, twig).agg(F.coalesce(F.sum(F.col("c") * F.col("weight")), F.lit(0)).cast("long").alias("sigma")).select(F.lit(twig.code).alias("code"), "sigma")


def _product(values: Column) -> Column:
    return F.aggregate(values, F.lit(1).cast("long"), lambda x, y: x * y)


def _needed(twigs: list[Twig]) -> dict[str, tuple[str, tuple[str, ...], int]]:
    """Branch code -> (root label, branches below the root, height) of every branch of the twigs."""
    out: dict[str, tuple[str, tuple[str, ...], int]] = {}
    for t in twigs:
        for i in range(len(t) - 1, -1, -1):
            inside = tuple(t.branch(c) for c in t.children[i])
            out[t.branch(i)] = (t.labels[i], inside, 1 + max((out[b][2] for b in inside), default=-1))
    return out


def count_many(nodes: DataFrame, twigs: list[Twig]) -> DataFrame:
    """(code, sigma) of every twig; sub-twigs that several twigs share are counted once.

    One join and two aggregations for each height, whatever the number of twigs. Each height's
    counts of branches below their parents are written to the shared folder, since every greater height may read
    them; the plan of a height is the same size as that of the one before.
    """
    spark = nodes.sparkSession
    branches = _needed(twigs)
    wanted = [*dict.fromkeys(t.code for t in twigs)]
    asked = spark.createDataFrame([(c,) for c in wanted], "code string")
    labels = sorted({label for label, _, _ in branches.values()})
    tables = Tables(spark, "count")
    try:
        few = nodes.where(F.col("label").isin(labels)).select("node_id", "parent_id", "mult", "weight", "label")
        few = tables.add(few, "nodes")
        below, counts = {}, None
        for height in range(1 + max(h for _, _, h in branches.values())):
            own = [(code, label, inside) for code, (label, inside, h) in branches.items() if h == height]
            found = _rooted(few, below, {code: branches[code][2] for code in branches}, own)
            # a lift to the parent, and a row without parent that holds the total
            totals = found.groupBy("code").agg(F.sum(F.col("c") * F.col("weight")).alias("s")).select(F.lit(None).cast("long").alias("node_id"), F.col("code").alias("branch"), "s")
            lifted = found.where("parent_id is not null").groupBy(F.col("parent_id").alias("node_id"), F.col("code").alias("branch")).agg(F.sum(F.col("c") * F.col("mult")).alias("s"))
            below[height] = tables.add(lifted.unionByName(totals), f"height{height}")
            part = below[height].where("node_id is null").select(F.col("branch").alias("code"), F.col("s").alias("sigma"))
            counts = part if counts is None else counts.unionByName(part)
        rows = asked.join(counts, "code", "left").select("code", F.coalesce("sigma", F.lit(0)).cast("long").alias("sigma")).collect()
    finally:
        tables.drop()
    return spark.createDataFrame(sorted(rows), "code string, sigma long")


def _rooted(nodes: DataFrame, below: dict[int, DataFrame], height_of: dict[str, int], own: list[tuple[str, str, tuple[str, ...]]]) -> DataFrame:
    """Matches of the branches ``own`` (code, label, branches below) that each node roots; ``below``: by height,
    the counts of smaller branches below each node."""
    spark = nodes.sparkSession
    if not below:
        table = spark.createDataFrame([(code, label) for code, label, _ in own], "code string, label string")
        return nodes.join(F.broadcast(table), "label").select("node_id", "parent_id", "mult", "weight", "code", F.lit(1).cast("long").alias("c"))
    table = spark.createDataFrame([(code, label, len(inside), b) for code, label, inside in own for b in inside], "code string, label string, n int, branch string")
    parts = None
    for height in sorted({height_of[b] for _, _, inside in own for b in inside}):
        part = below[height].where("node_id is not null")
        parts = part if parts is None else parts.unionByName(part)
    met = parts.join(F.broadcast(table), "branch").groupBy("node_id", "code", "label", "n").agg(F.collect_list("s").alias("s")).where(F.size("s") == F.col("n"))
    return nodes.join(met, ["node_id", "label"]).select("node_id", "parent_id", "mult", "weight", "code", _product(F.col("s")).alias("c"))


def multiplicity_profile(nodes: DataFrame, base: Twig, label: str) -> DataFrame:
    """(i, sigma): how many matches of ``base`` have exactly i edges from its root to a ``label`` child, i > 0.

    The sum of i times sigma is the count of ``base`` with that edge added.
    """
    matches = rooted_matches(nodes, base)
    edges = nodes.where(F.col("label") == label).groupBy(F.col("parent_id").alias("node_id")).agg(F.sum("mult").alias("i"))
    return matches.join(edges, "node_id").groupBy("i").agg(F.sum(F.col("c") * F.col("weight")).cast("long").alias("sigma")).select(F.col("i").cast("long").alias("i"), "sigma")


def growth_probability(nodes: DataFrame, base: Twig, label: str) -> DataFrame:
    """(i, probability): the share of ``base``'s matches that have i such edges, i > 0."""
    total = count_matches(nodes, base).select(F.col("sigma").alias("total"))
    return multiplicity_profile(nodes, base, label).crossJoin(F.broadcast(total)).select("i", F.round(F.col("sigma") / F.col("total"), 6).alias("probability"))
