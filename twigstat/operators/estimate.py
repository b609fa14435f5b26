"""Estimates of many twigs from a summary.

``estimates`` sends a small summary to the tasks and estimates there, with any method;
``peel_relational`` and ``cover_relational`` do the same with joins only, for summaries that
must stay distributed.
"""

from __future__ import annotations

from collections.abc import Iterator, Mapping

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from twigstat.functions.decompose import VOTES, Estimator, cover_pieces
from twigstat.functions.twig import from_xpath, parse
from twigstat.operators import summary as store

METHODS = ("peel", "peel_vote", "cover")


def combine(left: Column, right: Column, common: Column) -> Column:
    """The count of a union of two twigs from theirs and their common part's; 0 if that is 0."""
    return F.when(common == 0, F.lit(0.0)).otherwise(left.cast("double") * right / common)


def direct(codes: DataFrame, summary: DataFrame) -> DataFrame:
    return store.lookup(codes, summary)


def estimates(queries: DataFrame, summary: DataFrame | Mapping[str, float], k: int, methods=METHODS, fresh: bool = False, **options) -> DataFrame:
    """(code, method, sigma_hat, n_lookup, n_vote) for every distinct code of ``queries`` and method.

    Sub-twigs that queries of a task share are estimated once, unless each query starts ``fresh`` so
    that its lookups and votes are its own.
    """
    counts = dict(summary) if isinstance(summary, Mapping) else store.as_dict(summary)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = Estimator(counts, k, **options)
        for batch in batches:
            codes = batch.column(0).to_pylist()
            for method in methods:
                got = [(Estimator(counts, k, **options) if fresh else own).run(code, method) for code in codes]
                yield pa.RecordBatch.from_pydict({
                    "code": batch.column(0), "method": pa.array([method] * len(codes)), "sigma_hat": pa.array([g[0] for g in got], pa.float64()),
                    "n_lookup": pa.array([g[1] for g in got], pa.int64()), "n_vote": pa.array([g[2] for g in got], pa.int64()),
                })

    return queries.select("code").distinct().mapInArrow(run, "code string, method string, sigma_hat double, n_lookup long, n_vote long")


def intervals(queries: DataFrame, summary: DataFrame, k: int, vote: str = "mean") -> DataFrame:
    """(code, lo, hi): how far the votes at the top lie apart. No coverage is claimed."""
    counts = store.as_dict(summary)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = Estimator(counts, k)
        for batch in batches:
            got = [own.spread(parse(c), vote) for c in batch.column(0).to_pylist()]
            yield pa.RecordBatch.from_pydict({"code": batch.column(0), "lo": pa.array([float(g[0]) for g in got]), "hi": pa.array([float(g[1]) for g in got])})

    return queries.select("code").distinct().mapInArrow(run, "code string, lo double, hi double")


STEPS = "code string, size int, pair int, left string, right string, common string"


def steps(codes: DataFrame, vote: bool) -> DataFrame:
    """One peeling of every code: each pair's three smaller twigs."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        plain = Estimator({}, 1)
        for batch in batches:
            rows = []
            for code in batch.column(0).to_pylist():
                twig = parse(code)
                for i, (a, b) in enumerate(plain.pairs(twig) if vote else [plain._chosen(twig)]):
                    rows.append((code, len(twig), i, twig.without(a).code, twig.without(b).code, twig.without(a, b).code))
            columns = [*zip(*rows, strict=True)] or [[]] * 6
            types = (pa.string(), pa.int32(), pa.int32(), pa.string(), pa.string(), pa.string())
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types, strict=True)], names=["code", "size", "pair", "left", "right", "common"])

    return codes.select("code").mapInArrow(run, STEPS)


def peel_relational(queries: DataFrame, summary: DataFrame, k: int, vote: bool = False) -> DataFrame:
    """(code, sigma_hat) by joins: twigs are peeled size by size, shared sub-twigs once, then folded up again.

    Two joins for each size above k; the rows are sub-twigs of the queries, never data nodes.
    """
    sized = queries.select("code", "size").distinct().persist()
    top = sized.agg(F.max("size")).first()[0] or 0
    open_, made = sized, {}
    for size in range(top, k, -1):
        made[size] = steps(open_.where(F.col("size") == size), vote).persist()
        parts = made[size].select(F.explode(F.array("left", "right")).alias("code")).select("code", F.lit(size - 1).alias("size")).unionByName(made[size].select(F.col("common").alias("code"), F.lit(size - 2).alias("size")))
        open_ = open_.unionByName(parts).distinct()
    base = store.lookup(open_.where(F.col("size") <= k).select("code").distinct(), summary).select("code", F.col("sigma").cast("double").alias("value"))
    for size in range(k + 1, top + 1):
        named = lambda name, base=base: base.select(F.col("code").alias(name), F.col("value").alias(f"{name}_value"))
        joined = made[size].join(named("left"), "left").join(named("right"), "right").join(named("common"), "common")
        value = combine(F.col("left_value"), F.col("right_value"), F.col("common_value"))
        base = base.unionByName(joined.groupBy("code").agg(F.avg(value).alias("value")))
    return sized.join(base, "code").select("code", F.col("value").alias("sigma_hat"))


def cover_relational(queries: DataFrame, summary: DataFrame, k: int, fill: str = "ancestor") -> DataFrame:
    """(code, sigma_hat) by one lookup join of all pieces and overlaps and one product."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for code in batch.column(0).to_pylist():
                twig = parse(code)
                for piece, overlap in cover_pieces(twig, k, fill):
                    rows.append((code, twig.part(piece).code, 1))
                    if overlap:
                        rows.append((code, twig.part(overlap).code, -1))
            columns = [*zip(*rows, strict=True)] or [[]] * 3
            yield pa.RecordBatch.from_arrays([pa.array(columns[0], pa.string()), pa.array(columns[1], pa.string()), pa.array(columns[2], pa.int32())], names=["query", "code", "sign"])

    pieces = queries.select("code").distinct().mapInArrow(run, "query string, code string, sign int")
    found = store.lookup(pieces, summary)
    value = F.when(F.min("sigma") == 0, F.lit(0.0)).otherwise(F.exp(F.sum(F.col("sign") * F.log(F.greatest("sigma", F.lit(1))))))
    return found.groupBy("query").agg(value.alias("sigma_hat")).select(F.col("query").alias("code"), "sigma_hat")


def approx_count(summary: DataFrame, text: str, k: int, vote: str | None = "mean") -> DataFrame:
    """One row (code, sigma_hat) that answers COUNT of a twig given as ``a[b]/c`` or as a code."""
    twig = from_xpath(text) if "/" in text or "[" in text else parse(text)
    value = Estimator(store.as_dict(summary), k).peel(twig, vote)
    return summary.sparkSession.range(1).select(F.lit(twig.code).alias("code"), F.lit(value).alias("sigma_hat"))


__all__ = ["METHODS", "VOTES", "approx_count", "combine", "cover_relational", "direct", "estimates", "intervals", "peel_relational", "steps"]
