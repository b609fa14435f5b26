"""Twig functions for SQL and expressions: scalar and table functions, and a sum of count maps."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from twigstat.functions.decompose import cover_pieces
from twigstat.functions.twig import parse


def _codes(texts: pa.Array) -> pa.Array:
    return pa.array([None if t is None else parse(t).code for t in texts.to_pylist()], pa.string())


def _sizes(texts: pa.Array) -> pa.Array:
    return pa.array([None if t is None else len(parse(t)) for t in texts.to_pylist()], pa.int64())


class SubTwigs:
    """(code) of every connected part of k nodes of a twig."""

    def eval(self, text: str, k: int) -> Iterator[tuple[str]]:
        twig = parse(text)
        for nodes in twig.subtwigs(k):
            yield (twig.part(nodes).code,)


class Pieces:
    """(place, piece, overlap) of the pieces of k nodes that cover a twig, in order; the first has an empty overlap."""

    def eval(self, text: str, k: int) -> Iterator[tuple[int, str, str]]:
        twig = parse(text)
        for place, (piece, overlap) in enumerate(cover_pieces(twig, k)):
            yield place, twig.part(piece).code, twig.part(overlap).code if overlap else ""


def register(spark: SparkSession) -> None:
    """``twig_code``, ``twig_size``, ``twig_subtwigs`` and ``twig_pieces`` for SQL; a text that is no twig raises, a null stays null."""
    spark.udf.register("twig_code", F.arrow_udf(_codes, "string"))
    spark.udf.register("twig_size", F.arrow_udf(_sizes, "bigint"))
    spark.udtf.register("twig_subtwigs", F.udtf(SubTwigs, returnType="code string"))
    spark.udtf.register("twig_pieces", F.udtf(Pieces, returnType="place int, piece string, overlap string"))


def pattern_sum(maps: DataFrame, key: str, column: str) -> DataFrame:
    """(key, code, n): the sum of count maps (``column``: map of code and count) for each key. Maps are added up in
    each task first, so what is shuffled is one row for each task, key and code."""

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: dict[tuple[int, str], int] = {}
        for batch in batches:
            for k, counts in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                for code, n in counts or ():
                    total[k, code] = total.get((k, code), 0) + n
        yield pa.RecordBatch.from_arrays([pa.array([k for k, _ in total], pa.int64()), pa.array([c for _, c in total], pa.string()), pa.array(total.values(), pa.int64())], names=["key", "code", "n"])

    added = maps.select(F.col(key).cast("long").alias("key"), column).mapInArrow(add, "key long, code string, n long")
    return added.groupBy("key", "code").agg(F.sum("n").alias("n"))
