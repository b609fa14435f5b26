"""Keeping counts up to date from a stream of events.

Counts are additive over disjoint trees. A (user, day) tree closes when the watermark passes the
end of its day; then its twigs are mined once and added to the summary. Events of a closed tree are
dropped, since it cannot grow; ``split_late`` keeps them apart.
"""

from __future__ import annotations

import json
from collections import Counter
from collections.abc import Callable, Iterable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from twigstat.functions.storage import shared_dir
from twigstat.operators import feedback
from twigstat.operators.mine import SUMMARY, mine_rows

EVENTS = T.StructType([T.StructField("event_id", T.LongType()), T.StructField("ts", T.TimestampNTZType()), T.StructField("user_id", T.LongType()), T.StructField("event_type", T.StringType()), T.StructField("value", T.DoubleType()), T.StructField("props", T.StringType())])
WATERMARK = "1 hour"


def events_stream(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    """Events of Parquet files in a folder, with a session-zone timestamp."""
    raw = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger).parquet(path)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def tumbling(events: DataFrame, width: str = "1 day", slide: str | None = None) -> DataFrame:
    window = F.window("ts", width, slide) if slide else F.window("ts", width)
    return events.withWatermark("ts", WATERMARK).groupBy(window, "event_type").agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "event_type", "n")


def sessions(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    return events.withWatermark("ts", WATERMARK).groupBy(F.session_window("ts", gap).alias("s"), "user_id").agg(F.count("*").alias("n")).select(F.col("s.start").alias("start"), F.col("s.end").alias("end"), "user_id", "n")


def deduplicated(events: DataFrame) -> DataFrame:
    return events.withWatermark("ts", WATERMARK).dropDuplicatesWithinWatermark(["event_id"])


def with_labels(events: DataFrame, labels: DataFrame) -> DataFrame:
    """Stream-static join with a label dictionary (event_type, label_id)."""
    return events.join(F.broadcast(labels), "event_type")


def click_then_purchase(events: DataFrame) -> DataFrame:
    """Stream-stream join: purchases within an hour after a click of the same user."""
    clicks = events.where("event_type = 'click'").select(F.col("user_id").alias("cu"), F.col("ts").alias("ct"), F.col("event_id").alias("click")).withWatermark("ct", WATERMARK)
    buys = events.where("event_type = 'purchase'").select(F.col("user_id").alias("bu"), F.col("ts").alias("bt"), F.col("event_id").alias("purchase")).withWatermark("bt", WATERMARK)
    return clicks.join(buys, F.expr("cu = bu and bt > ct and bt <= ct + interval 1 hour")).select("click", "purchase")


def _day_trees(trees: Iterable[tuple[tuple[tuple[str, int], ...], int]]) -> list[tuple[int, int | None, str, int, int]]:
    """Day trees, each day > event type > k0 to k4, from the copies of each event type and k class (parted by a tab) and the
    number of trees that are alike."""
    rows: list[tuple[int, int | None, str, int, int]] = []
    for kinds, alike in trees:
        day = len(rows)
        rows.append((day, None, "day", 1, alike))
        for kind, n in kinds:
            name, k = kind.rsplit("\t", 1)
            rows += [(len(rows), day, name, n, n * alike), (len(rows) + 1, len(rows), f"k{k}", 1, n * alike)]
    return rows


#: Groups into which the users of a day are dealt; part of the state's key, so it must not change between runs of a stream.
USER_GROUPS = 256
#: Different day trees that are mined at once.
TREES = 1000


def closed_day_twigs(events: DataFrame, m: int) -> DataFrame:
    """(code, size, sigma) of all closed (user, day) trees, kept as state until their day is over.

    A call of Python costs far more than a tree of a few rows, so one call keeps and mines the trees of a group of
    users: sigma is summed over the trees of a group and a day, which close together.
    """

    def update(key: tuple, parts: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            closed = [*Counter(tuple(sorted(kinds.items())) for _, kinds in json.loads(state.get[0])).items()]
            state.remove()
            found: dict[tuple[str, int], int] = {}
            for lo in range(0, len(closed), TREES):
                for code, n in mine_rows(_day_trees(closed[lo : lo + TREES]), m)[0].items():
                    found[code] = found.get(code, 0) + n
            yield pd.DataFrame([(c, s, n) for (c, s), n in found.items()], columns=["code", "size", "sigma"])
            return
        end = int((pd.Timestamp(key[1]) + pd.Timedelta(days=1)).timestamp() * 1000)
        if end <= state.getCurrentWatermarkMs():  # late rows of closed trees
            return
        trees: dict[str | None, dict[str, int]] = dict(json.loads(state.get[0])) if state.exists else {}
        for part in parts:
            for user, kind in zip(part["user"].to_list(), part["kind"].to_list(), strict=True):
                kinds = trees.setdefault(user, {})
                if kind is not None:
                    kinds[kind] = kinds.get(kind, 0) + 1
        state.update((json.dumps([*trees.items()]),))
        state.setTimeoutTimestamp(end)

    k = F.floor(F.get_json_object("props", "$.k").cast("int") / 20).cast("int").cast("string")
    # ids as text: a null among them would make floats of the others
    rows = events.withWatermark("ts", WATERMARK).select(F.pmod(F.xxhash64("user_id"), F.lit(USER_GROUPS)).alias("users"), F.to_date("ts").alias("day"), "ts", F.col("user_id").cast("string").alias("user"), F.concat("event_type", F.lit("\t"), k).alias("kind"))
    return rows.where("day is not null").groupBy("users", "day").applyInPandasWithState(update, SUMMARY, "trees string", "append", "EventTimeTimeout")


def merge_into(folder: str) -> Callable[[DataFrame, int], None]:
    """A foreachBatch sink that keeps each batch's counts in a folder of its own: a batch that is run
    again replaces its counts, so none is added twice. ``merged`` adds them up."""

    def sink(batch: DataFrame, number: int) -> None:
        batch.groupBy("code", "size").agg(F.sum("sigma").cast("long").alias("sigma")).write.mode("overwrite").parquet(f"{folder}/batch={number}")

    return sink


def merged(spark: SparkSession, folder: str) -> DataFrame:
    found = spark.read.schema("code string, size int, sigma long").parquet(folder)
    return feedback.merge(found.select("code", "size", "sigma").limit(0), found.select("code", "size", "sigma"))


def split_late(folder: str) -> Callable[[DataFrame, int], None]:
    """A foreachBatch sink that parts each batch (with ``ts``) into ``fresh`` and ``late`` rows below ``folder``.

    Late are rows older than the greatest time of all earlier batches less the watermark: those that
    the engine would drop, since their trees are closed. A batch that is run again replaces its rows.
    """

    def sink(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        batch.agg(F.max("ts").alias("top"), F.count("*").alias("n")).write.mode("overwrite").parquet(f"{folder}/marks/batch={number}")
        marks = spark.read.schema("top timestamp, n long, batch long").parquet(f"{folder}/marks")
        top = marks.where(F.col("batch") < number).agg(F.max("top").alias("top"))
        dated = batch.crossJoin(F.broadcast(top)).withColumn("is_late", F.coalesce(F.col("ts") < F.expr(f"top - interval {WATERMARK}"), F.lit(False))).drop("top")
        for name, late in (("fresh", False), ("late", True)):
            dated.where(F.col("is_late") == late).drop("is_late").write.mode("overwrite").parquet(f"{folder}/{name}/batch={number}")

    return sink


def run_to_end(stream: DataFrame, sink: Callable[[DataFrame, int], None], folder: str, mode: str = "append") -> None:
    """Run a stream over the files there are now; its checkpoint lies below ``folder``."""
    query = stream.writeStream.foreachBatch(sink).outputMode(mode).option("checkpointLocation", f"{folder}/checkpoint").trigger(availableNow=True).start()
    query.awaitTermination()


def batch_rows(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """All rows that a stream yields over the files there are now, as a table in the shared folder: each batch of an
    append stream, the last one of a complete stream."""
    spark = stream.sparkSession
    folder = f"{shared_dir(spark)}/{name}"
    schema = stream.schema

    def sink(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{folder}/rows/batch={number if mode == 'append' else 0}")

    run_to_end(stream, sink, folder, mode)
    return spark.read.schema(schema).parquet(f"{folder}/rows").select(schema.names)
