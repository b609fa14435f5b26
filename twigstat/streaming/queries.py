"""Stream operators as queries over ``events``: the table is read as a stream to its end."""

from __future__ import annotations

import uuid
from functools import partial

from pyspark.sql import functions as F

from twigstat.functions import storage
from twigstat.plans.oracles import session_days
from twigstat.streaming import upkeep

CLOSED = session_days()


def _stream(spark, sf_dir):
    path = f"{sf_dir}/events.parque[t]"  # a pattern, since the table may be one file
    raw = spark.readStream.schema(upkeep.EVENTS).parquet(path)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def _rows(stream, mode="complete"):
    return upkeep.batch_rows(stream, f"s{uuid.uuid4().hex}", mode)


def _sliced(spark, sf_dir):
    """The events as a stream of two batches: all of them, then late copies of the first hundred and one event long after."""
    folder = f"{storage.shared_dir(spark)}/slices-{uuid.uuid4().hex}"
    events = spark.read.parquet(f"{sf_dir}/events.parquet").select([f.name for f in upkeep.EVENTS])
    last = events.orderBy(F.desc("ts"), F.desc("event_id")).limit(1).withColumn("ts", (F.col("ts") + F.expr("interval 10 days")).cast("timestamp_ntz")).withColumn("user_id", F.lit(-1).cast("long"))
    late = events.orderBy("ts", "event_id").limit(100).withColumn("event_id", F.col("event_id") + 10**9)
    cast = lambda part: part.select([F.col(f.name).cast(f.dataType) for f in upkeep.EVENTS])
    cast(events).write.parquet(folder)
    # a batch takes the oldest files first, as many as the events have
    files = len(spark.read.schema(upkeep.EVENTS).parquet(folder).inputFiles())
    cast(late).unionAll(cast(last)).coalesce(1).write.mode("append").parquet(folder)
    return upkeep.events_stream(spark, folder, files)


def late_rows(spark, sf_dir):
    """(event_type, n) of the rows that come too late for the watermark."""
    folder = f"{storage.shared_dir(spark)}/late-{uuid.uuid4().hex}"
    upkeep.run_to_end(_sliced(spark, sf_dir), upkeep.split_late(folder), folder)
    late = spark.read.schema("event_type string, batch long").parquet(f"{folder}/late")
    return late.groupBy("event_type").agg(F.count("*").alias("n"))


def closed_trees(spark, sf_dir, merged):
    """(code, size, sigma) of the day trees that the stream has closed, as its rows or as batches merged into a summary."""
    found = upkeep.closed_day_twigs(_sliced(spark, sf_dir), 3)
    if merged:
        folder = f"{storage.shared_dir(spark)}/merged-{uuid.uuid4().hex}"
        upkeep.run_to_end(found, upkeep.merge_into(f"{folder}/counts"), folder)
        rows = upkeep.merged(spark, f"{folder}/counts")
    else:
        rows = _rows(found, "append").groupBy("code", "size").agg(F.sum("sigma").cast("long").alias("sigma"))
    return rows.select("code", F.col("size").cast("long").alias("size"), "sigma")


def _stamped(df, *names):
    return df.select(*(F.date_format(c, "yyyy-MM-dd HH:mm:ss").alias(c) if c in names else c for c in df.columns))


def registered():
    return {
        "stream_tumbling": lambda s, d: _stamped(_rows(upkeep.tumbling(_stream(s, d))), "start"),
        "stream_sliding": lambda s, d: _stamped(_rows(upkeep.tumbling(_stream(s, d), "6 hours", "1 hour")), "start"),
        "stream_session": lambda s, d: _stamped(_rows(upkeep.sessions(_stream(s, d))), "start", "end"),
        "stream_watermark_late": late_rows,
        "stream_stateful_tree": partial(closed_trees, merged=False),
        "stream_summary_merge": partial(closed_trees, merged=True),
        "stream_dedupe": lambda s, d: _rows(upkeep.deduplicated(_stream(s, d)), "append").select("event_id"),
        "stream_static_join": lambda s, d: _rows(upkeep.with_labels(_stream(s, d), s.read.parquet(f"{d}/events.parquet").groupBy("event_type").agg(F.min("event_id").alias("label_id"))), "append").select("event_id", "label_id"),
        "stream_stream_join": lambda s, d: _rows(upkeep.click_then_purchase(_stream(s, d)), "append"),
    }


def oracles():
    shown = "strftime({0}, '%Y-%m-%d %H:%M:%S')"
    return {
        "stream_tumbling": f"SELECT {shown.format('date_trunc(chr(100) || chr(97) || chr(121), ts)')} AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2".replace("chr(100) || chr(97) || chr(121)", "'day'"),
        "stream_sliding": f"SELECT {shown.format('start')} AS start, event_type, count(*) AS n FROM (SELECT date_trunc('hour', ts) - to_hours(i) AS start, event_type FROM events, range(6) t(i)) GROUP BY 1, 2",
        "stream_session": f"""WITH gaps AS (SELECT *, CASE WHEN ts >= lag(ts) OVER w + INTERVAL 30 MINUTE THEN 1 ELSE 0 END AS cut FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
runs AS (SELECT *, sum(cut) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS run FROM gaps)
SELECT {shown.format('min(ts)')} AS start, {shown.format("max(ts) + INTERVAL 30 MINUTE")} AS "end", user_id, count(*) AS n FROM runs GROUP BY user_id, run""",
        "stream_watermark_late": "SELECT event_type, count(*) AS n FROM (SELECT * FROM events ORDER BY ts, event_id LIMIT 100) WHERE ts < (SELECT max(ts) - INTERVAL 1 HOUR FROM events) GROUP BY event_type",
        "stream_stateful_tree": CLOSED,
        "stream_summary_merge": CLOSED,
        "stream_dedupe": "SELECT DISTINCT event_id FROM events",
        "stream_static_join": "SELECT event_id, min(event_id) OVER (PARTITION BY event_type) AS label_id FROM events",
        "stream_stream_join": "SELECT c.event_id AS click, p.event_id AS purchase FROM events c JOIN events p ON c.user_id = p.user_id AND p.ts > c.ts AND p.ts <= c.ts + INTERVAL 1 HOUR WHERE c.event_type = 'click' AND p.event_type = 'purchase'",
    }
