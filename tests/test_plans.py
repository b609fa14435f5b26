"""Whole queries against their DuckDB statements, plans, and streams against batches."""

import glob
import os

import duckdb
import pytest
from pyspark.sql import functions as F

from twigstat import registry
from twigstat.functions import storage
from twigstat.operators import estimate, mine
from twigstat.sources import trees
from twigstat.streaming import upkeep


def _shown(frame):
    cell = lambda v: None if v is None or v != v else round(float(v), 6) if isinstance(v, float) else str(v)
    return sorted((tuple(cell(v) for v in row) for row in frame[sorted(frame.columns)].itertuples(index=False)), key=str)


@pytest.mark.parametrize("name", ["peel_vote_session", "cover_prose", "avg_error_session", "synopsis_estimate_prose", "prune_delta_session", "dom_summary3", "markov_reply", "exact_order_fork", "win_range_time", "rollup_region", "stream_session"])
def test_against_duckdb(spark, small, name):
    db = duckdb.connect()
    for f in glob.glob(f"{small}/*.parquet"):
        db.execute(f"CREATE VIEW {os.path.basename(f)[:-8]} AS SELECT * FROM '{f}'")
    assert _shown(registry.QUERIES[name](spark, small).toPandas()) == _shown(db.execute(registry.ORACLES[name]).df())


def test_edge_cases_read_the_events(spark, small):
    found = registry.QUERIES["edge_cases"](spark, small)
    db = duckdb.connect()
    db.execute(f"CREATE VIEW events AS SELECT * FROM '{small}/events.parquet'")
    assert "events.parquet" in " ".join(found.inputFiles()) and _shown(found.toPandas()) == _shown(db.execute(registry.ORACLES["edge_cases"]).df())


def test_commerce_scan_reads_only_its_columns(spark, small):
    plan = trees.commerce_forest(spark, small)._jdf.queryExecution().toString()
    assert "l_extendedprice" not in plan.split("== Physical Plan ==")[1]


def test_relational_mining_runs_no_python(spark, small):
    plan = mine.relational_summary(trees.commerce_forest(spark, small), 2)._jdf.queryExecution().toString()
    assert "Python" not in plan and "Arrow" not in plan


def test_lookup_is_a_broadcast(spark):
    summary = spark.createDataFrame([("a", 1, 3)], mine.SUMMARY)
    assert "BroadcastHashJoin" in estimate.direct(summary.select("code"), summary)._jdf.queryExecution().toString()


def test_stream_of_closed_days_equals_the_batch(spark, small, tmp_path):
    events = spark.read.parquet(f"{small}/events.parquet").where("user_id < 12")
    last = events.agg(F.max("ts")).first()[0]
    for i, lo in enumerate(range(0, 30, 10)):
        events.where(F.dayofmonth("ts").between(lo + 1, lo + 10)).coalesce(1).write.parquet(str(tmp_path / "in" / f"d{i}"))
    end = events.limit(1).withColumn("ts", F.lit(last) + F.expr("interval 9 days")).withColumn("user_id", F.lit(99999).cast("long"))
    end.coalesce(1).write.parquet(str(tmp_path / "in" / "d9"))
    path, out = str(tmp_path / "in" / "*"), str(tmp_path / "out")
    sink = upkeep.merge_into(out)
    query = upkeep.closed_day_twigs(upkeep.events_stream(spark, path, 100), 3).writeStream.foreachBatch(lambda b, n: (sink(b, n), sink(b, n))).option("checkpointLocation", str(tmp_path / "state")).trigger(availableNow=True).start()
    query.awaitTermination()
    got = {(r.code, r.sigma) for r in upkeep.merged(spark, out).collect()}
    days = trees.session_nodes(trees.session_rows(events))
    days = days.where("label <> 'user'").withColumn("parent_id", F.when(F.col("depth") > 1, F.col("parent_id")))
    assert got == {(r.code, r.sigma) for r in mine.relational_summary(days, 3).collect()}


def test_late_rows_and_repeats_are_dropped(spark, tmp_path):
    for i, batch in enumerate(([(1, "2024-01-01 10:00:00"), (1, "2024-01-01 10:00:00")], [(2, "2024-01-02 12:00:00")], [(4, "2024-01-02 12:30:00")], [(3, "2024-01-01 11:00:00")])):
        df = spark.createDataFrame([(e, 7, "click", 1.0, "{}", t) for e, t in batch], "event_id long, user_id long, event_type string, value double, props string, t string")
        df.select("event_id", F.col("t").cast("timestamp_ntz").alias("ts"), "user_id", "event_type", "value", "props").coalesce(1).write.parquet(str(tmp_path / f"b{i}"))
        os.utime(next((tmp_path / f"b{i}").glob("*.parquet")), (1_700_000_000 + i, 1_700_000_000 + i))
    stream = upkeep.events_stream(spark, str(tmp_path / "b*"))
    assert sorted(r.event_id for r in upkeep.batch_rows(upkeep.deduplicated(stream), "late").collect()) == [1, 2, 4]


def test_closed_days_are_mined_by_groups_of_users(spark, tmp_path):
    rows = [(u, t, f'{{"k": {10 * (u % 9)}}}') for u in range(700) for t in ("view", "a\nb")[: 1 + u % 2]]
    rows += [(None, "view", '{"k": 1}'), (None, "view", '{"k": 2}'), (-5, None, "{}"), (2**53 + 1, "view", "{}"), (2**53, "view", '{"k": 1}')]
    events = spark.createDataFrame([(i, *r) for i, r in enumerate(rows)], "event_id long, user_id long, event_type string, props string").withColumn("ts", F.expr("timestamp_ntz '2024-01-01 08:00:00'"))
    late = events.limit(3)
    last = events.limit(1).withColumn("ts", F.expr("timestamp_ntz '2024-02-01 08:00:00'"))
    for i, part in enumerate((events, last, late)):
        part.withColumn("value", F.lit(1.0)).select(*(f.name for f in upkeep.EVENTS)).coalesce(1).write.parquet(str(tmp_path / f"b{i}"))
        os.utime(next((tmp_path / f"b{i}").glob("*.parquet")), (1_700_000_000 + i, 1_700_000_000 + i))
    got = upkeep.batch_rows(upkeep.closed_day_twigs(upkeep.events_stream(spark, str(tmp_path / "b*")), 2), f"grouped-{tmp_path.name}")
    found = {r.code: (r.sigma, r.n) for r in got.groupBy("code").agg(F.sum("sigma").alias("sigma"), F.count("*").alias("n")).collect()}
    assert found["day"][0] == 704 and 0 < found["day"][1] <= upkeep.USER_GROUPS
    assert {c: s for c, (s, _) in found.items() if not c.startswith("k")} == {"day": 704, "view": 703, "a\nb": 350, "day(view)": 703, "day(a\nb)": 350} | {f"{t}(k{k})": s for t in ("view", "a\nb") for k in range(5) if (s := sum(t == r[1] and int(r[2][6:-1]) // 20 == k for r in rows if "k" in r[2]))}


def test_events_of_several_files_are_one_batch_of_the_stream(spark, small, tmp_path):
    spark.read.parquet(f"{small}/events.parquet").repartition(3).write.parquet(str(tmp_path / "events.parquet"))
    for name in ("stream_summary_merge", "stream_watermark_late"):
        one, several = (sorted(map(tuple, registry.QUERIES[name](spark, d).collect())) for d in (small, str(tmp_path)))
        assert one == several
    folder = max(glob.glob(f"{storage.shared_dir(spark).removeprefix('file:')}/slices-*"), key=os.path.getmtime)
    assert len(glob.glob(f"{folder}/*.parquet")) > 2
