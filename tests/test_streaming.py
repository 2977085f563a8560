"""Streams against their batch twins, sinks and sources."""

from __future__ import annotations

import pytest
from conftest import SMALL
from pyspark.sql import functions as F

from tablesolve import plans, sources, streaming
from tablesolve.scenario import State


@pytest.fixture
def days(spark, tmp_path):
    """Events in a file for each of four parts, with some rows twice."""
    rows = State(spark, SMALL).arrivals().select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "demand")
    for part in range(4):
        own = rows.filter(F.col("event_id") % 4 == part)
        own.union(own.filter("event_id % 100 < 4")).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    return str(tmp_path / "in"), rows


SCHEMA = "event_id long, ts timestamp, user_id long, demand long"


def test_duplicates_go_and_windows_equal_batch(spark, days, tmp_path):
    path, rows = days
    stream = streaming.tumbling(streaming.arrivals(spark, path, SCHEMA, "3650 days"))
    done = stream.writeStream.outputMode("complete").format("memory").queryName("windows").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    done.awaitTermination(120)
    got = {tuple(r) for r in spark.table("windows").select("window.start", "n", "demand").collect()}
    want = {tuple(r) for r in streaming.tumbling(rows).select("window.start", "n", "demand").collect()}
    assert got == want


def test_state_equals_deltas(spark, days, tmp_path):
    path, rows = days
    change = lambda df: df.select((F.col("user_id") % 7).alias("node_id"), F.col("demand").alias("cpu"), F.lit(1).cast("long").alias("mem"), F.lit(1).cast("long").alias("n_tasks"))
    stream = streaming.reservations(change(streaming.arrivals(spark, path, SCHEMA, "3650 days")))
    done = stream.writeStream.outputMode("update").format("memory").queryName("held").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    done.awaitTermination(120)
    last = spark.table("held").groupBy("node_id").agg(*(F.max(c).alias(c) for c in streaming.COUNTERS))
    assert sorted(map(tuple, last.collect())) == sorted(map(tuple, streaming.apply_delta(None, change(rows)).collect()))


def test_a_repeated_batch_changes_nothing(spark, days, tmp_path):
    path, rows = days
    out = str(tmp_path / "out")
    for folder in ("a", "b"):  # the second run repeats every batch
        streaming.decide(streaming.arrivals(spark, path, SCHEMA, "3650 days"), lambda df: df.select("event_id"), out, str(tmp_path / folder)).awaitTermination(120)
    assert spark.read.parquet(out).count() == rows.count()


@pytest.mark.parametrize("kind", ["parquet", "orc", "csv", "json"])
def test_round_trip(spark, tmp_path, kind):
    df = State(spark, SMALL).valid_nodes().select("node_id", "zone", "cpu_cap")
    sources.write(df, str(tmp_path / kind), kind)
    back = sources.read(spark, str(tmp_path / kind), kind, df.schema if kind in ("csv", "json") else None)
    assert sorted(map(tuple, back.select(df.columns).collect())) == sorted(map(tuple, df.collect()))


def test_text_formats_need_a_schema(spark):
    with pytest.raises(ValueError, match="needs a schema"):
        sources.read(spark, "x", "csv")


def test_bucketed_join_has_no_exchange(spark):
    s = State(spark, SMALL)
    sources.write_bucketed(s.tasks().select("task_id", "cpu"), "b_tasks", "task_id", 4)
    sources.write_bucketed(s.demand().select("task_id", "part_id"), "b_demand", "task_id", 4)
    joined = spark.table("b_tasks").hint("merge").join(spark.table("b_demand"), "task_id")
    assert joined.count() > 0
    assert "Exchange" not in plans.physical(joined)


def test_batches_overwrite_their_own_folder_only(spark, tmp_path):
    path = str(tmp_path / "decisions")
    one = spark.createDataFrame([(1, 0), (2, 1)], "task_id long, batch_id long")
    sources.overwrite_batches(one, path)
    sources.overwrite_batches(one.filter("batch_id = 1"), path)
    assert spark.read.parquet(path).count() == 2
