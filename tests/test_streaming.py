"""Streams run over all that is there against the same rows as a batch."""

import datetime as dt

import pytest
from pyspark.sql import functions as F

from equipart.model import Centers
from equipart.streaming import monitor

AT = dt.datetime(2024, 1, 1)


@pytest.fixture()
def events(spark, tmp_path):
    """Two files, written in order, the second with a late row and a repeated one."""
    rows = lambda spec: [(i, AT + dt.timedelta(hours=h), u, kind, float(v), "{}") for i, h, u, kind, v in spec]
    first = [(1, 0, 1, "click", 10), (2, 1, 1, "purchase", 20), (3, 5, 2, "click", 900), (4, 30, 2, "click", 30), (5, 100, 3, "purchase", 800)]
    second = [(5, 100, 3, "purchase", 800), (6, 2, 1, "click", 5), (7, 101, 3, "click", 700)]
    for n, spec in enumerate((first, second)):
        spark.createDataFrame(rows(spec), monitor.EVENTS).coalesce(1).write.mode("append").parquet(str(tmp_path / "e"))
    return str(tmp_path / "e"), spark.createDataFrame(rows(first + second), monitor.EVENTS), tmp_path


def stream(spark, events):
    return monitor.read_events(spark, events[0], 1)


def test_windows_equal_batch(spark, events):
    c = Centers.at([0, 1000], [0, 0])
    on = lambda d: monitor.placed(d.withColumn("x", F.col("value").cast("long")).withColumn("y", F.lit(0).cast("long")), c)
    for slide in (None, "12 hours"):
        got = monitor.run_to_table(monitor.window_counts(on(stream(spark, events)), slide=slide), f"w{slide and 2 or 1}", str(events[2] / f"c{slide}"), "complete").collect()
        assert sorted(map(tuple, got)) == sorted(map(tuple, monitor.window_counts(on(events[1]), slide=slide).collect()))


def test_late_rows_are_left_out_of_appended_windows(spark, events):
    q = monitor.window_counts(stream(spark, events).withColumn("center_id", F.lit(0)), "1 hour", watermark="1 hour")
    got = monitor.run_to_table(q, "late", str(events[2] / "late")).collect()
    batch = monitor.window_counts(events[1].withColumn("center_id", F.lit(0)), "1 hour").collect()
    assert sum(r.n for r in got) < sum(r.n for r in batch)


def test_repeats_and_sessions_and_pairs(spark, events):
    once = monitor.run_to_table(monitor.deduplicated(stream(spark, events), "10 days"), "once", str(events[2] / "once")).collect()
    assert sorted(r.event_id for r in once) == [1, 2, 3, 4, 5, 6, 7]
    s = monitor.run_to_table(monitor.sessions(stream(spark, events), watermark="10 days"), "sess", str(events[2] / "sess"), "complete").collect()
    assert sorted((r.user_id, r.n) for r in s) == sorted((r.user_id, r.n) for r in monitor.sessions(events[1]).collect())
    kinds = lambda k: stream(spark, events).where(f"event_type = '{k}'")
    p = monitor.run_to_table(monitor.paired(kinds("click"), kinds("purchase"), watermark="10 days"), "pairs", str(events[2] / "pairs")).collect()
    assert {(r.left_id, r.right_id) for r in p} == {(1, 2)}


def test_running_state_and_alarm(spark, events):
    counted = stream(spark, events).withColumn("center_id", (F.col("user_id") % 2).cast("int"))
    got = monitor.run_to_table(monitor.running_population(counted), "running", str(events[2] / "running"), "update").groupBy("center_id").agg(F.max("n").alias("n")).collect()
    assert {r.center_id: r.n for r in got} == {0: 2, 1: 6}
    seen = []
    counts = stream(spark, events).groupBy((F.col("user_id") % 2).alias("center_id")).agg(F.count(F.lit(1)).alias("n"))
    q = monitor.watch(counts, 0.5, lambda b: seen.append(b.count()), str(events[2] / "watch"))
    q.awaitTermination()
    assert seen


def test_plan_in_force(spark, events):
    plans = spark.createDataFrame([(1, AT + dt.timedelta(hours=1)), (2, AT + dt.timedelta(hours=50))], "plan_id long, since timestamp")
    got = {r.event_id: r.plan_id for r in monitor.plan_in_force(events[1], plans).collect()}
    assert got == {1: None, 2: 1, 3: 1, 4: 1, 5: 2, 6: 1, 7: 2}
