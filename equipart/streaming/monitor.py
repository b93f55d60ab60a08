"""Population monitoring: events placed under a frozen plan, windows, late data, drift alarms and re-solving."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions.nearest import centers_literal, nearest_center
from ..model import Centers

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def read_events(spark: SparkSession, path: str, files_a_trigger: int = 10) -> DataFrame:
    """A stream of the event files under `path`, with its schema fixed."""
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_a_trigger).parquet(path)


def placed(events: DataFrame, c: Centers, x: str = "x", y: str = "y") -> DataFrame:
    """Events with the district they fall in; stateless, in generated code and higher-order functions only."""
    return events.withColumn("center_id", nearest_center(F.col(x), F.col(y), centers_literal(c)))


def window_counts(placed_events: DataFrame, length: str = "1 day", slide: str | None = None, watermark: str = "2 days") -> DataFrame:
    """Events per window (tumbling, or sliding) and district; rows later than the watermark are left out and counted by Spark's metrics."""
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    return placed_events.withWatermark("ts", watermark).groupBy(w.alias("w"), "center_id").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "center_id", "n")


def sessions(events: DataFrame, gap: str = "6 hours", watermark: str = "1 day") -> DataFrame:
    """Sessions of each user."""
    return events.withWatermark("ts", watermark).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def deduplicated(events: DataFrame, watermark: str = "1 day") -> DataFrame:
    """Each event once, within the watermark's state."""
    return events.withWatermark("ts", watermark).dropDuplicatesWithinWatermark(["event_id"])


def paired(left: DataFrame, right: DataFrame, within: str = "1 hour", watermark: str = "1 day") -> DataFrame:
    """Stream-stream interval join: a user's left event followed by a right one within the bound."""
    a = left.withWatermark("ts", watermark).select(F.col("user_id"), F.col("ts").alias("t0"), F.col("event_id").alias("left_id"))
    b = right.withWatermark("ts", watermark).select(F.col("user_id").alias("u"), F.col("ts").alias("t1"), F.col("event_id").alias("right_id"))
    return a.join(b, F.expr(f"user_id = u AND t1 >= t0 AND t1 <= t0 + interval {within}")).select("user_id", "left_id", "right_id", "t0", "t1")


def running_population(placed_events: DataFrame) -> DataFrame:
    """Running count of each district in keyed state, emitted a trigger (works where Python stateful processors need extras)."""

    def step(key: tuple, batches, state: GroupState):
        n = state.get[0] if state.exists else 0
        for pdf in batches:
            n += len(pdf)
        state.update((n,))
        yield pd.DataFrame({"center_id": [key[0]], "n": [n]})

    return placed_events.groupBy("center_id").applyInPandasWithState(step, "center_id int, n long", "n long", "update", GroupStateTimeout.NoTimeout)


class DriftProcessor(StatefulProcessor):
    """Running count of a district with an alarm when it passes a share over the ideal."""

    def __init__(self, ideal: float, tolerance: float):
        self.ideal, self.tolerance = ideal, tolerance

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.n = handle.getValueState("n", "n long")

    def handleInputRows(self, key, rows, timerValues):
        n = self.n.get()[0] if self.n.exists() else 0
        n += sum(len(r) for r in rows)
        self.n.update((n,))
        yield pd.DataFrame({"center_id": [key[0]], "n": [n], "alarm": [n > self.ideal * (1 + self.tolerance)]})

    def close(self) -> None:
        pass


def drift(placed_events: DataFrame, ideal: float, tolerance: float = 0.1) -> DataFrame:
    """center_id, n, alarm by the arbitrary-state operator (needs the RocksDB state store)."""
    return placed_events.groupBy("center_id").transformWithStateInPandas(DriftProcessor(ideal, tolerance), "center_id int, n long, alarm boolean", "Update", "None")


def watch(counts: DataFrame, tolerance: float, resolve: Callable[[DataFrame], None], checkpoint: str):
    """Start a query over a stream of (center_id, n): when the spread passes `tolerance`, `resolve` gets the batch, for
    instance to warm-start Phase One from the present centres."""

    def each(batch: DataFrame, _: int) -> None:
        s = batch.agg(F.max("n").alias("hi"), F.min("n").alias("lo")).first()
        if s.lo and s.hi / s.lo - 1 > tolerance:
            resolve(batch)

    # complete: all k districts each time, not only those that changed
    return counts.writeStream.outputMode("complete").option("checkpointLocation", checkpoint).foreachBatch(each).trigger(availableNow=True).start()


def run_to_table(stream: DataFrame, name: str, checkpoint: str, mode: str = "append") -> DataFrame:
    """Run a stream over all that is there now into a memory table and read it."""
    q = stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return stream.sparkSession.table(name)


def plan_in_force(events: DataFrame, plans: DataFrame, ts: str = "ts") -> DataFrame:
    """As-of join: each event with the latest plan at or before it (plans: plan_id, since); one sort by time a key
    range, no nested loop.  Events before the first plan get null."""
    from pyspark.sql import Window

    e = events.withColumn("__since", F.lit(None).cast("timestamp")).withColumn("__plan", F.lit(None).cast("long")).withColumn("__at", F.col(ts)).withColumn("__kind", F.lit(1))
    p = plans.select(F.col("since").alias("__at"), F.col("since").alias("__since"), F.col("plan_id").cast("long").alias("__plan"), F.lit(0).alias("__kind"))
    # day buckets bound the windows; the plan in force at a day's start comes from the plans alone (few rows)
    days = e.select(F.date_trunc("day", "__at").alias("day")).distinct()
    opening = days.join(F.broadcast(p.select("__plan", "__since")), F.col("__since") < F.col("day"), "left").groupBy("day").agg(F.max(F.struct("__since", "__plan")).alias("o"))
    opens = opening.select(F.col("day").alias("__at"), F.col("o.__since").alias("__since"), F.col("o.__plan").alias("__plan"), F.lit(-1).alias("__kind"))
    both = e.unionByName(p, allowMissingColumns=True).unionByName(opens, allowMissingColumns=True)
    w = Window.partitionBy(F.date_trunc("day", "__at")).orderBy("__at", "__kind").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return both.withColumn("plan_id", F.last("__plan", ignorenulls=True).over(w)).where("__kind = 1").drop("__since", "__plan", "__at", "__kind")
