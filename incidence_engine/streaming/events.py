"""Memberships from an event stream: windows and sessions as hyperedges, running degrees, growing components.

The column functions work alike on a static table and on a stream; tests replay files and compare.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from incidence_engine.algorithms.components import contract_stars
from incidence_engine.scratch import discard, materialise

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, folder: str, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger).parquet(folder)


def tumbling_groups(events: DataFrame, length: str = "1 day", late: str | None = None) -> DataFrame:
    """(start, event_type, n_users_events): a window and event type is a hyperedge; its events are counted."""
    rows = events.withWatermark("ts", late) if late else events
    out = rows.groupBy(F.window("ts", length), "event_type").agg(F.count(F.lit(1)).alias("n_events"), F.sum("value").alias("total"))
    return out.select(F.col("window.start").alias("start"), "event_type", "n_events", "total")


def sliding_groups(events: DataFrame, length: str = "1 day", step: str = "6 hours", late: str | None = None) -> DataFrame:
    """(start, event_type, n_events) of overlapping windows."""
    rows = events.withWatermark("ts", late) if late else events
    out = rows.groupBy(F.window("ts", length, step), "event_type").agg(F.count(F.lit(1)).alias("n_events"))
    return out.select(F.col("window.start").alias("start"), "event_type", "n_events")


def session_groups(events: DataFrame, gap: str = "6 hours", late: str | None = None) -> DataFrame:
    """(user_id, start, end, n_events): a user's session is a hyperedge; it ends ``gap`` after its last event."""
    rows = events.withWatermark("ts", late) if late else events
    out = rows.groupBy(F.session_window("ts", gap), "user_id").agg(F.count(F.lit(1)).alias("n_events"))
    return out.select("user_id", F.col("session_window.start").alias("start"), F.col("session_window.end").alias("end"), "n_events")


def without_repeats(events: DataFrame, late: str = "1 day") -> DataFrame:
    """The first of the events with one id, where repeats come within ``late`` of it."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def running_degrees(events: DataFrame) -> DataFrame:
    """(user_id, degree): events so far; use with output mode ``update`` or ``complete``."""
    return events.groupBy("user_id").agg(F.count(F.lit(1)).alias("degree"))


def clicks_before_purchases(clicks: DataFrame, purchases: DataFrame, within: str = "1 hour", late: str | None = None) -> DataFrame:
    """(click_id, purchase_id): a user's clicks at most ``within`` before a purchase: an interval join of two streams or tables.

    ``late``: watermark of both streams, which bounds the state that the join keeps.
    """
    a = clicks.where("event_type = 'click'").select(F.col("event_id").alias("click_id"), F.col("user_id").alias("u"), F.col("ts").alias("clicked"))
    b = purchases.where("event_type = 'purchase'").select(F.col("event_id").alias("purchase_id"), F.col("user_id").alias("w"), F.col("ts").alias("bought"))
    if late:
        a, b = a.withWatermark("clicked", late), b.withWatermark("bought", late)
    near = (F.col("u") == F.col("w")) & (F.col("clicked") <= F.col("bought")) & (F.col("clicked") >= F.col("bought") - F.expr(f"INTERVAL {within}"))
    return a.join(b, near).select("click_id", "purchase_id")


def user_counters(events: DataFrame) -> DataFrame:
    """(user_id, n_events, last_event): state of each user's key, kept by a function across micro-batches and told whenever it changes."""
    from collections.abc import Iterator

    def step(key, frames: Iterator, state) -> Iterator:
        import pandas as pd

        n, last = state.get if state.exists else (0, -1)
        for frame in frames:
            n, last = n + len(frame), max(last, int(frame["event_id"].max()))
        state.update((n, last))
        yield pd.DataFrame({"user_id": [key[0]], "n_events": [n], "last_event": [last]})

    schema = "user_id long, n_events long, last_event long"
    rows = events.select("user_id", "event_id").groupBy("user_id")
    return rows.applyInPandasWithState(step, schema, "n_events long, last_event long", "update", "NoTimeout")


class GrowingComponents:
    """Components of an insert-only stream of memberships.

    A micro-batch is contracted together with the labels of the elements it touches, so that the rounds follow the batch; then one join
    rewrites the table of all labels.
    """

    def __init__(self, spark: SparkSession):
        self.labels = materialise(spark.createDataFrame([], "node long, component long"), "components")

    def absorb(self, batch: DataFrame, _epoch: int = 0) -> None:
        """``batch``: (a, b) edges; for bipartite input give the sides separate ids. Fit for ``foreachBatch``."""
        batch = materialise(batch.select("a", "b"), "batch")
        nodes = batch.select(F.col("a").alias("node")).union(batch.select("b")).distinct()
        touched = self.labels.join(nodes, "node", "left_semi").select(F.col("node").alias("a"), F.col("component").alias("b"))
        merged = contract_stars(batch.unionByName(touched)).select(F.col("node").alias("__n"), F.col("component").alias("__c"))
        merged = materialise(merged, "merged")
        # nodes of components whose root was merged into another follow their root
        moved = self.labels.join(merged, F.col("component") == F.col("__n"), "left").select("node", F.coalesce("__c", "component").alias("component"))
        fresh = merged.join(self.labels.select("node"), F.col("__n") == F.col("node"), "left_anti").select("__n", "__c")
        lone = nodes.join(moved.select("node").union(fresh.select("__n")), "node", "left_anti").select("node", "node")
        new = materialise(moved.union(fresh).union(lone), "components")
        discard(self.labels)
        self.labels = new
