"""Structured Streaming around the methods: windows of distinct users, deduplication, joins, postings as state, queries from a buffer, and appended points.

Each stream has a batch twin over the same rows, which the tests take as truth.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupStateTimeout

from ..plans import cover, sampling
from ..plans.index import Indexed
from ..sources import store


def timed_events(events: DataFrame, lateness: str | None = "1 hour") -> DataFrame:
    """Events with an instant ``at`` and, on streams, a watermark on it."""
    rows = events.withColumn("at", F.col("ts").cast("timestamp"))
    return rows.withWatermark("at", lateness) if lateness else rows


def windowed_users(events: DataFrame, length: str = "1 day", slide: str | None = None) -> DataFrame:
    """Approximate distinct users and exact events of tumbling or sliding windows."""
    w = F.window("at", length, slide) if slide else F.window("at", length)
    return events.groupBy(w).agg(F.approx_count_distinct("user_id", 0.01).alias("users"), F.count("*").alias("n")).select(F.col("window.start").alias("start"), "users", "n")


def sessions(events: DataFrame, gap: str = "6 hours") -> DataFrame:
    s = events.groupBy("user_id", F.session_window("at", gap)).agg(F.count("*").alias("n"))
    return s.select("user_id", F.col("session_window.start").alias("start"), "n")


def deduplicated(events: DataFrame) -> DataFrame:
    """Each event id once within the watermark."""
    return events.dropDuplicatesWithinWatermark(["event_id"])


def with_attributes(events: DataFrame, attrs: DataFrame) -> DataFrame:
    """Stream-static join with trajectory attributes."""
    return events.join(attrs, events.user_id == attrs.traj_id).select("event_id", "user_id", "n_points", "mean_speed")


def view_to_purchase(views: DataFrame, purchases: DataFrame, within: str = "1 hour") -> DataFrame:
    """Purchases with the same user's views in the interval before; both sides carry watermarks, so state is bounded."""
    v = views.filter("event_type = 'view'").select(F.col("user_id").alias("v_user"), F.col("event_id").alias("view_id"), F.col("at").alias("v_at"))
    p = purchases.filter("event_type = 'purchase'").select("user_id", F.col("event_id").alias("purchase_id"), F.col("at").alias("p_at"))
    return p.join(v, F.expr(f"user_id = v_user and v_at <= p_at and v_at >= p_at - interval {within}")).select("user_id", "view_id", "purchase_id")


def new_postings(points: DataFrame) -> DataFrame:
    """(traj_id, leaf_no) pairs as they first occur; state is a trajectory's leaf set."""

    def step(key, frames, state):
        seen = set(state.get[0]) if state.exists else set()
        fresh: set[int] = set()
        for f in frames:
            fresh |= set(f["leaf_no"].tolist()) - seen
        if fresh:
            state.update((sorted(seen | fresh),))
            yield pd.DataFrame({"traj_id": [key[0]] * len(fresh), "leaf_no": sorted(fresh)})

    return points.select("traj_id", "leaf_no").groupBy("traj_id").applyInPandasWithState(step, "traj_id long, leaf_no long", "leaves array<bigint>", "append", GroupStateTimeout.NoTimeout)


def answer_stream(query_rows: DataFrame, indexed: Indexed, attr_maps: DataFrame, ratio: int, seed: int, sink):
    """Queries that arrive together are answered together: one shared stratified estimate for each micro-batch.  ``sink(df, batch_id)`` takes the answers."""

    def one(batch: DataFrame, batch_id: int) -> None:
        if batch.isEmpty():
            return
        c = cover.covered(indexed.catalog, batch)
        b = cover.sizes(c).withColumn("budget", sampling.per_mille(F.col("n"), ratio))
        sink(sampling.estimate_shared(indexed, batch, c, attr_maps, b, seed), batch_id)

    return query_rows.writeStream.foreachBatch(one)


def append_points(points: DataFrame, assign, path: str):
    """New points get leaf numbers by ``assign(batch)`` (the batch with ``leaf_no``) and are added to the store."""
    return points.writeStream.foreachBatch(lambda batch, _: store.append(assign(batch), path))
