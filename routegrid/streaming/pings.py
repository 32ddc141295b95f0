"""Pings of moving devices and road closures over event time. The same functions serve batch and streaming DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def timed(events: DataFrame) -> DataFrame:
    """Streams need an event time with a zone for their watermarks; times without one are taken in the session's."""
    return events.withColumn("ts", F.col("ts").cast("timestamp")) if events.isStreaming else events


def pings(events: DataFrame, n_nodes: int) -> DataFrame:
    """event_id, user_id, ts, node_id of each event."""
    return timed(events).select("event_id", "user_id", "ts", ((7919 * F.col("user_id") + F.col("event_id")) % n_nodes).alias("node_id"))


def closures(events: DataFrame, n_nodes: int) -> DataFrame:
    """road_id, closed_at, open_at: each error closes a road for half an hour."""
    road = 4 * (F.col("event_id") % n_nodes)
    return timed(events).where("event_type = 'error'").select(F.col("event_id").alias("closure_id"), road.alias("road_id"), F.col("ts").alias("closed_at"), (F.col("ts") + F.expr("interval 30 minutes")).alias("open_at"))


def counts(moves: DataFrame, size: str = "1 hour", slide: str | None = None, late: str = "10 minutes", per_nodes: int = 100) -> DataFrame:
    """area, start, n: pings per window and block of nodes."""
    window = F.window("ts", size, slide) if slide else F.window("ts", size)
    out = moves.withWatermark("ts", late).groupBy(window.alias("w"), F.expr(f"node_id div {per_nodes}").alias("area")).agg(F.count("*").alias("n"))
    return out.select("area", F.col("w.start").alias("start"), "n")


def sessions(moves: DataFrame, gap: str = "30 minutes", late: str = "10 minutes") -> DataFrame:
    """user_id, start, n: runs of pings of a user without a longer gap."""
    out = moves.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n"))
    return out.select("user_id", F.col("w.start").alias("start"), "n")


def at_closures(moves: DataFrame, closed: DataFrame, late: str = "10 minutes") -> DataFrame:
    """Pings at the start node of a road while it is closed: event_id, closure_id."""
    m, c = moves.withWatermark("ts", late), closed.withWatermark("closed_at", late)
    on = (F.col("node_id") == F.expr("road_id div 4")) & (F.col("ts") >= F.col("closed_at")) & (F.col("ts") < F.col("closed_at") + F.expr("interval 30 minutes"))
    return m.join(c, on).select("event_id", "closure_id")


def last_closure(moves: DataFrame, closed: DataFrame) -> DataFrame:
    """As-of join in batch: event_id and the latest closure_id at or before it (null if none) of any road at its node."""
    from pyspark.sql import Window

    rows = moves.select("node_id", "ts", "event_id", F.lit(None).cast("long").alias("closure_id"), F.lit(1).alias("kind")).unionByName(
        closed.select(F.expr("road_id div 4").alias("node_id"), F.col("closed_at").alias("ts"), F.lit(None).cast("long").alias("event_id"), "closure_id", F.lit(0).alias("kind"))
    )
    order = Window.partitionBy("node_id").orderBy("ts", "kind", "closure_id").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return rows.withColumn("closure_id", F.last("closure_id", ignorenulls=True).over(order)).where("kind = 1").select("event_id", "closure_id")
