"""Directed arcs of a road map with length (mm) and time (ms)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.geometry import polyline_length


def build_arcs(roads: DataFrame) -> DataFrame:
    """src, dst, road_id, len, time: one arc for a one-way road, two for any other."""
    weighted = roads.select("road_id", "a", "b", "oneway", "speed", polyline_length(F.col("pts")).alias("len"))
    there = F.when(F.col("oneway") >= 0, F.struct(F.col("a").alias("src"), F.col("b").alias("dst")))
    back = F.when(F.col("oneway") <= 0, F.struct(F.col("b").alias("src"), F.col("a").alias("dst")))
    time = F.expr("(36 * len + 10 * speed - 1) div (10 * speed)")
    return weighted.select("road_id", "len", time.alias("time"), F.explode(F.array_compact(F.array(there, back))).alias("d")).select("d.src", "d.dst", "road_id", "len", "time")


def adjacency(arcs: DataFrame) -> DataFrame:
    """src, nbrs: outgoing arcs in order."""
    return arcs.groupBy("src").agg(F.sort_array(F.collect_list(F.struct("dst", "road_id", "len", "time"))).alias("nbrs"))


def usable_arcs(arcs: DataFrame, blocked: DataFrame) -> DataFrame:
    return arcs.join(blocked, "road_id", "left_anti").select("src", "dst", "road_id", "len", "time")


def soften(arcs: DataFrame, crossings: DataFrame, fixed: int = 0, percent: int = 0) -> DataFrame:
    """Arcs whose costs grow by `percent` and by `fixed` per crossing where their road crosses obstacles."""
    n = F.coalesce("crossings", F.lit(0))
    grown = lambda c: (F.when(n > 0, F.expr(f"({c} * (100 + {percent}) + 99) div 100")).otherwise(F.col(c)) + fixed * n).alias(c)
    return arcs.join(crossings, "road_id", "left").select("src", "dst", "road_id", grown("len"), grown("time"))
