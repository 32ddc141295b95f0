"""Trip sets of the experiments: the shortest, the longest and those nearest the median, by distance without obstacles."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def trip_sets(costs: DataFrame, size: int = 20) -> DataFrame:
    """set, trip_id, s, t, cost, rank. costs: trip_id, s, t, cost (null where unreachable; those are dropped)."""
    found = costs.where("cost is not null").select("trip_id", "s", "t", "cost")
    middle = found.agg(F.expr("cast(2 * median(cost) as bigint)").alias("middle2"))
    keyed = found.crossJoin(F.broadcast(middle)).withColumn("sets", F.array(F.struct(F.lit("close").alias("set"), F.col("cost").alias("key")), F.struct(F.lit("median").alias("set"), F.abs(2 * F.col("cost") - F.col("middle2")).alias("key")), F.struct(F.lit("far").alias("set"), (-F.col("cost")).alias("key"))))
    rows = keyed.select("trip_id", "s", "t", "cost", F.explode("sets").alias("k")).select("k.set", "k.key", "trip_id", "s", "t", "cost")
    rank = F.row_number().over(Window.partitionBy("set").orderBy("key", "trip_id"))
    return rows.withColumn("rank", rank).where(F.col("rank") <= size).select("set", "trip_id", "s", "t", "cost", "rank")
