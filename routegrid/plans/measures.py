"""Measures of the experiments: explored nodes free of tie order, grouped reports, wall time."""

from __future__ import annotations

import time
from uuid import uuid4

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.heuristics import estimate


def explored(trips: DataFrame, labels: DataFrame, nodes: DataFrame, speeds: DataFrame, criterion: str, heuristic: str) -> DataFrame:
    """trip_id, explored_strict (nodes with g + h below the answer, which every run settles), explored_ties (not above it)."""
    place = nodes.select("node_id", "x", "y")
    goal = trips.join(labels.toDF("s", "t", "cost"), ["s", "t"]).join(place.toDF("t", "tx", "ty"), "t").crossJoin(F.broadcast(speeds))
    met = goal.join(labels.toDF("s", "node_id", "g"), "s").join(place, "node_id")
    f = F.col("g") + estimate(criterion, heuristic, F.col("x"), F.col("y"), F.col("tx"), F.col("ty"), F.col("vmax"), F.col("vavg"))
    return met.groupBy("trip_id").agg(F.sum((f < F.col("cost")).cast("long")).alias("explored_strict"), F.sum((f <= F.col("cost")).cast("long")).alias("explored_ties"))


def report(results: DataFrame, kind: str = "grouping_sets") -> DataFrame:
    """obstacles, trip_set, criterion, trips, reachable, total: per group and coarser groups (null where summed over)."""
    keys, sums = ["obstacles", "trip_set", "criterion"], "count(*) AS trips, count(cost) AS reachable, sum(cost) AS total"
    name = f"routegrid_results_{uuid4().hex}"
    results.createOrReplaceTempView(name)
    by = {"grouping_sets": "GROUPING SETS ((obstacles, trip_set, criterion), (obstacles, trip_set), (obstacles))", "rollup": "ROLLUP (obstacles, trip_set, criterion)", "cube": "CUBE (obstacles, trip_set, criterion)"}[kind]
    out = results.sparkSession.sql(f"SELECT {', '.join(keys)}, {sums} FROM {name} GROUP BY {by}")
    results.sparkSession.catalog.dropTempView(name)
    return out


def timed(label: str, action) -> dict:
    """Wall seconds of an action, with its result."""
    begun = time.perf_counter()
    out = action()
    return {"label": label, "seconds": time.perf_counter() - begun, "result": out}
