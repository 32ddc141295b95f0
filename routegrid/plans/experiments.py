"""The experiments' times: every step on every obstacle set, trip set and criterion, with the estimate on and off; and runs one after
another against runs side by side. Times are wall seconds; searches are timed inside the workers, so they hold no job overhead."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.grid import build_index
from ..sources.shared import written
from .measures import timed
from .planner import Prepared

HEURISTICS = ("straight", "zero")


def step_times(world, sets: tuple[str, ...]) -> DataFrame:
    """obstacles, trip_set, criterion, heuristic, trips, explored (mean), index_seconds, graph_seconds, blocking_seconds, path_ms (mean of a
    trip), ratio_to_first (path_ms over that of the first obstacle set), index_share (of index, blocking and all path time)."""
    graph = timed("graph", lambda: Prepared(world.nodes, world.roads))
    ready = graph["result"]
    trips = written(world.trip_sets().select("set", "trip_id", "s", "t"), "timed-trips")
    each, out = trips.select("trip_id", "s", "t").distinct(), None
    ready.search(each, criterion=None).agg(F.count("*")).collect()  # workers started, code compiled
    for name in sets:
        index = timed("index", lambda: build_index(world.sides(name), keep=True))  # noqa: B023
        free = timed("blocking", lambda: ready.without(index["result"]))  # noqa: B023
        for heuristic in HEURISTICS:
            found = free["result"].search(each, criterion=None, heuristic=heuristic).select("trip_id", "criterion", "explored", "seconds")
            found = found.select(F.lit(name).alias("obstacles"), F.lit(heuristic).alias("heuristic"), *found.columns, *(F.lit(x["seconds"]).alias(f"{x['label']}_seconds") for x in (index, graph, free)))
            found = written(found, "timed-paths")
            out = found if out is None else out.unionByName(found)
    rows = out.join(trips.select(F.col("set").alias("trip_set"), "trip_id"), "trip_id")
    keys = ["obstacles", "trip_set", "criterion", "heuristic"]
    mean = rows.groupBy(*keys, "index_seconds", "graph_seconds", "blocking_seconds").agg(F.count("*").alias("trips"), F.round(F.avg("explored"), 1).alias("explored"), F.round(1000 * F.avg("seconds"), 3).alias("path_ms"), F.sum("seconds").alias("all_paths"))
    first = mean.where(F.col("obstacles") == sets[0]).select(*keys[1:], F.col("path_ms").alias("first_ms"))
    joined = mean.join(first, keys[1:])
    share = F.col("index_seconds") / (F.col("index_seconds") + F.col("blocking_seconds") + F.col("all_paths"))
    return written(joined.select(*keys, "trips", "explored", *(F.round(c, 3).alias(c) for c in ("index_seconds", "graph_seconds", "blocking_seconds")), "path_ms", F.round(F.col("path_ms") / F.col("first_ms"), 3).alias("ratio_to_first"), F.round(share, 3).alias("index_share")), "step-times")


def serial_and_parallel(world, trips: DataFrame) -> DataFrame:
    """way, tasks, trips, total cost, wall seconds of the same searches in one task and in as many as there are cores."""
    ready, spark = world.prepared, world.spark
    chosen, rows = written(trips, "serial-trips"), []
    cores = spark.sparkContext.defaultParallelism
    ready.search(chosen).agg(F.count("*")).collect()
    for way, tasks in (("serial", 1), ("parallel", cores)):
        run = timed(way, lambda: ready.search(chosen, tasks=tasks).agg(F.count("*"), F.sum("cost")).first())  # noqa: B023
        rows.append((way, tasks, run["result"][0], run["result"][1], run["seconds"]))
    return spark.createDataFrame(rows, "way string, tasks int, trips long, total long, seconds double")
