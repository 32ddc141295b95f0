"""Routes in SQL: a recursive query for short ways, and a table function over a packed map."""

from __future__ import annotations

import math
from uuid import uuid4

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.local_search import best_first, estimator
from ..sources.shared import written


#: Ways that a pass of the recursive query is meant to make, the most roads it follows, and the steps up to which they are broadcast.
WAYS, HOPS, HELD = 100_000, 8, 1 << 20


def recursive_costs(trips: DataFrame, nodes: DataFrame, arcs: DataFrame) -> DataFrame:
    """trip_id, cost by a recursive query that unrolls ways within a bound. trips: trip_id, s, t, bound (no way above it is followed).

    Spark allows no aggregate inside the recursion, so unmerged ways would grow without measure with the roads of a trip: a pass follows
    ways over a few roads, then they are merged (the cheapest of each trip and node stays), and the next pass goes on from the nodes that
    the last road of a pass reached more cheaply than any way before. Runs jobs when called. Trips without a way within the bound have no row.
    """
    place = nodes.select("node_id", "x", "y")
    goals = trips.join(place.toDF("t", "tx", "ty"), "t").select("trip_id", "s", "t", "tx", "ty", "bound")
    # written: every round of the recursion plans them again
    goals = written(goals, "goals")
    far = lambda x, y, tx, ty: F.floor(10 * F.sqrt(((F.col(tx) - F.col(x)) * (F.col(tx) - F.col(x)) + (F.col(ty) - F.col(y)) * (F.col(ty) - F.col(y))).cast("double"))).cast("long")
    # one row for each trip and arc that a way within the bound can hold: neither the start nor the goal is too far from it
    near = goals.join(place.toDF("s", "sx", "sy"), "s").where("s <> t").select("trip_id", "sx", "sy", "tx", "ty", "bound")
    inside = place.join(F.broadcast(near), (F.abs(F.col("x") - F.col("tx")) <= F.col("bound") / 10 + 1) & (F.abs(F.col("y") - F.col("ty")) <= F.col("bound") / 10 + 1))
    inside = inside.select("trip_id", "node_id", "bound", far("sx", "sy", "x", "y").alias("come"), far("x", "y", "tx", "ty").alias("rest")).where("come + rest <= bound")
    inside = written(inside.repartition("trip_id"), "inside")
    held = arcs.select("src", "dst", "len").join(inside.select("trip_id", F.col("node_id").alias("src"), "come", "bound"), "src")
    held = held.join(inside.select("trip_id", F.col("node_id").alias("dst"), "rest"), ["trip_id", "dst"]).where("come + len + rest <= bound")
    # a few files, as every round of the recursion reads them
    steps = written(held.groupBy("trip_id", "src", "dst").agg(F.min("len").alias("len"), F.first("rest").alias("rest")).repartition("trip_id"), "steps")
    many, sources = steps.agg(F.count("*"), F.countDistinct("trip_id", "src")).first()
    branch = max(2.0, many / max(1, sources))
    labels = written(goals.select("trip_id", F.col("s").alias("node"), "t", "bound", F.lit(0).cast("long").alias("g"), F.lit(True).alias("open")), "labels")
    while True:
        live = labels.where("open and node <> t")
        n = live.count()
        if not n:
            return labels.where("node = t").select("trip_id", F.col("g").alias("cost"))
        ways = _ways(live, steps, max(1, min(HOPS, int(math.log(max(1.0, WAYS / n), branch)))), many <= HELD)
        merged = labels.withColumn("open", F.lit(False)).unionByName(ways).groupBy("trip_id", "node").agg(F.min(F.struct("g", "open", "t", "bound")).alias("m"))
        labels = written(merged.select("trip_id", "node", "m.t", "m.bound", "m.g", "m.open"), "labels")


def _ways(live: DataFrame, steps: DataFrame, hops: int, few: bool) -> DataFrame:
    """The ways from the labels over at most so many arcs, unrolled by a recursive query; open: those that have as many."""
    spark, tag = live.sparkSession, uuid4().hex
    live.createOrReplaceTempView(f"live_{tag}")
    steps.createOrReplaceTempView(f"steps_{tag}")
    out = spark.sql(f"""
        WITH RECURSIVE w(trip_id, node, t, bound, g, hops) AS (
          SELECT trip_id, node, t, bound, g, 0 FROM live_{tag}
          UNION ALL
          SELECT {'/*+ BROADCAST(a) */' if few else ''} w.trip_id, a.dst, w.t, w.bound, w.g + a.len, w.hops + 1 FROM w JOIN steps_{tag} a ON a.trip_id = w.trip_id AND a.src = w.node
          WHERE w.hops < {hops} AND w.node <> w.t AND w.g + a.len + a.rest <= w.bound
        ) SELECT trip_id, node, t, bound, g, hops = {hops} AS open FROM (SELECT * FROM w LIMIT ALL) WHERE hops > 0""")
    spark.catalog.dropTempView(f"live_{tag}")
    spark.catalog.dropTempView(f"steps_{tag}")
    return out


def register_plan_route(spark: SparkSession, prepared, name: str = "plan_route") -> None:
    """Registers `plan_route(s, t, criterion)`: one row of status, cost, explored, path for each call, lateral over any table of trips."""
    from pyspark.sql.functions import udtf

    held, speeds = prepared.graph.shared(spark.sparkContext), prepared.speeds

    class PlanRoute:
        def eval(self, s: int, t: int, criterion: str):
            graph = held()
            index = graph.lists()[3]
            a, b = index.get(s), index.get(t)
            cost, explored, path = None, 0, []
            if a is not None and b is not None:
                cost, explored, path = best_first(graph, a, b, criterion, estimator(graph, b, criterion, "straight", *speeds, (1, 1)), lambda road: False)
            yield "unreachable" if cost is None else "found", cost, explored, path

    spark.udtf.register(name, udtf(PlanRoute, returnType="status string, cost long, explored long, path array<long>"))

