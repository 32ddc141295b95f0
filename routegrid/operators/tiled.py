"""Search by tiles, for maps beyond one executor: every round searches within the tiles that labels newly reached, and only labels that
cross a tile's border travel on. Rounds grow with the tiles on a way, not with its roads.

A trip's labels at or above the cost at its target are dropped. One task holds one tile's arcs and the labels there of one group of trips
(`groups` deals the trips), so its memory is bounded by the tile size and the group. Trips from or to unknown nodes are unreachable, s = t
costs 0, null ends count as unknown; an empty table of trips gives no rows.
"""

from __future__ import annotations

import heapq
import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.shared import written
from .frontier import results

OUT = "trip_id long, node long, tile long, g long, parent long, inside boolean"


def search(trips: DataFrame, nodes: DataFrame, arcs: DataFrame, criterion: str, speeds: DataFrame, heuristic: str = "straight", tile: int = 200_000, groups: int = 1) -> DataFrame:
    """trip_id, s, t, criterion, status, cost, explored (labels), path. tile: its edge in map units."""
    w = "len" if criterion == "distance" else "time"
    number = F.floor(F.col("x") / tile) * (1 << 24) + F.floor(F.col("y") / tile)
    place = written(nodes.select("node_id", "x", "y", number.cast("long").alias("tile")), "tile-nodes")
    ends = trips.select("trip_id", "s", "t").join(place.select(F.col("node_id").alias("t"), F.col("x").alias("tx"), F.col("y").alias("ty")), "t").crossJoin(F.broadcast(speeds))
    ends = written(ends.withColumn("part", F.pmod(F.xxhash64("trip_id"), F.lit(groups))), "tile-ends")
    far = place.toDF("dst", "dx", "dy", "dst_tile")
    edges = written(arcs.select("src", "dst", F.col(w).alias("w")).join(place.select(F.col("node_id").alias("src"), "tile"), "src").join(far, "dst"), "tile-edges")
    none = F.lit(None).cast("long")
    tasks = max(trips.sparkSession.sparkContext.defaultParallelism, int(trips.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    labels = ends.join(place.select(F.col("node_id").alias("s"), "tile"), "s").select("trip_id", F.col("s").alias("node"), "tile", F.lit(0).cast("long").alias("g"), none.alias("parent"), F.lit(True).alias("fresh"))
    labels = written(labels, "tile-labels")
    while True:
        active = written(labels.where("fresh").select("trip_id", "tile").distinct(), "tile-active")
        if active.isEmpty():
            return results(labels.withColumn("open", F.lit(False)), trips, criterion)
        best = labels.join(ends.select("trip_id", F.col("t").alias("node")), ["trip_id", "node"]).select("trip_id", F.col("g").alias("best"))
        work = labels.join(active, ["trip_id", "tile"], "left_semi").join(ends.select("trip_id", "part", "t", "tx", "ty", "vmax", "vavg"), "trip_id").join(best, "trip_id", "left")
        near = edges.join(active.select("tile").distinct(), "tile", "left_semi").withColumn("part", F.explode(F.expr(f"sequence(0L, {groups - 1}L)")))
        # dealt by number: the rows are few and the searches long, so adaptive execution would put most tiles into one task
        dealt = lambda df: df.repartition(tasks, "tile", "part").groupBy("tile", "part")
        out = dealt(work).cogroup(dealt(near)).applyInPandas(_within(criterion, heuristic), OUT)
        old = labels.select("trip_id", "node", "tile", "g", "parent", F.lit(False).alias("fresh"), F.lit(0).alias("rank"))
        new = out.select("trip_id", "node", "tile", "g", "parent", (~F.col("inside")).alias("fresh"), F.lit(1).alias("rank"))
        merged = old.unionByName(new).groupBy("trip_id", "node", "tile").agg(F.min(F.struct("g", "rank", "fresh", "parent")).alias("m"))
        labels = written(merged.select("trip_id", "node", "tile", "m.g", "m.parent", "m.fresh"), "tile-labels")


def _within(criterion: str, heuristic: str):
    def bound(x: int, y: int, trip) -> int:
        if heuristic == "zero":
            return 0
        length = math.floor(10 * math.sqrt(float((trip.tx - x) ** 2 + (trip.ty - y) ** 2)))
        return length if criterion == "distance" else 36 * length // (10 * (trip.vavg if heuristic == "average" else trip.vmax))

    def run(labels, edges):
        import pandas as pd

        rows: list = []
        out: dict[int, list] = {}
        for e in edges.itertuples(index=False):
            out.setdefault(e.src, []).append((e.dst, e.w, e.dst_tile, e.dx, e.dy))
        for _, own in labels.groupby("trip_id"):
            trip = own.iloc[0]
            here, best = int(trip.tile), math.inf if pd.isna(trip.best) else trip.best
            g = dict(zip(own["node"].tolist(), own["g"].tolist()))
            queue = [(n, v) for v, n, fresh in zip(own["node"].tolist(), own["g"].tolist(), own["fresh"].tolist()) if fresh]
            heapq.heapify(queue)
            inside, outside = {}, {}
            while queue:
                cost, v = heapq.heappop(queue)
                if cost > g[v]:
                    continue
                if v == trip.t:
                    best = min(best, cost)
                for u, weight, tile, x, y in out.get(v, ()):
                    new = cost + weight
                    if new > best or (u != trip.t and new + bound(x, y, trip) >= best):
                        continue
                    if tile == here and new < g.get(u, new + 1):
                        g[u], inside[u] = new, (new, v)
                        heapq.heappush(queue, (new, u))
                    elif tile != here and new < outside.get(u, (new + 1,))[0]:
                        outside[u] = (new, v, tile)
            rows += [(trip.trip_id, u, here, n, v, True) for u, (n, v) in inside.items()] + [(trip.trip_id, u, tile, n, v, False) for u, (n, v, tile) in outside.items()]
        return pd.DataFrame(rows, columns=["trip_id", "node", "tile", "g", "parent", "inside"])

    return run
