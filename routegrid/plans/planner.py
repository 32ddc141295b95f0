"""One entry point for routes: picks the engine, the blocking and the estimate."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.geometry import explode_segments
from ..operators import frontier, local_search
from ..operators.graph import build_arcs, soften, usable_arcs
from ..operators.grid import build_index
from ..operators.obstacles import blocked_roads, crossing_counts
from ..operators.piece_grid import blocked_roads_packed
from ..sources.shared import written


def speeds_of(roads: DataFrame) -> DataFrame:
    """One row: vmax and the floor of the mean speed."""
    return roads.agg(F.max("speed").alias("vmax"), F.floor(F.avg("speed")).alias("vavg"))


def both_criteria(trips: DataFrame) -> DataFrame:
    return trips.withColumn("criterion", F.explode(F.array(F.lit("distance"), F.lit("time"))))


class Prepared:
    """A packed road map, built once and searched many times: with the obstacles of an index, each set's blocked roads are dropped from it.

    Raises TooLarge above the bound of the packed graph, as `plan` with engine="local" does.
    """

    def __init__(self, nodes: DataFrame, roads: DataFrame):
        self.roads = written(roads, "roads")
        self.graph = local_search.pack(nodes, written(build_arcs(self.roads), "arcs"))
        self.speeds = tuple(speeds_of(self.roads).first())

    def without(self, index) -> Prepared:
        """The same map without the roads that the index's sides block."""
        import copy

        out = copy.copy(self)
        gone = local_search.columns(blocked_roads_packed(self.roads, index), ("road_id",))["road_id"]  # at most one row a road of the packed graph
        out.graph = self.graph.without(gone)
        return out

    def search(self, trips: DataFrame, criterion: str | None = "distance", heuristic: str = "straight", weight: tuple[int, int] = (1, 1), tasks: int | None = None) -> DataFrame:
        wanted = both_criteria(trips) if criterion is None else trips.withColumn("criterion", F.lit(criterion))
        if heuristic == "landmark":
            for c in ("distance", "time") if criterion is None else (criterion,):
                self.graph.add_landmarks(c)
        return local_search.search(wanted, self.graph, self.speeds, heuristic, weight, tasks=tasks)


def plan(
    trips: DataFrame, nodes: DataFrame, roads: DataFrame, sides: DataFrame | None = None, criterion: str | None = "distance", heuristic: str = "straight", blocking: str = "eager", engine: str = "auto",
    weight: tuple[int, int] = (1, 1), delta: int | None = None, soft: tuple[int, int] | None = None, per_cell: float = 3.0,
) -> DataFrame:
    """trip_id, s, t, criterion, status, cost, explored (and, from the local engine, tested and path).

    criterion None plans both. blocking: eager (drop blocked roads first), lazy (test roads as searches reach them) or replan (search
    without obstacles, ban the blocked roads of the answers, repeat). engine: local (packed graph, refused above its bound), frontier
    (rounds of joins) or auto. weight scales the estimate by num/den. soft (fixed, percent): crossing costs instead of bans.
    """
    roads = written(roads, "roads")
    arcs = build_arcs(roads)
    if sides is not None and soft is not None:
        arcs = soften(arcs, crossing_counts(roads, build_index(sides, per_cell)), *soft)
    elif sides is not None and blocking == "eager":
        arcs = usable_arcs(arcs, blocked_roads_packed(roads, build_index(sides, per_cell)))
    wanted = both_criteria(trips) if criterion is None else trips.withColumn("criterion", F.lit(criterion))
    test_later = sides is not None and soft is None and blocking in ("lazy", "replan")
    arcs = written(arcs, "arcs")
    if engine in ("auto", "local"):
        try:
            graph = local_search.pack(nodes, arcs)
            vmax, vavg = speeds_of(roads).first()
            if heuristic == "landmark":
                for c in ("distance", "time") if criterion is None else (criterion,):
                    graph.add_landmarks(c)
            if test_later and blocking == "replan":
                return _replan(wanted, graph, roads, sides, (vmax, vavg), heuristic, weight, per_cell)
            lazy = local_search.pack_obstacles(explode_segments(roads, "road_id"), sides) if test_later else None
            return local_search.search(wanted, graph, (vmax, vavg), heuristic, weight, lazy)
        except local_search.TooLarge:
            if engine == "local":
                raise
    if heuristic == "landmark" or blocking == "replan":
        raise ValueError("landmarks and replanning need the local engine")
    lazy = (roads, build_index(sides, per_cell)) if test_later else None
    found = [frontier.search(trips, nodes, arcs, c, speeds_of(roads), heuristic, delta, lazy, weight) for c in (("distance", "time") if criterion is None else (criterion,))]
    return found[0] if len(found) == 1 else found[0].unionByName(found[1])


def _replan(trips, graph, roads, sides, speeds, heuristic, weight, per_cell) -> DataFrame:
    """Exact: an answer is the best route on a map with more roads than allowed, and holds no blocked road."""
    import numpy as np

    index = build_index(sides, per_cell)
    answers, left = None, trips
    while True:
        found = written(local_search.search(left, graph, speeds, heuristic, weight), "replanned")
        pairs = F.expr("transform(sequence(1, size(path) - 1), i -> struct(path[i - 1] as u, path[i] as v))")
        hops = found.where("size(path) > 1").select("trip_id", "criterion", F.explode(pairs).alias("hop")).select("trip_id", "criterion", F.least("hop.u", "hop.v").alias("a"), F.greatest("hop.u", "hop.v").alias("b"))
        used = hops.join(roads.select("road_id", "a", "b"), ["a", "b"]).select("trip_id", "criterion", "road_id")
        tested = roads.join(used.select("road_id").distinct(), "road_id", "left_semi")
        bad = written(blocked_roads(tested, index), "banned")
        again = used.join(bad, "road_id", "left_semi").select("trip_id", "criterion").distinct()
        done = found.join(again, ["trip_id", "criterion"], "left_anti")
        answers = done if answers is None else answers.unionByName(done)
        if bad.isEmpty():
            return answers
        left = written(found.join(again, ["trip_id", "criterion"], "left_semi").select("trip_id", "s", "t", "criterion"), "left-trips")
        # at most one row for each road of the packed, bounded graph
        gone = np.array([r[0] for r in bad.collect()], np.int64)
        graph = graph.without(gone)
