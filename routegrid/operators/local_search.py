"""Best-first search inside tasks, over a packed road graph that is broadcast once its size is checked.

Trips are dealt over tasks; both criteria share the same packed graph. With a consistent estimate a task searches its trips in groups, in
waves over arrays (see waves.py); else, and with lazy blocking, one by one. With lazy blocking a road's pieces are tested against the
obstacle grid only when a search reaches the road, and remembered for the later trips of that worker.
"""

from __future__ import annotations

import heapq
import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import waves

RESULT = "trip_id long, s long, t long, criterion string, status string, cost long, explored long, tested long, path array<long>, seconds double"
MOST_BYTES = 512 << 20
#: Held per row by a worker: packed arrays, those of the reversed arcs, and landmarks.
ARC_BYTES, NODE_BYTES, SIDE_BYTES = 44, 100, 200
#: Arcs up to which searches of single trips make lists of tuples; above it they read slices of the arrays.
LISTED_ARCS = 1_000_000


class TooLarge(ValueError):
    """The graph does not fit the broadcast bound; use the frontier or tiled engine."""


class Packed:
    """Adjacency of all nodes in arrays: the arcs from node index v are start[v] to start[v + 1]; dst, road, len, time are theirs.

    nodes, arcs: columns by name, as pandas frames or dicts of arrays; extra: further columns of the arcs to keep. `gone` marks closed arcs.
    """

    def __init__(self, nodes, arcs, extra: tuple[str, ...] = ()):
        import numpy as np

        of = lambda table, c: np.asarray(table[c])
        order = np.argsort(of(nodes, "node_id"), kind="stable")
        self.ids, self.x, self.y = (of(nodes, c).astype(np.int64)[order] for c in ("node_id", "x", "y"))
        src, dst = (np.searchsorted(self.ids, of(arcs, c)).astype(np.int32) for c in ("src", "dst"))
        by = np.lexsort((of(arcs, "road_id"), dst, src))
        self.start = np.searchsorted(src[by], np.arange(len(self.ids) + 1))
        self.dst, self.road, self.len, self.time = dst[by], small(of(arcs, "road_id"))[by], small(of(arcs, "len"))[by], small(of(arcs, "time"))[by]
        self.extra = {c: small(of(arcs, c))[by] for c in extra}
        self.gone, self.landmarks = None, {}

    def without(self, roads) -> Packed:
        """The same graph, its arrays shared, with the arcs of these roads closed."""
        import copy

        import numpy as np

        closed = np.isin(self.road, roads)
        out = copy.copy(self)
        [out.__dict__.pop(c, None) for c in ("_lists", "_back")]
        out.base, out.gone, out.landmarks = self.__dict__.get("base", self), closed if self.gone is None else self.gone | closed, {}
        return out

    def with_extra(self, **columns) -> Packed:
        """The same graph, its arrays shared, with further columns of its arcs."""
        import copy

        out = copy.copy(self)
        [out.__dict__.pop(c, None) for c in ("_lists", "_back")]
        out.base, out.extra = self.__dict__.get("base", self), self.extra | {c: small(v) for c, v in columns.items()}
        return out

    def shared(self, sc):
        """A function that gives the graph inside tasks. The arrays are broadcast once for all graphs that share them."""
        base = self.__dict__.get("base", self)
        if base.__dict__.get("_held", (None,))[0] is not sc:
            base._held = (sc, sc.broadcast(base))
        more = self.extra if self.extra is not base.extra else None
        held, own = base._held[1], None if self is base and not self.landmarks else sc.broadcast((self.gone, self.landmarks, more))

        def graph() -> Packed:
            import copy

            if own is None:
                return held.value
            out = copy.copy(held.value)
            [out.__dict__.pop(c, None) for c in ("_lists", "_back")]
            out.gone, out.landmarks, more = own.value
            out.extra = out.extra if more is None else more
            return out

        return graph

    def lists(self):
        """Outgoing arcs (neighbour, road, length, time) by node index, abscissas, ordinates, node indexes by node id."""
        cached = self.__dict__.get("_lists")
        if cached is None:
            if len(self.dst) > LISTED_ARCS:
                cached = Slices(self), self.x, self.y, Positions(self.ids)
            else:
                cached = list(Slices(self)), self.x.tolist(), self.y.tolist(), {i: k for k, i in enumerate(self.ids.tolist())}
            self._lists = cached
        return cached

    def corners(self) -> list[int]:
        """The outermost nodes along both diagonals, by node index."""
        import numpy as np

        keys = (self.x + self.y, -self.x - self.y, self.x - self.y, self.y - self.x)
        return sorted({int(np.lexsort((self.ids, k))[0]) for k in keys}) if len(self.ids) else []

    def reversed(self) -> Packed:
        import copy

        import numpy as np

        order = np.argsort(self.dst, kind="stable")
        out = copy.copy(self)
        [out.__dict__.pop(c, None) for c in ("_lists", "_back")]
        out.start = np.searchsorted(self.dst[order], np.arange(len(self.ids) + 1))
        out.dst = self.sources()[order]
        out.road, out.len, out.time = self.road[order], self.len[order], self.time[order]
        out.gone = None if self.gone is None else self.gone[order]
        return out

    def sources(self):
        import numpy as np

        return np.repeat(np.arange(len(self.ids), dtype=np.int32), np.diff(self.start))

    def add_landmarks(self, criterion: str) -> None:
        """Costs from and to the corners (-1: no way), from which estimate differences bound every trip's cost from below."""
        import numpy as np

        corners = np.array(self.corners(), np.int64)
        sides = [[small(d) for _, d in waves.costs(side, corners, criterion)] for side in (self, self.reversed())]
        self.landmarks = self.landmarks | {criterion: tuple(sides)}

    def __getstate__(self):
        return {k: v for k, v in self.__dict__.items() if k not in ("_lists", "_held", "_back", "base")}


class Slices:
    """The arcs of a node as a list of tuples, made from the arrays when asked for."""

    def __init__(self, graph: Packed):
        self.graph = graph

    def __len__(self) -> int:
        return len(self.graph.ids)

    def __getitem__(self, v: int) -> list[tuple]:
        if not 0 <= v < len(self):
            raise IndexError(v)
        g = self.graph
        a, b = g.start[v], g.start[v + 1]
        rows = zip(g.dst[a:b].tolist(), g.road[a:b].tolist(), g.len[a:b].tolist(), g.time[a:b].tolist())
        return list(rows) if g.gone is None else [row for row, closed in zip(rows, g.gone[a:b].tolist()) if not closed]


class Positions:
    """Node index by node id, from the sorted ids."""

    def __init__(self, ids):
        self.ids = ids

    def get(self, key):
        if key is None or key != key:
            return None
        at = int(self.ids.searchsorted(int(key)))
        return at if at < len(self.ids) and self.ids[at] == key else None

    def __contains__(self, key) -> bool:
        return self.get(key) is not None

    def __getitem__(self, key) -> int:
        at = self.get(key)
        if at is None:
            raise KeyError(key)
        return at


def small(values):
    """Whole numbers in 32 bits if they fit."""
    import numpy as np

    values = np.asarray(values)
    if values.dtype == np.int32:
        return values
    values = values.astype(np.int64, copy=False)
    return values.astype(np.int32) if not len(values) or (-(1 << 31) <= values.min() and values.max() < 1 << 31) else values


class PackedObstacles:
    """Road pieces and obstacle sides by grid cell, for tests on demand."""

    def __init__(self, segs, sides, per_cell: float = 3.0):
        import numpy as np

        self.sides = sides[["x1", "y1", "x2", "y2"]].to_numpy(np.int64)
        order = np.argsort(segs["road_id"].to_numpy(np.int64), kind="stable")
        self.roads = segs["road_id"].to_numpy(np.int64)[order]
        self.segs = segs[["x1", "y1", "x2", "y2"]].to_numpy(np.int64)[order]
        e = len(self.sides)
        self.cells: dict[tuple[int, int], list[int]] = {}
        if e:
            self.low = np.array([self.sides[:, [0, 2]].min(), self.sides[:, [1, 3]].min()])
            self.high = np.array([self.sides[:, [0, 2]].max(), self.sides[:, [1, 3]].max()])
            g = max(1, math.isqrt(int(e / per_cell)))
            self.step = (self.high - self.low) // g + 1
            a = (np.minimum(self.sides[:, :2], self.sides[:, 2:]) - self.low) // self.step
            b = (np.maximum(self.sides[:, :2], self.sides[:, 2:]) - self.low) // self.step
            for i, (ax, ay, bx, by) in enumerate(np.hstack([a, b]).tolist()):
                for cx in range(ax, bx + 1):
                    for cy in range(ay, by + 1):
                        self.cells.setdefault((cx, cy), []).append(i)

    def blocked(self, road: int) -> bool:
        import numpy as np

        if not self.cells:
            return False
        a, b = np.searchsorted(self.roads, [road, road + 1])
        for x1, y1, x2, y2 in self.segs[a:b].tolist():
            lo = np.maximum((min(x1, x2), min(y1, y2)), self.low)
            hi = np.minimum((max(x1, x2), max(y1, y2)), self.high)
            if (lo > hi).any():
                continue
            (ax, ay), (bx, by) = ((lo - self.low) // self.step).tolist(), ((hi - self.low) // self.step).tolist()
            near = [i for cx in range(ax, bx + 1) for cy in range(ay, by + 1) for i in self.cells.get((cx, cy), ())]
            if near and self._touch(x1, y1, x2, y2, self.sides[near]):
                return True
        return False

    @staticmethod
    def _touch(x1, y1, x2, y2, other) -> bool:
        import numpy as np

        px, py, qx, qy = other.T
        turn = lambda ax, ay, bx, by, cx, cy: np.sign((bx - ax) * (cy - ay) - (by - ay) * (cx - ax))
        box = (np.maximum(px, qx) >= min(x1, x2)) & (np.minimum(px, qx) <= max(x1, x2)) & (np.maximum(py, qy) >= min(y1, y2)) & (np.minimum(py, qy) <= max(y1, y2))
        first = turn(x1, y1, x2, y2, px, py) * turn(x1, y1, x2, y2, qx, qy)
        second = turn(px, py, qx, qy, x1, y1) * turn(px, py, qx, qy, x2, y2)
        return bool((box & (first <= 0) & (second <= 0)).any())


def pack(nodes: DataFrame, arcs: DataFrame, most_bytes: int = MOST_BYTES, extra: tuple[str, ...] = ()) -> Packed:
    """The graph on the driver, refused above most_bytes."""
    size = (ARC_BYTES + 8 * len(extra)) * arcs.count() + NODE_BYTES * nodes.count()
    if size > most_bytes:
        raise TooLarge(f"the packed graph takes about {size} bytes; the bound is {most_bytes}")
    return Packed(columns(nodes, ("node_id", "x", "y")), columns(arcs, ("src", "dst", "road_id", "len", "time", *extra)), extra)


def columns(df: DataFrame, names: tuple[str, ...]) -> dict:
    """Whole-number columns of a table as arrays on the driver; for tables of a checked size. They travel in blocks of bytes, 32 bits a
    number where those of a block fit."""
    import numpy as np

    def packed(batches):
        import pyarrow as pa

        for batch in batches:
            yield pa.record_batch([pa.array([small(c.to_numpy(zero_copy_only=False)).tobytes()], pa.binary()) for c in batch.columns] + [pa.array([batch.num_rows])], [*names, "n"])

    blocks = df.select(*(F.col(c).cast("long").alias(c) for c in names)).mapInArrow(packed, ", ".join(f"{c} binary" for c in names) + ", n long").collect()
    back = lambda b, n: np.frombuffer(b, np.int32 if len(b) == 4 * n else np.int64)
    parts = {c: [back(row[c], row["n"]) for row in blocks] for c in names}
    del blocks
    # a column's blocks are let go once it is whole
    return {c: np.concatenate([np.array([], np.int32), *parts.pop(c)]) for c in names}


def pack_obstacles(segs: DataFrame, sides: DataFrame, most_bytes: int = MOST_BYTES) -> PackedObstacles:
    size = SIDE_BYTES * (segs.count() + sides.count())
    if size > most_bytes:
        raise TooLarge(f"the packed obstacles take about {size} bytes; the bound is {most_bytes}")
    return PackedObstacles(segs.toPandas(), sides.toPandas())


def estimator(graph: Packed, target: int, criterion: str, heuristic: str, vmax: int, vavg: int, weight: tuple[int, int]):
    _, xs, ys, _ = graph.lists()
    tx, ty, (num, den) = int(xs[target]), int(ys[target]), weight
    if heuristic == "zero" or num == 0:
        return lambda v: 0
    if heuristic == "landmark":
        there, back = graph.landmarks[criterion]
        sides = [(d, int(d[target]), 1) for d in there if d[target] >= 0] + [(d, int(d[target]), -1) for d in back if d[target] >= 0]

        def far(v: int) -> int:
            bounds = [sign * (goal - int(d[v])) for d, goal, sign in sides if d[v] >= 0]
            return max(0, *bounds) * num // den if bounds else 0

        return far
    speed = vavg if heuristic == "average" else vmax

    def h(v: int) -> int:
        length = math.floor(10 * math.sqrt(float((tx - int(xs[v])) ** 2 + (ty - int(ys[v])) ** 2)))
        value = length if criterion == "distance" else 36 * length // (10 * speed)
        return value * num // den

    return h


def best_first(graph: Packed, s: int, t: int, criterion: str, h, closed_road) -> tuple[int | None, int, list[int]]:
    """Cost, settled nodes, path of node ids. Settled nodes stay settled, which is exact for consistent estimates."""
    rows, _, _, _ = graph.lists()
    cost_at = 2 if criterion == "distance" else 3
    g, parent, done, queue = {s: 0}, {}, set(), [(h(s), 0, s)]
    while queue:
        _, cost, v = heapq.heappop(queue)
        if v in done:
            continue
        if v == t:
            path = [v]
            while path[-1] in parent:
                path.append(parent[path[-1]])
            return cost, len(done), [int(graph.ids[i]) for i in reversed(path)]
        done.add(v)
        for arc in rows[v]:
            u = arc[0]
            if u in done:
                continue
            new = cost + arc[cost_at]
            if new < g.get(u, new + 1) and not closed_road(arc[1]):
                g[u], parent[u] = new, v
                heapq.heappush(queue, (new + h(u), new, u))
    return None, len(done), []


def search(trips: DataFrame, graph: Packed, speeds: tuple[int, int], heuristic: str = "straight", weight: tuple[int, int] = (1, 1), lazy: PackedObstacles | None = None, tasks: int | None = None) -> DataFrame:
    """trips: trip_id, s, t, criterion. One result row each; tested counts the roads a lazy worker had to test for the trip,
    explored the settled nodes (of a trip found unreachable within a few nodes of its goal, those), seconds is the time of the search
    itself, for trips searched together their share. tasks=1 runs them one after another."""
    sc = trips.sparkSession.sparkContext
    held, obstacles = graph.shared(sc), sc.broadcast(lazy) if lazy is not None else None
    vmax, vavg = speeds
    # settled nodes stay settled with an estimate that is not consistent, so its answers hang on the order of a single trip's search
    together = lazy is None and heuristic != "average" and weight[0] <= weight[1]

    def one_by_one(graph, batch):
        import time

        index = graph.lists()[3]
        memo = memos.setdefault("tested", {})
        for row in batch.itertuples(index=False):
            tested: set[int] = set()

            def closed(road: int, tested=tested) -> bool:
                if obstacles is None:
                    return False
                tested.add(road)
                if road not in memo:
                    memo[road] = obstacles.value.blocked(road)
                return memo[road]

            begun = time.perf_counter()
            s, t = index.get(row.s), index.get(row.t)
            cost, explored, path = (None, 0, [])
            if s is not None and t is not None:
                cost, explored, path = best_first(graph, s, t, row.criterion, estimator(graph, t, row.criterion, heuristic, vmax, vavg, weight), closed)
            yield row.trip_id, row.s, row.t, row.criterion, "found" if cost is not None else "unreachable", cost, explored, len(tested), path, time.perf_counter() - begun

    def in_groups(graph, batch):
        index = Positions(graph.ids)
        for criterion, own in batch.groupby("criterion"):
            rows = list(own.itertuples(index=False))
            known = [(row, index.get(row.s), index.get(row.t)) for row in rows]
            for row, s, t in known:
                if s is None or t is None:
                    yield row.trip_id, row.s, row.t, criterion, "unreachable", None, 0, 0, [], 0.0
            known = [k for k in known if k[1] is not None and k[2] is not None]
            for i, cost, explored, path, seconds in waves.routes(graph, [k[1] for k in known], [k[2] for k in known], criterion, heuristic, speeds, weight):
                row = known[i][0]
                yield row.trip_id, row.s, row.t, criterion, "found" if cost is not None else "unreachable", cost, explored, 0, path, seconds

    memos: dict[str, dict[int, bool]] = {}

    def run(batches):
        import pandas as pd

        graph = held()
        for batch in batches:
            out = list((in_groups if together else one_by_one)(graph, batch))
            frame = pd.DataFrame(out, columns=["trip_id", "s", "t", "criterion", "status", "cost", "explored", "tested", "path", "seconds"])
            frame["cost"] = frame["cost"].astype("Int64")
            yield frame

    dealt = trips.select("trip_id", "s", "t", "criterion").repartition(tasks or sc.defaultParallelism, "s", "criterion")
    return dealt.mapInPandas(run, RESULT)


def sssp(sources: DataFrame, graph: Packed, criterion: str = "distance") -> DataFrame:
    """src, node_id, g: cheapest cost from each distinct source to every node it reaches."""

    def rows(graph, src, g):
        import pandas as pd

        found = (g >= 0).nonzero()[0]
        return pd.DataFrame({"src": src, "node_id": graph.ids[found], "g": g[found]})

    return _from_sources(sources, graph, criterion, rows, "src long, node_id long, g long")


def reach(sources: DataFrame, graph: Packed, criterion: str = "distance") -> DataFrame:
    """src, reached, total: nodes each distinct source reaches, itself included, and the sum of their cheapest costs; summed where they are found."""

    def rows(graph, src, g):
        import pandas as pd

        found = g[g >= 0]
        return pd.DataFrame({"src": [src], "reached": [len(found)], "total": [int(found.sum())]})

    return _from_sources(sources, graph, criterion, rows, "src long, reached long, total long")


def _from_sources(sources: DataFrame, graph: Packed, criterion: str, rows, schema: str) -> DataFrame:
    sc = sources.sparkSession.sparkContext
    held = graph.shared(sc)

    def run(batches):
        import numpy as np

        graph = held()
        index = Positions(graph.ids)
        for batch in batches:
            known = [s for s in batch["src"].tolist() if s in index]
            for i, g in waves.costs(graph, np.array([index[s] for s in known], np.int64), criterion):
                yield rows(graph, known[i], g)

    starts = sources.select(F.col(sources.columns[0]).alias("src")).distinct().repartition(sc.defaultParallelism, "src")
    return starts.mapInPandas(run, schema)


def explored(trips: DataFrame, graph: Packed, speeds: tuple[int, int], criterion: str, heuristics: tuple[str, ...]) -> DataFrame:
    """heuristic, trip_id, explored_strict: of each trip with a way, the nodes whose cost and estimate together stay below its cost."""
    sc = trips.sparkSession.sparkContext
    held = graph.shared(sc)

    def run(batches):
        import pandas as pd

        graph = held()
        index = Positions(graph.ids)
        for batch in batches:
            known = [row for row in batch.itertuples(index=False) if row.s in index and row.t in index]
            found = waves.counted(graph, [index[r.s] for r in known], [index[r.t] for r in known], criterion, heuristics, speeds)
            rows = [(h, known[i].trip_id, n) for i, counts in found for h, n in zip(heuristics, counts)]
            yield pd.DataFrame(rows, columns=["heuristic", "trip_id", "explored_strict"])

    return trips.select("trip_id", "s", "t").repartition(sc.defaultParallelism, "trip_id").mapInPandas(run, "heuristic string, trip_id long, explored_strict long")
