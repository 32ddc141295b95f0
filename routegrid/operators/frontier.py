"""Set-at-a-time guided search for graphs beyond one executor: every round opens, for all trips at once, the labels near the least priority.

Labels are rows (trip, node). The map is cut into parts of about PART_NODES nodes, each packed in arrays with the nodes that its roads
lead to in other parts. A round joins the opened labels with the arcs of their parts, follows them as far as they lead within the part, and
keeps the smallest cost of each (trip, node) on the way out and at the target, reopening where it fell; so there are as many rounds as
parts on a way, not roads. A trip is over when no open label is below the cost at its target. With roads that are tested as labels reach
them, a round follows a single road, as the tests lie between two. Each round's labels are written to the shared folder; the driver learns
one flag a round.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.heuristics import estimate
from ..sources.shared import written
from . import waves
from .grid import GridIndex
from .local_search import Packed
from .obstacles import filter_frontier

#: Nodes that a part of the map is meant to hold.
PART_NODES = 1 << 15


def search(
    trips: DataFrame, nodes: DataFrame, arcs: DataFrame, criterion: str, speeds: DataFrame, heuristic: str = "straight", delta: int | None = None, lazy: tuple[DataFrame, GridIndex] | None = None, weight: tuple[int, int] = (1, 1),
) -> DataFrame:
    """trip_id, s, t, criterion, status, cost, explored, path. delta: how far above the least priority labels open (None: all).

    lazy: roads and obstacle index; then only roads that labels reach are tested, and remembered. weight scales the estimate by num/den
    (1 at most, as labels at or above the cost at the target are never opened). Trips from or to unknown nodes are unreachable. explored:
    nodes opened; without lazy those whose cost and estimate in the end are below the cost at the target.
    """
    if lazy is None:
        return _by_parts(trips, nodes, arcs, criterion, speeds, heuristic, delta, weight)
    cost = "len" if criterion == "distance" else "time"
    place = nodes.select("node_id", "x", "y")
    ends = trips.select("trip_id", "s", "t").join(place.toDF("t", "tx", "ty"), "t").crossJoin(F.broadcast(speeds))
    ends = written(ends, "trip-ends")
    if weight[0] > weight[1]:
        raise ValueError("the frontier engine takes weights up to 1")
    whole = estimate(criterion, heuristic, F.col("x"), F.col("y"), F.col("tx"), F.col("ty"), F.col("vmax"), F.col("vavg"))
    h = F.floor(whole * weight[0] / weight[1]).cast("long") if weight != (1, 1) else whole
    first = ends.join(place.toDF("s", "x", "y"), "s").select("trip_id", F.col("s").alias("node"), F.lit(0).cast("long").alias("g"), h.alias("f"), F.lit(None).cast("long").alias("parent"), F.lit(True).alias("open"))
    labels = written(first, "labels")
    edges = arcs.select(F.col("src").alias("node"), F.col("dst"), "road_id", F.col(cost).alias("w"))
    memo = trips.sparkSession.createDataFrame([], "road_id long, blocked boolean")
    while True:
        best = labels.join(ends.select("trip_id", F.col("t").alias("node")), ["trip_id", "node"]).select("trip_id", F.col("g").alias("best"))
        live = labels.where("open").join(best, "trip_id", "left").where(F.col("best").isNull() | (F.col("f") < F.col("best")))
        if delta is not None:
            least = live.groupBy("trip_id").agg(F.min("f").alias("least"))
            live = live.join(least, "trip_id").where(F.col("f") <= F.col("least") + delta).drop("least")
        wave = written(live.select("trip_id", "node", "g", "best"), "wave")
        if wave.isEmpty():
            break
        grown = written(wave.join(edges, "node"), "grown")
        grown, fresh = filter_frontier(grown, lazy[0], lazy[1], memo)
        memo = written(memo.unionByName(fresh), "tested")
        reached = grown.select("trip_id", F.col("dst").alias("node"), (F.col("g") + F.col("w")).alias("g"), F.col("node").alias("parent"), "best")
        reached = reached.groupBy("trip_id", "node").agg(F.min(F.struct("g", "parent")).alias("m"), F.first("best").alias("best")).select("trip_id", "node", "m.g", "m.parent", "best")
        reached = reached.join(ends, "trip_id").join(place.toDF("node", "x", "y"), "node")
        reached = reached.select("trip_id", "node", "g", (F.col("g") + h).alias("f"), "parent", F.lit(True).alias("open"), F.lit(1).alias("age"), "best").where(F.col("best").isNull() | (F.col("f") < F.col("best")) | (F.col("g") < F.col("best"))).drop("best")
        closed = labels.join(wave.select("trip_id", "node", F.lit(True).alias("now")), ["trip_id", "node"], "left").select("trip_id", "node", "g", "f", "parent", (F.col("open") & F.col("now").isNull()).alias("open"), F.lit(0).alias("age"))
        merged = closed.unionByName(reached).groupBy("trip_id", "node").agg(F.min(F.struct("g", "age", "f", "parent", "open")).alias("m"))
        labels = written(merged.select("trip_id", "node", "m.g", "m.f", "m.parent", "m.open"), "labels")
    return results(labels, trips, criterion)


def _by_parts(trips: DataFrame, nodes: DataFrame, arcs: DataFrame, criterion: str, speeds: DataFrame, heuristic: str, delta: int | None, weight: tuple[int, int]) -> DataFrame:
    if weight[0] > weight[1]:
        raise ValueError("the frontier engine takes weights up to 1")
    spark, none = trips.sparkSession, F.lit(None).cast("long")
    place = _dealt(nodes)
    blocks = _blocks(place, arcs.select("src", "dst", F.col("len" if criterion == "distance" else "time").alias("w")))
    tasks = max(spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions")))
    shares = max(1, -(-2 * spark.sparkContext.defaultParallelism // max(1, blocks.count())))
    ends = trips.select("trip_id", "s", "t").join(place.select(F.col("node_id").alias("t"), F.col("x").alias("tx"), F.col("y").alias("ty")), "t").crossJoin(F.broadcast(speeds))
    ends = written(ends.withColumn("share", F.pmod(F.xxhash64("trip_id"), F.lit(shares))), "trip-ends")
    labels = ends.join(place.select(F.col("node_id").alias("s"), "part"), "s").select("trip_id", F.col("s").alias("node"), "part", F.lit(0).cast("long").alias("g"), F.lit(0).cast("long").alias("f"), none.alias("root"), none.alias("at"), F.lit(True).alias("open"))
    labels = written(labels, "labels")

    def within(rows: DataFrame, used: DataFrame, run, schema: str) -> DataFrame:
        """Rows (trip_id, part, share) with the blocks of the parts used; dealt by number, as the rows are few and the searches long."""
        near = blocks.join(used.select("part").distinct(), "part", "left_semi").withColumn("share", F.explode(F.expr(f"sequence(0L, {shares - 1}L)")))
        dealt = lambda df: df.repartition(tasks, "part", "share").groupBy("part", "share")
        return dealt(rows).cogroup(dealt(near)).applyInArrow(run, schema)

    def with_best(rows: DataFrame) -> DataFrame:
        best = labels.join(ends.select("trip_id", F.col("t").alias("node")), ["trip_id", "node"]).select("trip_id", F.col("g").alias("best"))
        return rows.join(best, "trip_id", "left").where(F.col("best").isNull() | (F.col("f") < F.col("best")))

    known = ends.select("trip_id", "share", "t", "tx", "ty", "vmax", "vavg")
    while True:
        live = with_best(labels.where("open"))
        if delta is not None:
            live = live.join(live.groupBy("trip_id").agg(F.min("f").alias("least")), "trip_id").where(F.col("f") <= F.col("least") + delta)
        wave = written(live.select("trip_id", "part", "node"), "wave")
        if wave.isEmpty():
            break
        now = F.coalesce("now", F.lit(False))
        marked = labels.join(wave.select("trip_id", "node", F.lit(True).alias("now")), ["trip_id", "node"], "left").withColumn("now", now)
        work = with_best(marked).join(wave.select("trip_id", "part").distinct(), ["trip_id", "part"], "left_semi").join(known, "trip_id")
        reached = within(work, wave, _reach(criterion, heuristic, weight), "trip_id long, node long, part long, g long, f long, root long, at long")
        old = marked.withColumns({"open": F.col("open") & ~F.col("now"), "age": F.lit(0)}).drop("now")
        merged = old.unionByName(reached.withColumns({"open": F.lit(True), "age": F.lit(1)})).groupBy("trip_id", "node").agg(F.min(F.struct("g", "age", "f", "part", "root", "at", "open")).alias("m"))
        labels = written(merged.select("trip_id", "node", "m.part", "m.g", "m.f", "m.root", "m.at", "m.open"), "labels")

    work = with_best(labels).withColumn("now", F.lit(True)).join(known, "trip_id")
    explored = within(work, labels, _reach(criterion, heuristic, weight, count=True), "trip_id long, explored long").groupBy("trip_id").agg(F.sum("explored").alias("explored"))
    goals = trips.select("trip_id", F.col("t").alias("node"))
    chain = paths(labels.select("trip_id", "node", F.col("root").alias("parent")), goals)
    hops = chain.select("trip_id", "path", F.posexplode("path").alias("pos", "node")).where("pos > 0").select("trip_id", "node", F.col("pos").cast("long").alias("pos"), F.expr("path[pos - 1]").alias("root"))
    hops = hops.join(labels.select("trip_id", "node", F.col("at").alias("part")), ["trip_id", "node"]).join(ends.select("trip_id", "share"), "trip_id")
    hops = written(hops, "hops")
    pieces = within(hops, hops, _pieces, "trip_id long, pos long, nodes array<long>")
    path = F.flatten(F.transform(F.sort_array(F.collect_list(F.struct("pos", "nodes"))), lambda p: p["nodes"]))
    path = pieces.groupBy("trip_id").agg(path.alias("rest"))
    final = labels.join(goals, ["trip_id", "node"]).select("trip_id", F.col("g").alias("cost"))
    out = trips.select("trip_id", "s", "t").join(final, "trip_id", "left").join(explored, "trip_id", "left").join(path, "trip_id", "left")
    empty = F.array().cast("array<long>")
    whole = F.when(F.col("cost").isNull(), empty).otherwise(F.concat(F.array(F.col("s").cast("long")), F.coalesce("rest", empty)))
    status = F.when(F.col("cost").isNull(), "unreachable").otherwise("found")
    return out.select("trip_id", "s", "t", F.lit(criterion).alias("criterion"), status.alias("status"), "cost", F.coalesce("explored", F.lit(0)).alias("explored"), whole.alias("path"))


def _dealt(nodes: DataFrame) -> DataFrame:
    """node_id, x, y, part: strips of nearly as many nodes, cut into parts of nearly as many."""
    place = written(nodes.select("node_id", "x", "y"), "nodes")
    k = math.ceil(math.sqrt(place.count() / PART_NODES))
    if k < 2:
        return place.withColumn("part", F.lit(0).cast("long"))
    cuts = lambda v: F.percentile_approx(v, [i / k for i in range(1, k)]).alias("cuts")
    below = lambda v: F.size(F.filter("cuts", lambda c: c < F.col(v)))
    strips = place.crossJoin(F.broadcast(place.agg(cuts("x")))).withColumn("strip", below("x")).drop("cuts")
    parts = strips.join(F.broadcast(strips.groupBy("strip").agg(cuts("y"))), "strip")
    return written(parts.select("node_id", "x", "y", (F.col("strip") * k + below("y")).cast("long").alias("part")), "node-parts")


def _blocks(place: DataFrame, edges: DataFrame) -> DataFrame:
    """part, block: the packed arcs from each part's nodes; `parts` of the graph has the part of every node, also of those outside."""
    far = place.select(F.col("node_id").alias("dst"), "x", "y", F.col("part").alias("dst_part"))
    edges = written(edges.join(place.select(F.col("node_id").alias("src"), "part"), "src").join(far, "dst"), "part-arcs")

    def run(inside, arcs):
        import pickle

        import numpy as np
        import pyarrow as pa

        if not inside.num_rows:
            return pa.table({"part": pa.array([], pa.int64()), "block": pa.array([], pa.binary())})
        of = lambda table, c: table.column(c).to_numpy()
        own = int(inside.column("part")[0].as_py())
        out = of(arcs, "dst_part") != own
        both = {c: np.concatenate([of(inside, i), of(arcs, a)[out]]) for c, i, a in (("node_id", "node_id", "dst"), ("x", "x", "x"), ("y", "y", "y"), ("part", "part", "dst_part"))}
        first = np.unique(both["node_id"], return_index=True)[1]
        both = {c: v[first] for c, v in both.items()}
        none = np.zeros(arcs.num_rows, np.int32)
        graph = Packed(both, {"src": of(arcs, "src"), "dst": of(arcs, "dst"), "road_id": none, "len": of(arcs, "w"), "time": none})
        graph.parts = both["part"].astype(np.int64)
        return pa.table({"part": pa.array([own], pa.int64()), "block": pa.array([pickle.dumps(graph)], pa.binary())})

    return written(place.groupBy("part").cogroup(edges.groupBy("part")).applyInArrow(run, "part long, block binary"), "map-parts")


def _graph(right):
    import pickle

    return pickle.loads(right.column("block")[0].as_py())


def _reach(criterion: str, heuristic: str, weight: tuple[int, int], count: bool = False):
    """Follows the labels of one part's trips within it. Gives the labels that ways from opened ones (now) have on leaving the part or at
    the target, with the label they began at (root); count: the part's nodes opened instead."""

    def run(left, right):
        import numpy as np
        import pyarrow as pa

        names = ("trip_id", "explored") if count else ("trip_id", "node", "part", "g", "f", "root", "at")
        found: list = []
        if left.num_rows and right.num_rows:
            graph = _graph(right)
            own = int(left.column("part")[0].as_py())
            of = {c: left.column(c).to_numpy() for c in ("trip_id", "node", "g", "now", "t", "tx", "ty", "vmax", "vavg")}
            best = left.column("best").fill_null(waves.NONE).to_numpy()
            ids, first, trip = np.unique(of["trip_id"], return_index=True, return_inverse=True)
            sources, away = graph.sources(), np.flatnonzero(graph.parts != own)
            work = waves.Waves(graph, "distance", len(ids))
            for a in range(0, len(ids), work.size):
                rows = np.flatnonzero((trip >= a) & (trip < a + work.size))
                one = first[a : a + work.size]
                m, limit = len(one), best[one]
                h = _toward(graph, criterion, heuristic, of["tx"][one], of["ty"][one], int((of["vavg"] if heuristic == "average" else of["vmax"])[0]), weight)
                at = np.searchsorted(graph.ids, of["node"][rows])
                work.run(at, h=h, trip=trip[rows] - a, cost=of["g"][rows], limit=limit)
                g = work.g[: m * work.n].reshape(m, work.n)
                if count:
                    who, v = np.nonzero((g < waves.NONE) & (graph.parts == own))
                    opened = g[who, v] + h(v, who) < limit[who]
                    found.append((ids[a : a + m], np.bincount(who[opened], minlength=m)))
                else:
                    who, v = np.nonzero(g[:, away] < waves.NONE)
                    v = away[v]
                    goal = np.minimum(np.searchsorted(graph.ids, of["t"][one]), work.n - 1)
                    here = np.flatnonzero((graph.ids[goal] == of["t"][one]) & (graph.parts[goal] == own))
                    here = here[g[here, goal[here]] < waves.NONE]
                    who, v = np.concatenate([who, here]), np.concatenate([v, goal[here]])
                    cost = g[who, v]
                    f = cost + h(v, who)
                    keep = np.flatnonzero(f < limit[who])
                    who, v, cost, f = who[keep], v[keep], cost[keep], f[keep]
                    root = v.copy()
                    more = np.arange(len(v))
                    while len(more):
                        arc = work.arc[who[more] * work.n + root[more]]
                        more, arc = more[arc >= 0], arc[arc >= 0]
                        root[more] = sources[arc]
                    now = np.zeros(m * work.n, bool)
                    now[(trip[rows] - a) * work.n + at] = of["now"][rows]
                    keep = np.flatnonzero(now[who * work.n + root] & (root != v))
                    who, v = who[keep], v[keep]
                    found.append((ids[a + who], graph.ids[v], graph.parts[v], cost[keep], f[keep], graph.ids[root[keep]], np.full(len(keep), own)))
                work.clear(m)
        columns = [np.concatenate(c) for c in zip(*found)] if found else [[]] * len(names)
        return pa.table({c: pa.array(v, pa.int64()) for c, v in zip(names, columns)})

    return run


def _toward(graph, criterion: str, heuristic: str, tx, ty, speed: int, weight: tuple[int, int]):
    """waves.estimates for targets that the part may not hold."""
    import numpy as np

    def h(v, trip):
        if heuristic == "zero":
            return np.zeros(len(v), np.int64)
        dx, dy = tx[trip] - graph.x[v], ty[trip] - graph.y[v]
        out = np.floor(10 * np.sqrt((dx * dx + dy * dy).astype(np.float64))).astype(np.int64)
        if criterion != "distance":
            out = 36 * out // (10 * speed)
        return out * weight[0] // weight[1]

    return h


def _pieces(left, right):
    """The nodes after root up to node of a cheapest way between them within the part."""
    import numpy as np
    import pyarrow as pa

    found = []
    if left.num_rows and right.num_rows:
        graph = _graph(right)
        s, t = (np.searchsorted(graph.ids, left.column(c).to_numpy()) for c in ("root", "node"))
        trip, pos = left.column("trip_id").to_pylist(), left.column("pos").to_pylist()
        for work, own in waves.groups(graph, "distance", s, t):
            work.run(s[own], t[own])
            found += [(trip[i], pos[i], work.path(j, int(s[i]), int(t[i]))[1:]) for j, i in enumerate(own.tolist())]
            work.clear(len(own))
    columns = list(zip(*found)) or [[], [], []]
    return pa.table({"trip_id": pa.array(columns[0], pa.int64()), "pos": pa.array(columns[1], pa.int64()), "nodes": pa.array(columns[2], pa.list_(pa.int64()))})


def results(labels: DataFrame, trips: DataFrame, criterion: str) -> DataFrame:
    goals = trips.select("trip_id", F.col("t").alias("node"))
    final = labels.join(goals, ["trip_id", "node"]).select("trip_id", F.col("g").alias("cost"))
    explored = labels.where("not open").groupBy("trip_id").agg(F.count("*").alias("explored"))
    out = trips.select("trip_id", "s", "t").join(final, "trip_id", "left").join(explored, "trip_id", "left").join(paths(labels, goals), "trip_id", "left")
    status = F.when(F.col("cost").isNull(), "unreachable").otherwise("found")
    none = F.array().cast("array<long>")
    return out.select("trip_id", "s", "t", F.lit(criterion).alias("criterion"), status.alias("status"), "cost", F.coalesce("explored", F.lit(0)).alias("explored"), F.coalesce("path", none).alias("path"))


def paths(labels: DataFrame, goals: DataFrame, doublings: int = 4) -> DataFrame:
    """trip_id, path (start to goal) of the goals (trip_id, node) that have a label (trip_id, node, parent).

    Every label's chain of 2^doublings parents is put together first, so that as many steps of a path are taken in one round.
    """
    start = F.when(F.col("parent").isNull(), F.array().cast("array<long>")).otherwise(F.array("parent"))
    chain = labels.select("trip_id", "node", start.alias("steps"), F.col("parent").alias("top"))
    for _ in range(doublings):
        above = chain.select("trip_id", F.col("node").alias("top"), F.col("steps").alias("more"), F.col("top").alias("next_top"))
        chain = written(chain.join(above, ["trip_id", "top"], "left").select("trip_id", "node", F.when(F.col("more").isNull(), F.col("steps")).otherwise(F.concat("steps", "more")).alias("steps"), F.col("next_top").alias("top")), "chains")
    here = goals.join(labels.select("trip_id", "node"), ["trip_id", "node"]).select("trip_id", F.col("node").alias("at"), F.array("node").alias("path"))
    done = None
    while True:
        grown = here.join(chain.withColumnRenamed("node", "at"), ["trip_id", "at"]).select("trip_id", F.col("top").alias("at"), F.concat("path", "steps").alias("path"))
        grown = written(grown, "paths")
        over = grown.where("at is null").select("trip_id", F.reverse("path").alias("path"))
        done = over if done is None else done.unionByName(over)
        here = grown.where("at is not null")
        if here.isEmpty():
            return done
