"""Further registered queries: index tables, segment predicates, variants of estimates, costs and engines, raster ways, and timings.

All read whole tables. Oracles are DuckDB SQL from the definitions; timings and counters that depend on the run have none.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .catalogue import SETS, World, _costs, _plan, heuristic_bounds
from .catalogue import oracle_sql as catalogue_sql
from .functions import geometry as geo
from .operators import grid, local_search, obstacles, raster, tiled
from .operators.graph import build_arcs, usable_arcs
from .operators.lexicographic import lexicographic as lexicographic_routes
from .operators.piece_grid import blocked_roads_packed
from .plans import experiments, oracles, planner, sql_surface
from .sources import tables
from .sources.shared import written

DENSITIES = (1.0, 3.0, 10.0, 30.0)
REACH = 3


def arc_weights(spark, sf_dir):
    return build_arcs(tables.roads(spark, sf_dir)).select("road_id", "len", "time").distinct()


def arcs_union(spark, sf_dir):
    """The arcs as a union of both directions."""
    roads = tables.roads(spark, sf_dir).select("road_id", "a", "b", "oneway")
    there = roads.where("oneway >= 0").select(F.col("a").alias("src"), F.col("b").alias("dst"), "road_id")
    back = roads.where("oneway <= 0").select(F.col("b").alias("src"), F.col("a").alias("dst"), "road_id")
    return there.unionByName(back)


def polyline_length_hof(spark, sf_dir):
    return tables.roads(spark, sf_dir).select("road_id", geo.polyline_length(F.col("pts")).alias("len"))


def grid_index_counts(spark, sf_dir):
    index = World(spark, sf_dir).index("O2", keep=True)
    return index.cells.groupBy("gx", "gy").agg(F.count("*").alias("n"), F.countDistinct("poly_id").alias("polygons"))


def _pieces(w: World) -> DataFrame:
    return geo.explode_segments(w.roads, "road_id")


def _met(w: World) -> DataFrame:
    return grid.probe(_pieces(w), w.index("O2", cover="bbox")).select("road_id", "j", "poly_id", "side_id", *geo.ENDS, *(f"o_{c}" for c in geo.ENDS)).distinct()


def grid_probe_candidates(spark, sf_dir):
    return _met(World(spark, sf_dir)).groupBy("road_id").agg(F.count("*").alias("candidates"))


def range_join_cells(spark, sf_dir):
    """Pieces and sides whose boxes overlap: a two-dimensional range join, reduced to an equi-join on cells."""
    return _met(World(spark, sf_dir)).where(geo.boxes_overlap(geo.ends(), geo.ends("o_"))).groupBy("road_id").agg(F.count("*").alias("overlaps"))


def segments_intersect_pairs(spark, sf_dir):
    return _met(World(spark, sf_dir)).where(geo.segments_intersect(geo.ends(), geo.ends("o_"))).select("road_id", "j", "poly_id", "side_id")


def bbox_filter(spark, sf_dir):
    """Road pieces whose box meets the box of O2's grid."""
    w = World(spark, sf_dir)
    box = grid.grid_spec(w.sides("O2")).select(*(F.col(a).alias(f"o_{b}") for a, b in zip(("x0", "y0", "x9", "y9"), geo.ENDS)))
    return _pieces(w).crossJoin(F.broadcast(box)).where(geo.boxes_overlap(geo.ends(), geo.ends("o_"))).select("road_id", "j")


def blocked_roads_solid(spark, sf_dir):
    w = World(spark, sf_dir)
    return obstacles.blocked_roads(w.roads, w.index("O2"), solid=True)


def density_sweep(spark, sf_dir):
    """Per target density on O3: cells per axis and blocked roads, which must not change."""
    w, out = World(spark, sf_dir), None
    for d in DENSITIES:
        index = w.index("O3", per_cell=d)
        row = obstacles.blocked_roads(w.roads, index).agg(F.count("*").alias("blocked")).crossJoin(index.spec.select("g")).select(F.lit(int(d)).alias("per_cell"), "g", "blocked")
        out = row if out is None else out.unionByName(row)
    return out


def road_profile_q(spark, sf_dir):
    """Sizes of the larger map."""
    nodes, roads = tables.nodes(spark, sf_dir, "Q"), tables.roads(spark, sf_dir, "Q")
    arcs = build_arcs(roads).agg(F.count("*").alias("arcs"), F.sum("len").alias("total"))
    return nodes.agg(F.count("*").alias("nodes"), F.sum("x").alias("sum_x")).crossJoin(roads.agg(F.count("*").alias("roads"), F.sum(F.size("pts") - 1).alias("segments"))).crossJoin(arcs)


def heuristic_tightness(spark, sf_dir):
    """Straight-line estimate over the cost of the trip, without obstacles."""
    w = World(spark, sf_dir)
    found = w.free_costs().where("cost > 0").select("trip_id", "cost")
    return heuristic_bounds(spark, sf_dir).join(found, "trip_id").select("trip_id", F.round(F.col("h_distance") / F.col("cost"), 6).alias("tightness"))


def roads_tested_lazy(spark, sf_dir):
    """Roads each trip's search asked the index about, against all roads."""
    w = World(spark, sf_dir)
    found = planner.plan(w.trips, w.nodes, w.roads, w.sides("O3"), blocking="lazy")
    return found.select("trip_id", "explored", "tested").crossJoin(F.broadcast(w.roads.agg(F.count("*").alias("roads"))))


def routes_eager(spark, sf_dir):
    return _costs(_plan(spark, sf_dir, blocking="eager"))


def landmark_bounds(spark, sf_dir):
    """Best bound of each trip from the costs from and to the outermost nodes along both diagonals."""
    w = World(spark, sf_dir)
    arcs = written(build_arcs(w.roads), "arcs")
    keys = (F.col("x") + F.col("y"), -F.col("x") - F.col("y"), F.col("x") - F.col("y"), F.col("y") - F.col("x"))
    ends = w.nodes.agg(*(F.min(F.struct(k.alias("k"), "node_id")).alias(f"c{i}") for i, k in enumerate(keys)))
    corners = written(ends.select(F.explode(F.array(*(F.col(f"c{i}.node_id") for i in range(4)))).alias("s")).distinct(), "corners")
    back = arcs.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "road_id", "len", "time")
    bound = None
    for sign, side in ((1, arcs), (-1, back)):
        reach = written(local_search.sssp(corners, local_search.pack(w.nodes, side)), "landmarks")
        at = lambda c: reach.select("src", F.col("node_id").alias(c), F.col("g").alias(f"g_{c}"))  # noqa: B023, E731
        rows = w.trips.join(at("s"), "s").join(at("t"), ["src", "t"]).select("trip_id", (sign * (F.col("g_t") - F.col("g_s"))).alias("h"))
        bound = rows if bound is None else bound.unionByName(rows)
    best = bound.groupBy("trip_id").agg(F.max("h").alias("h"))
    return w.trips.join(best, "trip_id", "left").select("trip_id", F.greatest(F.coalesce("h", F.lit(0)), F.lit(0)).cast("long").alias("h_landmark"))


def landmark_costs(spark, sf_dir):
    return _costs(_plan(spark, sf_dir, heuristic="landmark"))


def lex_cost(spark, sf_dir):
    """Trip sets by length on roads that O2 blocks, then climb (in cents of the retail price), then length."""
    import numpy as np

    w = World(spark, sf_dir)
    chosen = written(w.trip_sets().select("trip_id", "s", "t").distinct(), "chosen")
    z = F.round(F.col("p_retailprice") * 100).cast("long")
    height = tables.read(spark, sf_dir, "part").select(F.col("p_partkey").alias("k"), F.coalesce(z, F.lit(0)).alias("z"), z.isNotNull().alias("known"))
    graph = w.prepared.graph
    height = local_search.columns(height, ("k", "z", "known"))  # a row a node of the packed graph
    order = np.argsort(height["k"], kind="stable")
    z, known = height["z"][order].astype(np.int64), height["known"][order] > 0
    src, crossed = graph.sources(), local_search.columns(blocked_roads_packed(w.prepared.roads, w.index("O2")), ("road_id",))["road_id"]
    climb = np.where(known[src] & known[graph.dst], np.maximum(z[graph.dst] - z[src], 0), 0)
    return lexicographic_routes(chosen, graph.with_extra(forbidden=np.where(np.isin(graph.road, crossed), graph.len, 0), climb=climb))


def tiled_costs(spark, sf_dir):
    w = World(spark, sf_dir)
    chosen = written(w.trip_sets().select("trip_id", "s", "t").distinct(), "chosen")
    arcs = written(usable_arcs(build_arcs(w.roads), blocked_roads_packed(w.roads, w.index("O2"))), "arcs")
    return _costs(tiled.search(chosen, w.nodes, arcs, "distance", planner.speeds_of(w.roads)))


def recursive_costs(spark, sf_dir):
    """The close trips by a recursive query, bounded by their cost."""
    w = World(spark, sf_dir)
    close = written(w.trip_sets().where("set = 'close'").select("trip_id", "s", "t", F.col("cost").alias("bound")), "close")
    return sql_surface.recursive_costs(close, w.nodes, build_arcs(w.prepared.roads))


def _raster(way):
    def query(spark, sf_dir):
        index = World(spark, sf_dir).index("O2", cover="bbox")
        nodes, arcs = way(index)
        ends = F.expr("array(struct(1L as trip_id, 0L as s, g * g - 1 as t), struct(2L as trip_id, g - 1 as s, g * (g - 1) as t), struct(3L as trip_id, (g div 2) * g as s, (g div 2) * g + g - 1 as t), struct(4L as trip_id, g div 2 as s, g * (g - 1) + g div 2 as t))")
        trips = index.spec.select(F.explode(ends).alias("e")).select("e.*", F.lit("distance").alias("criterion"))
        return _costs(local_search.search(trips, local_search.pack(nodes, written(arcs, "raster")), (1, 1), "zero"))

    return query


def step_timings(spark, sf_dir):
    return experiments.step_times(World(spark, sf_dir), SETS)


def serial_vs_parallel(spark, sf_dir):
    w = World(spark, sf_dir)
    return experiments.serial_and_parallel(w, w.trips)


def queries() -> dict:
    named = (
        arc_weights, arcs_union, polyline_length_hof, grid_index_counts, grid_probe_candidates, range_join_cells, segments_intersect_pairs, bbox_filter, blocked_roads_solid, density_sweep, road_profile_q, heuristic_tightness,
        roads_tested_lazy, routes_eager, landmark_bounds, landmark_costs, lex_cost, tiled_costs, recursive_costs, step_timings, serial_vs_parallel,
    )
    return {f.__name__: f for f in named} | {"raster_fewest_cells": _raster(raster.fewest_cells), "raster_safest": _raster(lambda index: raster.safest(index, REACH))}


def oracle_sql() -> dict:
    o = oracles
    sql, blocked = o.sql, o.blocked
    out: dict[str, str] = {}
    out["arc_weights"] = sql(select="SELECT DISTINCT road_id, len, time FROM ar")
    out["arcs_union"] = sql(select="SELECT src, dst, road_id FROM ar")
    out["polyline_length_hof"] = sql(select="SELECT road_id, len FROM ln")
    spec = "gs AS (" + o.GRID.format("o2s") + ")"
    box = o.cells("oc", "o2s", "poly_id, side_id")
    exact = o.EXACT.replace("o3s", "o2s")
    out["grid_index_counts"] = sql(o.sides("O2"), spec, exact, select="SELECT gx, gy, count(*) AS n, count(DISTINCT poly_id) AS polygons FROM ex GROUP BY gx, gy")
    met = [o.sides("O2"), spec, box, o.cells("rc", "sg", "road_id, j"), "mt AS (SELECT DISTINCT r.road_id, r.j, o.poly_id, o.side_id FROM rc r JOIN oc o USING (gx, gy))"]
    out["grid_probe_candidates"] = sql(*met, select="SELECT road_id, count(*) AS candidates FROM mt GROUP BY road_id")
    boxes = " AND ".join(f"greatest(s.{v}1, s.{v}2) >= least(o.{v}1, o.{v}2) AND greatest(o.{v}1, o.{v}2) >= least(s.{v}1, s.{v}2)" for v in "xy")
    out["range_join_cells"] = sql(o.sides("O2"), select=f"SELECT s.road_id, count(*) AS overlaps FROM sg s JOIN o2s o ON {boxes} GROUP BY s.road_id")
    out["segments_intersect_pairs"] = sql(o.sides("O2"), select=f"SELECT s.road_id, CAST(s.j AS INTEGER) AS j, o.poly_id, o.side_id FROM sg s JOIN o2s o ON {o.meet('s', 'o')}")
    out["bbox_filter"] = sql(o.sides("O2"), spec, select="SELECT road_id, CAST(j AS INTEGER) AS j FROM sg, gs WHERE greatest(x1, x2) >= x0 AND least(x1, x2) <= x9 AND greatest(y1, y2) >= y0 AND least(y1, y2) <= y9")
    inside = "SELECT p.road_id, p.j, poly_id FROM pts p JOIN o2s ON (y1 > p.y) <> (y2 > p.y) AND (p.x - x1) * (y2 - y1) * sign(y2 - y1) < (p.y - y1) * (x2 - x1) * sign(y2 - y1) GROUP BY ALL HAVING count(*) % 2 = 1"
    out["blocked_roads_solid"] = sql(blocked("O2"), select=f"SELECT road_id FROM o2b UNION SELECT road_id FROM ({inside})")
    out["density_sweep"] = sql(blocked("O3"), select="SELECT CAST(d AS INTEGER) AS per_cell, greatest(1, CAST(floor(sqrt(n / d)) AS BIGINT)) AS g, (SELECT count(*) FROM o3b) AS blocked FROM (SELECT count(*) AS n FROM o3s), (VALUES (1.0), (3.0), (10.0), (30.0)) v(d)")
    out["road_profile_q"] = """WITH m AS (SELECT count(*) AS n, CAST(ceil(sqrt(count(*))) AS BIGINT) AS w FROM orders),
      pt AS (SELECT o_orderkey AS k, n, w, 10000 * (o_orderkey % w) + 100 * day(o_orderdate) AS x, 10000 * (o_orderkey // w) + 100 * (1 + o_custkey % 40) AS y, o_orderpriority = '1-URGENT' AS diagonal, o_orderstatus = 'P' AND o_orderkey % 2 = 0 AS oneway FROM orders, m),
      rd AS (SELECT 4 * p.k + kind AS road_id, p.k AS a, kind, p.oneway, p.x, p.y, q.x AS xb, q.y AS yb, CASE WHEN p.k % 8 = 0 THEN 4 ELSE 3 END AS nseg FROM pt p, (VALUES (0), (1), (2)) t(kind), pt q
        WHERE q.k = p.k + CASE kind WHEN 0 THEN 1 WHEN 1 THEN p.w ELSE p.w + 1 END AND (kind = 1 OR p.k % p.w < p.w - 1) AND (kind < 2 OR p.diagonal)),
      pts AS (SELECT road_id, j, oneway, (x * (nseg - j) + xb * j) // nseg + CASE WHEN j IN (0, nseg) THEN 0 ELSE 100 * ((31 * a + 17 * j + 7 * kind) % 11 - 5) END AS x,
        (y * (nseg - j) + yb * j) // nseg + CASE WHEN j IN (0, nseg) THEN 0 ELSE 100 * ((13 * a + 29 * j + 5 * kind) % 11 - 5) END AS y FROM rd, (SELECT unnest(range(5)) AS j) WHERE j <= nseg),
      sg AS (SELECT p.road_id, p.oneway, CAST(ceil(10 * sqrt(CAST((q.x - p.x) * (q.x - p.x) + (q.y - p.y) * (q.y - p.y) AS DOUBLE))) AS BIGINT) AS len FROM pts p JOIN pts q ON q.road_id = p.road_id AND q.j = p.j + 1)
      SELECT (SELECT count(*) FROM pt) AS nodes, (SELECT CAST(sum(x) AS BIGINT) FROM pt) AS sum_x, (SELECT count(*) FROM rd) AS roads, count(*) AS segments, (SELECT CAST(sum(CASE WHEN oneway THEN 1 ELSE 2 END) AS BIGINT) FROM rd) AS arcs,
        CAST(sum(len * CASE WHEN oneway THEN 1 ELSE 2 END) AS BIGINT) AS total FROM sg"""
    line = "CAST(floor(10 * sqrt(CAST((q.x - p.x) * (q.x - p.x) + (q.y - p.y) * (q.y - p.y) AS DOUBLE))) AS BIGINT)"
    out["heuristic_tightness"] = sql(*o.costs(None, "distance"), select=f"SELECT trip_id, round({line} / g, 6) AS tightness FROM tr JOIN dd ON dd.s = tr.s AND dd.node = tr.t JOIN pt p ON p.k = tr.s JOIN pt q ON q.k = tr.t WHERE g > 0")
    out["routes_eager"] = out["landmark_costs"] = sql(*o.costs("O3", "distance"), select=o.COST_ROWS)
    corner = "cn AS (" + " UNION ".join(f"(SELECT k AS s FROM pt ORDER BY {e}, k LIMIT 1)" for e in ("x + y", "-x - y", "x - y", "y - x")) + ")"
    both = "a0 AS MATERIALIZED (SELECT 0 AS c, src, dst, len AS w FROM ar UNION ALL SELECT 1, dst, src, len FROM ar)"
    out["landmark_bounds"] = sql(o.TRIPS, corner, "s0 AS (SELECT c, s FROM cn, (VALUES (0), (1)) v(c))", both, o.relax("d0", "s0", "a0"),
      select="SELECT trip_id, CAST(greatest(0, coalesce(max(CASE a.c WHEN 0 THEN b.g - a.g ELSE a.g - b.g END), 0)) AS BIGINT) AS h_landmark FROM tr LEFT JOIN (d0 a JOIN d0 b ON b.c = a.c AND b.s = a.s) ON a.node = tr.s AND b.node = tr.t GROUP BY trip_id")
    lex = """aw AS MATERIALIZED (SELECT 0 AS c, src, dst, CAST(CASE WHEN road_id IN (SELECT road_id FROM o2b) THEN len ELSE 0 END AS HUGEINT) * 1000000000000000000000000 + CAST(greatest(0, zb - za) AS HUGEINT) * 1000000000000 + len AS w
      FROM ar JOIN (SELECT p_partkey AS ka, CAST(round(p_retailprice * 100) AS BIGINT) AS za FROM part) ON ka = src JOIN (SELECT p_partkey AS kb, CAST(round(p_retailprice * 100) AS BIGINT) AS zb FROM part) ON kb = dst)"""
    relaxed = o.relax("dx", "s1", "aw").replace("CAST(0 AS BIGINT)", "CAST(0 AS HUGEINT)").replace("AS BIGINT) FROM dx", "AS HUGEINT) FROM dx")
    out["lex_cost"] = sql(o.SETS, blocked("O2"), "s1 AS (SELECT DISTINCT 0 AS c, s FROM ts)", lex, relaxed,
      select="""SELECT DISTINCT trip_id, ts.s, ts.t, CASE WHEN g IS NULL THEN 'unreachable' ELSE 'found' END AS status, CAST(g // 1000000000000000000000000 AS BIGINT) AS forbidden, CAST(g // 1000000000000 % 1000000000000 AS BIGINT) AS climb, CAST(g % 1000000000000 AS BIGINT) AS len
      FROM ts LEFT JOIN dx ON dx.s = ts.s AND dx.node = ts.t""")  # fmt: skip
    out["tiled_costs"] = catalogue_sql()["frontier_costs"]
    out["recursive_costs"] = sql(o.SETS, select="SELECT trip_id, cost FROM ts WHERE set = 'close'")
    free = "fr AS MATERIALIZED (SELECT gx, gy, g, gy * g + gx AS k FROM (SELECT gx, unnest(range(g)) AS gy, g FROM (SELECT unnest(range(g)) AS gx, g FROM gs)) u WHERE NOT EXISTS (SELECT 1 FROM oc WHERE oc.gx = u.gx AND oc.gy = u.gy))"
    near = f"nr AS MATERIALIZED (SELECT f.*, coalesce(least({REACH} + 1, min(greatest(abs(f.gx - c.gx), abs(f.gy - c.gy)))), {REACH} + 1) AS away FROM fr f LEFT JOIN (SELECT DISTINCT gx, gy FROM oc) c ON abs(f.gx - c.gx) <= {REACH} AND abs(f.gy - c.gy) <= {REACH} GROUP BY ALL)"
    trips = "rt AS (SELECT trip_id, s, t FROM (SELECT unnest([{'trip_id': 1, 's': 0, 't': g * g - 1}, {'trip_id': 2, 's': g - 1, 't': g * (g - 1)}, {'trip_id': 3, 's': (g // 2) * g, 't': (g // 2) * g + g - 1}, {'trip_id': 4, 's': g // 2, 't': g * (g - 1) + g // 2}], recursive := true) FROM gs))"
    for name, cost in (("raster_fewest_cells", "1"), ("raster_safest", f"1 + 10000 * ({REACH} + 1 - b.away)")):
        steps = f"ra AS MATERIALIZED (SELECT 0 AS c, a.k AS src, b.k AS dst, CAST({cost} AS BIGINT) AS w FROM nr a JOIN nr b ON abs(a.gx - b.gx) + abs(a.gy - b.gy) = 1)"
        starts = "r0 AS (SELECT DISTINCT 0 AS c, s FROM rt WHERE s IN (SELECT k FROM fr))"
        out[name] = sql(o.sides("O2"), spec, box, free, near, trips, steps, starts, o.relax("dr", "r0", "ra"),
          select="SELECT CAST(trip_id AS BIGINT) AS trip_id, CAST(rt.s AS BIGINT) AS s, CAST(rt.t AS BIGINT) AS t, CASE WHEN g IS NULL THEN 'unreachable' ELSE 'found' END AS status, g AS cost FROM rt LEFT JOIN dr ON dr.s = rt.s AND dr.node = rt.t")
    return out
