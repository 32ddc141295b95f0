"""Registered queries of the route engine and the SQL that checks them."""

from __future__ import annotations

from functools import cached_property

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import geometry as geo
from .functions.heuristics import estimate
from .operators import frontier, grid, local_search, obstacles
from .operators.graph import adjacency, build_arcs, usable_arcs
from .operators.piece_grid import blocked_roads_packed
from .plans import measures, oracles, planner, workloads
from .sources import tables
from .sources.shared import written
from .streaming import pings

SETS = ("O1", "O2", "O3", "O4")


class World:
    """The derived tables of one folder."""

    def __init__(self, spark: SparkSession, sf_dir: str, trips: int = tables.TRIPS):
        self.spark, self.dir = spark, sf_dir
        self.nodes, self.roads, self.trips = tables.nodes(spark, sf_dir), tables.roads(spark, sf_dir), tables.candidate_trips(spark, sf_dir, trips)

    def sides(self, name: str) -> DataFrame:
        return tables.obstacles(self.spark, self.dir, name)

    def index(self, name: str, **options) -> grid.GridIndex:
        return grid.build_index(self.sides(name), **options)

    def events(self) -> DataFrame:
        return tables.read(self.spark, self.dir, "events")

    def n(self) -> int:
        return tables.read(self.spark, self.dir, "part").count()

    @cached_property
    def prepared(self) -> planner.Prepared:
        return planner.Prepared(self.nodes, self.roads)

    def free_costs(self) -> DataFrame:
        """Written, as trip sets read it twice and their parts again."""
        return written(self.prepared.search(self.trips).select("trip_id", "s", "t", "cost"), "free-costs")

    def trip_sets(self) -> DataFrame:
        return workloads.trip_sets(self.free_costs())


def _costs(result: DataFrame) -> DataFrame:
    return result.select("trip_id", "s", "t", "status", "cost")


def _plan(spark, sf_dir, name="O3", trips=tables.TRIPS, **options) -> DataFrame:
    w = World(spark, sf_dir, trips)
    return planner.plan(w.trips, w.nodes, w.roads, w.sides(name) if name else None, **options)


def dataset_profile(spark, sf_dir):
    w = World(spark, sf_dir)
    count = lambda df, name, what: df.select(F.lit(name).alias("dataset"), F.lit(what).alias("what"), what_count).groupBy("dataset", "what").agg(F.sum("n").alias("n"))
    what_count = F.lit(1).cast("long").alias("n")
    out = count(w.nodes, "map", "nodes").unionByName(count(w.roads, "map", "roads")).unionByName(count(geo.explode_segments(w.roads, "road_id"), "map", "segments"))
    for name in SETS:
        out = out.unionByName(count(w.sides(name), name, "sides")).unionByName(count(w.sides(name).select("poly_id").distinct(), name, "polygons"))
    return out


def road_nodes(spark, sf_dir):
    return tables.nodes(spark, sf_dir)


def road_polylines(spark, sf_dir):
    total = lambda c: F.aggregate("pts", F.lit(0).cast("long"), lambda s, p: s + p[c]).alias(f"sum_{c}")
    return tables.roads(spark, sf_dir).select("road_id", "a", "b", "kind", "oneway", "speed", F.size("pts").alias("n_pts"), total("x"), total("y"), geo.polyline_length(F.col("pts")).alias("len"))


def build_arcs_query(spark, sf_dir):
    return build_arcs(tables.roads(spark, sf_dir))


def adjacency_degree(spark, sf_dir):
    return adjacency(build_arcs(tables.roads(spark, sf_dir))).select("src", F.size("nbrs").cast("long").alias("degree"), F.col("nbrs")[0]["dst"].alias("first_dst"))


def grid_spec(spark, sf_dir):
    return grid.grid_spec(tables.obstacles(spark, sf_dir, "O3"))


def _cell_counts(spark, sf_dir, cover):
    return World(spark, sf_dir).index("O3", cover=cover).cells.groupBy("gx", "gy").agg(F.count("*").alias("n"))


def grid_assign_bbox(spark, sf_dir):
    return _cell_counts(spark, sf_dir, "bbox")


def grid_assign_exact(spark, sf_dir):
    return _cell_counts(spark, sf_dir, "exact")


def grid_density(spark, sf_dir):
    return grid.density(World(spark, sf_dir).index("O3", cover="bbox"))


def grid_filter_selectivity(spark, sf_dir):
    w = World(spark, sf_dir)
    return obstacles.selectivity(w.roads, w.index("O3", cover="bbox"))


def index_roundtrip(spark, sf_dir):
    from uuid import uuid4

    from .sources.shared import shared_dir

    w, path = World(spark, sf_dir), f"{shared_dir(spark)}/routegrid/index-{uuid4().hex}"
    grid.save_index(w.index("O3"), path)
    return obstacles.blocked_roads(w.roads, grid.load_index(spark, path))


def _blocked(name, **options):
    mode = options.pop("mode", "closed")

    def query(spark, sf_dir):
        w = World(spark, sf_dir)
        return obstacles.blocked_roads(w.roads, w.index(name, **options), mode)

    return query


def blocked_roads_bruteforce(spark, sf_dir):
    w = World(spark, sf_dir)
    return obstacles.blocked_roads_bruteforce(w.roads, w.sides("O2"))


def blocked_roads_planned(spark, sf_dir):
    w = World(spark, sf_dir)
    return obstacles.plan_blocking(w.roads, w.sides("O1"))


def blocked_intersect(spark, sf_dir):
    return _blocked("O2")(spark, sf_dir).intersect(_blocked("O3")(spark, sf_dir))


def blocked_except(spark, sf_dir):
    return _blocked("O3")(spark, sf_dir).exceptAll(_blocked("O2")(spark, sf_dir))


def crossing_counts(spark, sf_dir):
    w = World(spark, sf_dir)
    return obstacles.crossing_counts(w.roads, w.index("O2"))


def segment_intersections_embeddings(spark, sf_dir):
    segs = tables.irregular_segments(spark, sf_dir)
    pairs = grid.intersecting_pairs(segs, segs, "id", "id", count=True)
    return pairs.select(F.col("ka").alias("id"), F.col("n").alias("crossed"))


def overlay_polygon_pairs(spark, sf_dir):
    w = World(spark, sf_dir)
    return grid.overlay_counts(w.sides("O2"), w.sides("O3"))


def nodes_inside_obstacles(spark, sf_dir):
    w = World(spark, sf_dir)
    return obstacles.nodes_inside(w.nodes, w.sides("O3"))


def orientation_signs(spark, sf_dir):
    pts = F.col("pts")
    at = lambda i, c: pts[i][c]
    sign = geo.orient(at(0, "x"), at(0, "y"), at(1, "x"), at(1, "y"), at(2, "x"), at(2, "y"))
    return tables.roads(spark, sf_dir).select("road_id", sign.alias("sign"))


def heuristic_bounds(spark, sf_dir, trips=tables.TRIPS):
    w = World(spark, sf_dir, trips)
    place = w.nodes
    df = w.trips.join(place.toDF("s", "x", "y"), "s").join(place.toDF("t", "tx", "ty"), "t").crossJoin(F.broadcast(planner.speeds_of(w.roads)))
    h = lambda c, k: estimate(c, k, *(F.col(v) for v in ("x", "y", "tx", "ty", "vmax", "vavg")))
    return df.select("trip_id", h("distance", "straight").alias("h_distance"), h("time", "straight").alias("h_time"), h("time", "average").alias("h_average"))


def _route(**options):
    def query(spark, sf_dir, trips=tables.TRIPS):
        return _costs(_plan(spark, sf_dir, trips=trips, **options))

    return query


def plan_both_criteria(spark, sf_dir, trips=tables.TRIPS):
    return _plan(spark, sf_dir, trips=trips, criterion=None).select("trip_id", "criterion", "cost")


def unreachable_trips(spark, sf_dir, trips=tables.TRIPS):
    return _plan(spark, sf_dir, trips=trips).where("status = 'unreachable'").select("trip_id", "s", "t")


def astar_avg_speed_gap(spark, sf_dir):
    w = World(spark, sf_dir)
    ready, trips = w.prepared.without(w.index("O3")), written(w.trips, "trips")
    best, fast = (ready.search(trips, "time", h).select("trip_id", F.col("cost").alias(c), F.col("explored").alias(f"explored_{c}")) for h, c in (("straight", "best"), ("average", "approximate")))
    return best.join(fast, "trip_id").where("best is not null").select("*", F.round((F.col("approximate") - F.col("best")) / F.col("best"), 6).alias("excess"))


def frontier_costs(spark, sf_dir, trips=tables.TRIPS):
    w = World(spark, sf_dir, trips)
    chosen = written(w.trip_sets().select("trip_id", "s", "t").distinct(), "chosen")
    arcs = written(usable_arcs(build_arcs(w.roads), blocked_roads_packed(w.roads, w.index("O2"))), "arcs")
    return frontier.search(chosen, w.nodes, arcs, "distance", planner.speeds_of(w.roads)).select("trip_id", "s", "t", "status", "cost")


def sssp_costs(spark, sf_dir, trips=tables.TRIPS):
    w = World(spark, sf_dir, trips)
    graph = local_search.pack(w.nodes, written(build_arcs(w.roads), "arcs"))
    return local_search.reach(w.trips.select("s"), graph).withColumnRenamed("src", "s")


def path_nodes(spark, sf_dir, trips=tables.TRIPS):
    """Each answer's path, its arcs looked up again: it starts and ends right, uses open arcs only, and costs what was said."""
    w = World(spark, sf_dir, trips)
    arcs = usable_arcs(build_arcs(w.roads), blocked_roads_packed(w.roads, w.index("O3")))
    found = _plan(spark, sf_dir, trips=trips).where("status = 'found'")
    hops = found.where("size(path) > 1").select("trip_id", F.explode(F.expr("transform(sequence(1, size(path) - 1), i -> struct(path[i - 1] as src, path[i] as dst))")).alias("hop")).select("trip_id", "hop.*")
    paid = hops.join(arcs.groupBy("src", "dst").agg(F.min("len").alias("len")), ["src", "dst"]).groupBy("trip_id").agg(F.count("*").alias("hops"), F.sum("len").alias("paid"))
    right = (F.element_at("path", 1) == F.col("s")) & (F.element_at("path", -1) == F.col("t")) & (F.col("hops") == F.size("path") - 1)
    return found.join(paid, "trip_id").where(right).select("trip_id", F.col("paid").alias("cost"))


def path_running_cost(spark, sf_dir, trips=tables.TRIPS):
    """Running cost along the answers of the close trips: last position and total of each."""
    from pyspark.sql import Window

    w = World(spark, sf_dir, trips)
    close = w.trip_sets().where("set = 'close'").select("trip_id", "s", "t")
    found = planner.plan(close, w.nodes, w.roads, criterion="distance")
    arcs = build_arcs(w.roads).groupBy("src", "dst").agg(F.min("len").alias("len"))
    hops = found.select("trip_id", F.posexplode(F.expr("transform(sequence(1, size(path) - 1), i -> struct(path[i - 1] as src, path[i] as dst))")).alias("pos", "hop")).select("trip_id", "pos", "hop.*").join(arcs, ["src", "dst"])
    order = Window.partitionBy("trip_id").orderBy("pos").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return hops.withColumn("so_far", F.sum("len").over(order)).groupBy("trip_id").agg(F.max("so_far").alias("cost"))


def trips_candidates(spark, sf_dir, trips=tables.TRIPS):
    return tables.candidate_trips(spark, sf_dir, trips)


def _set(name):
    return lambda spark, sf_dir, trips=tables.TRIPS: World(spark, sf_dir, trips).trip_sets().where(F.col("set") == name).select("trip_id", "s", "t", "cost", F.col("rank").cast("long").alias("rank"))


def trip_ntiles(spark, sf_dir, trips=tables.TRIPS):
    from pyspark.sql import Window

    found = World(spark, sf_dir, trips).free_costs().where("cost is not null")
    return found.select("trip_id", F.ntile(3).over(Window.partitionBy(F.lit(1)).orderBy("cost", "trip_id")).cast("long").alias("third"))


def matrix(spark, sf_dir, trips=tables.TRIPS) -> DataFrame:
    """obstacles, trip_set, criterion, trip_id, cost for 4 obstacle sets, 3 trip sets of 20, 2 criteria."""
    w = World(spark, sf_dir, trips)
    sets = written(w.trip_sets().select("set", "trip_id", "s", "t"), "trip-sets")
    chosen, out = sets.select("trip_id", "s", "t").distinct(), None
    rings = written(w.sides("O3"), "rings")  # those of O4 as well
    for name in SETS:
        sides = rings if name == "O3" else tables.moved(spark, sf_dir, rings, name) if name == "O4" else w.sides(name)
        rows = w.prepared.without(grid.build_index(sides)).search(chosen, criterion=None).select(F.lit(name).alias("obstacles"), "trip_id", "criterion", "cost", "explored")
        out = rows if out is None else out.unionByName(rows)
    return out.join(sets.select(F.col("set").alias("trip_set"), "trip_id"), "trip_id")


def table_matrix_costs(spark, sf_dir, trips=tables.TRIPS):
    return matrix(spark, sf_dir, trips).groupBy("obstacles", "trip_set", "criterion").agg(F.count("*").alias("trips"), F.count("cost").alias("reachable"), F.sum("cost").alias("total"))


def _report(kind):
    return lambda spark, sf_dir, trips=tables.TRIPS: measures.report(matrix(spark, sf_dir, trips), kind)


def explored_vertices(spark, sf_dir, trips=tables.TRIPS):
    w = World(spark, sf_dir, trips)
    chosen, out = written(w.trip_sets().select("trip_id", "s", "t").distinct(), "trips"), None
    for criterion in ("distance", "time"):
        rows = local_search.explored(chosen, w.prepared.graph, w.prepared.speeds, criterion, ("straight", "zero")).select(F.lit(criterion).alias("criterion"), "heuristic", "trip_id", "explored_strict")
        out = rows if out is None else out.unionByName(rows)
    return out


def heuristic_ablation(spark, sf_dir, trips=tables.TRIPS):
    """Per criterion: nodes every run must settle, summed over the trips, with and without the estimate."""
    rows = explored_vertices(spark, sf_dir, trips)
    value = lambda h: F.sum(F.when(F.col("heuristic") == h, F.col("explored_strict"))).alias(h)
    return rows.groupBy("criterion").agg(value("straight"), value("zero"))


def pings_tumbling(spark, sf_dir):
    w = World(spark, sf_dir)
    return pings.counts(pings.pings(w.events(), w.n()))


def pings_sliding(spark, sf_dir):
    w = World(spark, sf_dir)
    return pings.counts(pings.pings(w.events(), w.n()), "2 hours", "30 minutes")


def pings_sessions(spark, sf_dir):
    w = World(spark, sf_dir)
    return pings.sessions(pings.pings(w.events(), w.n()))


def ping_closure_join(spark, sf_dir):
    w = World(spark, sf_dir)
    n = w.n()
    return pings.at_closures(pings.pings(w.events(), n), pings.closures(w.events(), n))


def ping_last_closure_asof(spark, sf_dir):
    w = World(spark, sf_dir)
    n = w.n()
    return pings.last_closure(pings.pings(w.events(), n), pings.closures(w.events(), n))


def json_props_grid(spark, sf_dir):
    k = F.get_json_object("props", "$.k").cast("long")
    return World(spark, sf_dir).events().groupBy(F.expr("cast(get_json_object(props, '$.k') as bigint) div 10").alias("bucket")).agg(F.count("*").alias("n"), F.sum(k).alias("total"))


def morton_codes(spark, sf_dir):
    cells = World(spark, sf_dir).index("O3", cover="bbox").cells.select("gx", "gy").distinct()
    return cells.select("gx", "gy", geo.morton(F.col("gx"), F.col("gy"), 10).alias("code"))


def wkt_export(spark, sf_dir):
    return tables.roads(spark, sf_dir).select("road_id", geo.to_wkt(F.col("pts")).alias("wkt"))


def geojson_export(spark, sf_dir):
    return tables.roads(spark, sf_dir).select("road_id", geo.to_geojson(F.col("pts")).alias("json"))


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = World(spark, sf_dir)
    median = w.trip_sets().where("set = 'median'").select("trip_id", "s", "t")
    return w.prepared.without(w.index("O3")).search(median, criterion=None).select("trip_id", "s", "t", "criterion", "status", "cost", "explored")


def queries() -> dict:
    named = (
        dataset_profile, road_nodes, road_polylines, adjacency_degree, grid_spec, grid_assign_bbox, grid_assign_exact, grid_density, grid_filter_selectivity, index_roundtrip, blocked_roads_bruteforce, blocked_roads_planned, blocked_intersect,
        blocked_except, crossing_counts, segment_intersections_embeddings, overlay_polygon_pairs, nodes_inside_obstacles, orientation_signs, heuristic_bounds, plan_both_criteria, unreachable_trips, astar_avg_speed_gap, frontier_costs, sssp_costs,
        path_nodes, path_running_cost, trips_candidates, trip_ntiles, table_matrix_costs, explored_vertices, heuristic_ablation, pings_tumbling, pings_sliding, pings_sessions, ping_closure_join, ping_last_closure_asof, json_props_grid, morton_codes,
        wkt_export, geojson_export,
    )
    found = {f.__name__: f for f in named} | {"build_arcs": build_arcs_query}
    found |= {f"blocked_roads_{n.lower()}": _blocked(n) for n in (*SETS, "O4e")} | {"blocked_roads_lambda10": _blocked("O3", per_cell=10.0), "blocked_roads_bbox": _blocked("O3", cover="bbox"), "segments_intersect_proper": _blocked("O3", mode="proper")}
    found |= {
        "astar_cost_distance": _route(), "astar_cost_time": _route(criterion="time"), "dijkstra_cost_distance": _route(heuristic="zero"), "dijkstra_cost_time": _route(criterion="time", heuristic="zero"), "astar_weighted": _route(weight=(1, 2)),
        "routes_lazy": _route(blocking="lazy"), "routes_replan": _route(blocking="replan"), "routes_free": _route(name=None), "routes_far_obstacles": _route(name="O4"), "soft_obstacle_cost": _route(name="O2", soft=(50_000, 25)),
    }
    found |= {f"trips_{n}": _set(n) for n in ("close", "median", "far")} | {f"report_{k}": _report(k) for k in ("grouping_sets", "rollup", "cube")}
    return found


def oracle_sql() -> dict:
    o = oracles
    sql, blocked = o.sql, o.blocked
    out: dict[str, str] = {}
    sets = [o.sides(n) for n in ("O1", "O2")] + [o.sides("O4"), o.sides("O3").rsplit(", o3s AS", 1)[1].join(["o3s AS", ""])]
    profile = ["SELECT 'map' AS dataset, 'nodes' AS what, count(*) AS n FROM pt", "SELECT 'map', 'roads', count(*) FROM rd", "SELECT 'map', 'segments', count(*) FROM sg"]
    for n in SETS:
        profile += [f"SELECT '{n}', 'sides', count(*) FROM {n.lower()}s", f"SELECT '{n}', 'polygons', count(DISTINCT poly_id) FROM {n.lower()}s"]
    out["dataset_profile"] = sql(*sets, select=" UNION ALL ".join(profile))
    out["road_nodes"] = sql(select="SELECT k AS node_id, x, y FROM pt")
    out["road_polylines"] = sql(select="SELECT road_id, a, b, kind, oneway, speed, CAST(nseg + 1 AS INTEGER) AS n_pts, CAST(sum_x AS BIGINT) AS sum_x, CAST(sum_y AS BIGINT) AS sum_y, len FROM rd JOIN ln USING (road_id) JOIN (SELECT road_id, sum(x) AS sum_x, sum(y) AS sum_y FROM pts GROUP BY road_id) USING (road_id)")
    out["build_arcs"] = sql(select="SELECT src, dst, road_id, len, time FROM ar")
    out["adjacency_degree"] = sql(select="SELECT src, count(*) AS degree, min(dst) AS first_dst FROM ar GROUP BY src")
    spec = "gs AS (" + o.GRID.format("o3s") + ")"
    out["grid_spec"] = sql(o.sides("O3"), spec, select="SELECT * FROM gs")
    box = o.cells("oc", "o3s", "poly_id, side_id")
    out["grid_assign_bbox"] = sql(o.sides("O3"), spec, box, select="SELECT gx, gy, count(*) AS n FROM oc GROUP BY gx, gy")
    out["grid_assign_exact"] = sql(o.sides("O3"), spec, o.EXACT, select="SELECT gx, gy, count(*) AS n FROM ex GROUP BY gx, gy")
    out["grid_density"] = sql(o.sides("O3"), spec, box, select="""SELECT g, n_sides, CAST(sum(n) AS BIGINT) AS incidences, count(*) AS nonempty, max(n) AS max_per_cell, round(n_sides / (g * g), 6) AS sides_per_cell,
      round(sum(n) / (g * g), 6) AS incidences_per_cell, round(sum(n) / count(*), 6) AS incidences_per_full_cell FROM (SELECT gx, gy, count(*) AS n FROM oc GROUP BY gx, gy), gs GROUP BY g, n_sides""")  # fmt: skip
    out["grid_filter_selectivity"] = sql(o.sides("O3"), spec, box, o.cells("rc", "sg", "road_id, j"), select=f"""SELECT count(*) AS candidates, CAST(sum(CASE WHEN hit THEN 1 ELSE 0 END) AS BIGINT) AS hits, count(DISTINCT CASE WHEN hit THEN road_id END) AS blocked
      FROM (SELECT DISTINCT r.road_id, r.j, o.poly_id, o.side_id, {o.meet('r', 'o')} AS hit FROM rc r JOIN oc o USING (gx, gy))""")  # fmt: skip
    for n in (*SETS, "O4e"):
        out[f"blocked_roads_{n.lower()}"] = sql(blocked(n), select=f"SELECT road_id FROM {n.lower()}b")
    for name in ("index_roundtrip", "blocked_roads_lambda10", "blocked_roads_bbox"):
        out[name] = out["blocked_roads_o3"]
    out["blocked_roads_bruteforce"], out["blocked_roads_planned"] = out["blocked_roads_o2"], out["blocked_roads_o1"]
    out["segments_intersect_proper"] = sql(blocked("O3", proper=True), select="SELECT road_id FROM o3b")
    out["blocked_intersect"] = sql(blocked("O2"), blocked("O3"), select="SELECT road_id FROM o2b INTERSECT SELECT road_id FROM o3b")
    out["blocked_except"] = sql(blocked("O2"), blocked("O3"), select="SELECT road_id FROM o3b EXCEPT SELECT road_id FROM o2b")
    crossed = f"cc AS MATERIALIZED (SELECT s.road_id, count(*) AS crossings FROM sg s JOIN o2s o ON {o.meet('s', 'o')} GROUP BY s.road_id)"
    out["crossing_counts"] = sql(o.sides("O2"), crossed, select="SELECT * FROM cc")
    emb = "em AS (SELECT vec_id AS id, " + ", ".join(f"CAST(floor(1e6 * CAST(embedding[{i}] AS DOUBLE)) AS BIGINT) AS {c}" for i, c in enumerate(("x1", "y1", "x2", "y2"), 1)) + " FROM embeddings)"
    out["segment_intersections_embeddings"] = sql(emb, select=f"SELECT a.id, count(*) AS crossed FROM em a JOIN em b ON a.id < b.id AND {o.meet('a', 'b')} GROUP BY a.id")
    out["overlay_polygon_pairs"] = sql(o.sides("O3"), o.sides("O2"), select=f"SELECT a.poly_id AS poly_a, b.poly_id AS poly_b, count(*) AS crossings FROM o2s a JOIN o3s b ON {o.meet('a', 'b')} GROUP BY ALL")
    out["nodes_inside_obstacles"] = sql(o.sides("O3"), select="SELECT k AS node_id, poly_id FROM pt JOIN o3s ON (y1 > y) <> (y2 > y) AND (x - x1) * (y2 - y1) * sign(y2 - y1) < (y - y1) * (x2 - x1) * sign(y2 - y1) GROUP BY ALL HAVING count(*) % 2 = 1")
    turn = o.turn("a.x,a.y", "b.x,b.y", "c.x,c.y")
    out["orientation_signs"] = sql(select=f"SELECT a.road_id, CAST({turn} AS INTEGER) AS sign FROM pts a JOIN pts b ON b.road_id = a.road_id AND b.j = 1 JOIN pts c ON c.road_id = a.road_id AND c.j = 2 WHERE a.j = 0")
    out["heuristic_bounds"] = sql(o.TRIPS, select="""SELECT trip_id, h AS h_distance, 36 * h // (10 * vmax) AS h_time, 36 * h // (10 * vavg) AS h_average FROM (SELECT trip_id, CAST(floor(10 * sqrt(CAST((q.x - p.x) * (q.x - p.x) + (q.y - p.y) * (q.y - p.y) AS DOUBLE))) AS BIGINT) AS h
      FROM tr JOIN pt p ON p.k = s JOIN pt q ON q.k = t), vs""")  # fmt: skip
    by = {c: sql(*o.costs("O3", c), select=o.COST_ROWS) for c in ("distance", "time")}
    for name in ("astar_cost_distance", "dijkstra_cost_distance", "astar_weighted", "routes_lazy", "routes_replan"):
        out[name] = by["distance"]
    out["astar_cost_time"] = out["dijkstra_cost_time"] = by["time"]
    out["routes_free"] = out["routes_far_obstacles"] = sql(*o.costs(None, "distance"), select=o.COST_ROWS)
    two = "aw AS MATERIALIZED (SELECT c, src, dst, CASE c WHEN 0 THEN len ELSE time END AS w FROM ar, (VALUES (0), (1)) v(c) WHERE road_id NOT IN (SELECT road_id FROM o3b))"
    out["plan_both_criteria"] = sql(o.TRIPS, "s0 AS (SELECT DISTINCT c, s FROM tr, (VALUES (0), (1)) v(c))", blocked("O3"), two, o.relax("dd", "s0", "aw"), select="SELECT trip_id, CASE v.c WHEN 0 THEN 'distance' ELSE 'time' END AS criterion, g AS cost FROM (tr CROSS JOIN (VALUES (0), (1)) v(c)) LEFT JOIN dd ON dd.c = v.c AND dd.s = tr.s AND dd.node = tr.t")
    out["unreachable_trips"] = sql(*o.costs("O3", "distance"), select="SELECT trip_id, s, t FROM tr WHERE NOT EXISTS (SELECT 1 FROM dd WHERE dd.s = tr.s AND dd.node = tr.t)")
    soft = "aw AS MATERIALIZED (SELECT 0 AS c, src, dst, CASE WHEN crossings > 0 THEN (len * 125 + 99) // 100 + 50000 * crossings ELSE len END AS w FROM ar LEFT JOIN cc USING (road_id))"
    out["soft_obstacle_cost"] = sql(o.TRIPS, "s0 AS (SELECT DISTINCT 0 AS c, s FROM tr)", o.sides("O2"), crossed, soft, o.relax("dd", "s0", "aw"), select=o.COST_ROWS)
    free = o.costs(None, "distance")
    out["sssp_costs"] = sql(*free, select="SELECT s, count(*) AS reached, CAST(sum(g) AS BIGINT) AS total FROM dd GROUP BY s")
    out["path_nodes"] = sql(*o.costs("O3", "distance"), select="SELECT trip_id, g AS cost FROM tr JOIN dd ON dd.s = tr.s AND dd.node = tr.t")
    out["path_running_cost"] = sql(o.SETS, select="SELECT trip_id, cost FROM ts WHERE set = 'close'")
    out["trips_candidates"] = sql(o.TRIPS, select="SELECT trip_id, s, t FROM tr")
    for n in ("close", "median", "far"):
        out[f"trips_{n}"] = sql(o.SETS, select=f"SELECT trip_id, s, t, cost, rank FROM ts WHERE set = '{n}'")
    out["trip_ntiles"] = sql(o.SETS, select="SELECT trip_id, ntile(3) OVER (ORDER BY cost, trip_id) AS third FROM tc")
    o2 = [blocked("O1"), blocked("O2"), blocked("O3")]
    out["frontier_costs"] = sql(o.SETS, blocked("O2"), "s1 AS (SELECT DISTINCT 0 AS c, s FROM ts)", "a1 AS MATERIALIZED (SELECT 0 AS c, src, dst, len AS w FROM ar WHERE road_id NOT IN (SELECT road_id FROM o2b))", o.relax("d1", "s1", "a1"),
      select="SELECT DISTINCT trip_id, ts.s, ts.t, CASE WHEN g IS NULL THEN 'unreachable' ELSE 'found' END AS status, g AS cost FROM ts LEFT JOIN d1 ON d1.s = ts.s AND d1.node = ts.t")
    cfg = ", ".join(f"({2 * i + k}, '{n}', '{c}')" for i, n in enumerate(SETS) for k, c in enumerate(("distance", "time")))
    bans = " OR ".join(f"(obstacles = 'O{i}' AND road_id IN (SELECT road_id FROM o{i}b))" for i in (1, 2, 3))
    base = [o.SETS, *o2, f"cf(c, obstacles, criterion) AS (VALUES {cfg})", "s1 AS (SELECT DISTINCT c, s FROM ts, cf)", f"a1 AS MATERIALIZED (SELECT c, src, dst, CASE criterion WHEN 'distance' THEN len ELSE time END AS w FROM ar, cf WHERE NOT ({bans}))", o.relax("d1", "s1", "a1"),
      "mx AS (SELECT obstacles, set AS trip_set, criterion, trip_id, g AS cost FROM (ts CROSS JOIN cf) LEFT JOIN d1 ON d1.c = cf.c AND d1.s = ts.s AND d1.node = ts.t)"]
    sums = "count(*) AS trips, count(cost) AS reachable, CAST(sum(cost) AS BIGINT) AS total FROM mx GROUP BY"
    head = "SELECT obstacles, trip_set, criterion, " + sums
    out["table_matrix_costs"] = sql(*base, select=head + " obstacles, trip_set, criterion")
    out["report_grouping_sets"] = sql(*base, select=head + " GROUPING SETS ((obstacles, trip_set, criterion), (obstacles, trip_set), (obstacles))")
    out["report_rollup"] = sql(*base, select=head + " ROLLUP (obstacles, trip_set, criterion)")
    out["report_cube"] = sql(*base, select=head + " CUBE (obstacles, trip_set, criterion)")
    ex = [o.SETS, "s1 AS (SELECT DISTINCT c, s FROM ts, (VALUES (0), (1)) v(c))", "a1 AS MATERIALIZED (SELECT c, src, dst, CASE c WHEN 0 THEN len ELSE time END AS w FROM ar, (VALUES (0), (1)) v(c))", o.relax("d1", "s1", "a1"),
      """xr AS (SELECT criterion, heuristic, trip_id, CAST(sum(CASE WHEN g + CASE WHEN heuristic = 'zero' THEN 0 WHEN criterion = 'distance' THEN h ELSE 36 * h // (10 * vmax) END < cost THEN 1 ELSE 0 END) AS BIGINT) AS explored_strict FROM (
      SELECT CASE a.c WHEN 0 THEN 'distance' ELSE 'time' END AS criterion, heuristic, trip_id, a.g, b.g AS cost, CAST(floor(10 * sqrt(CAST((q.x - p.x) * (q.x - p.x) + (q.y - p.y) * (q.y - p.y) AS DOUBLE))) AS BIGINT) AS h
      FROM (SELECT DISTINCT trip_id, s, t FROM ts) u JOIN d1 a ON a.s = u.s JOIN d1 b ON b.c = a.c AND b.s = u.s AND b.node = u.t JOIN pt p ON p.k = a.node JOIN pt q ON q.k = u.t, (VALUES ('straight'), ('zero')) v(heuristic)), vs GROUP BY ALL)"""]  # fmt: skip
    out["explored_vertices"] = sql(*ex, select="SELECT * FROM xr")
    out["heuristic_ablation"] = sql(*ex, select="SELECT criterion, CAST(sum(explored_strict) FILTER (heuristic = 'straight') AS BIGINT) AS straight, CAST(sum(explored_strict) FILTER (heuristic = 'zero') AS BIGINT) AS zero FROM xr GROUP BY criterion")
    ev = "pg AS (SELECT event_id, user_id, ts, (7919 * user_id + event_id) % n AS node_id FROM events, mp)"
    cl = "cs AS (SELECT event_id AS closure_id, event_id % n AS node_id, ts FROM events, mp WHERE event_type = 'error')"
    out["pings_tumbling"] = sql(ev, select="SELECT node_id // 100 AS area, date_trunc('hour', ts) AS start, count(*) AS n FROM pg GROUP BY ALL")
    out["pings_sliding"] = sql(ev, select="SELECT node_id // 100 AS area, time_bucket(INTERVAL 30 MINUTE, ts) - k * INTERVAL 30 MINUTE AS start, count(*) AS n FROM pg, (VALUES (0), (1), (2), (3)) v(k) GROUP BY ALL")
    out["pings_sessions"] = sql(ev, select="""SELECT user_id, min(ts) AS start, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS run FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM pg)) GROUP BY user_id, run""")
    out["ping_closure_join"] = sql(ev, cl, select="SELECT event_id, closure_id FROM pg JOIN cs ON pg.node_id = cs.node_id AND pg.ts >= cs.ts AND pg.ts < cs.ts + INTERVAL 30 MINUTE")
    out["ping_last_closure_asof"] = sql(ev, cl, select="SELECT event_id, (SELECT arg_max(closure_id, (cs.ts, closure_id)) FROM cs WHERE cs.node_id = pg.node_id AND cs.ts <= pg.ts) AS closure_id FROM pg")
    out["json_props_grid"] = "SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) // 10 AS bucket, count(*) AS n, CAST(sum(CAST(json_extract_string(props, '$.k') AS BIGINT)) AS BIGINT) AS total FROM events GROUP BY 1"
    bits = " + ".join(f"(((gx >> {i}) & 1) << {2 * i}) + (((gy >> {i}) & 1) << {2 * i + 1})" for i in range(10))
    out["morton_codes"] = sql(o.sides("O3"), spec, box, select=f"SELECT DISTINCT gx, gy, {bits} AS code FROM oc")
    out["wkt_export"] = sql(select="SELECT road_id, 'LINESTRING (' || string_agg(x || ' ' || y, ', ' ORDER BY j) || ')' AS wkt FROM pts GROUP BY road_id")
    out["geojson_export"] = sql(select="""SELECT road_id, '{"type":"LineString","coordinates":[' || string_agg('[' || x || ',' || y || ']', ',' ORDER BY j) || ']}' AS json FROM pts GROUP BY road_id""")
    return out
