import duckdb
import pytest
from pyspark.sql import functions as F

from routegrid import catalogue
from routegrid.functions import geometry as geo
from routegrid.operators import grid, obstacles
from routegrid.operators.graph import build_arcs
from routegrid.plans import planner

SF = "/root/testdata/sf0.001"
TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "embeddings")
QUICK = ("dataset_profile", "build_arcs", "grid_spec", "grid_assign_exact", "grid_filter_selectivity", "blocked_roads_o2", "blocked_roads_o3", "blocked_roads_o4", "segments_intersect_proper", "nodes_inside_obstacles", "astar_cost_distance", "routes_lazy", "routes_replan", "soft_obstacle_cost", "trips_median", "explored_vertices", "ping_last_closure_asof")


@pytest.mark.parametrize("name", QUICK)
def test_against_sql(spark, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS FROM '{SF}/{t}.parquet'")
    got = catalogue.queries()[name](spark, SF)
    want = con.sql(catalogue.oracle_sql()[name])
    names = sorted(got.columns)
    assert names == sorted(want.columns)
    rows = lambda found: sorted((tuple(str(v) for v in r) for r in found))
    assert rows(tuple(r) for r in got.select(names).collect()) == rows(want.select(", ".join(f'"{n}"' for n in names)).fetchall())


@pytest.mark.parametrize(
    "other, closed, proper",
    [
        ((0, 10, 10, 0), True, True), ((5, 5, 9, 1), True, False), ((10, 10, 20, 0), True, False), ((2, 2, 5, 5), True, False), ((11, 11, 12, 12), False, False),
        ((0, 1, 9, 10), False, False), ((5, 5, 5, 5), True, False), ((6, 5, 6, 5), False, False), ((-5, -5, 0, 0), True, False), ((-3, 3, -1, -1), False, False),
    ],
)
def test_segments(spark, other, closed, proper):
    df = spark.createDataFrame([(0, 0, 10, 10, *other)], "x1 long, y1 long, x2 long, y2 long, o_x1 long, o_y1 long, o_x2 long, o_y2 long")
    found = df.select(geo.segments_intersect(geo.ends(), geo.ends("o_")), geo.segments_intersect(geo.ends(), geo.ends("o_"), "proper")).first()
    assert tuple(found) == (closed, proper)


def small_map(spark):
    nodes = spark.createDataFrame([(0, 0, 0), (1, 100, 0), (2, 200, 0), (3, 100, 100), (4, 900, 900)], "node_id long, x long, y long")
    roads = [(0, 0, 1, 0, 0, 50, [(0, 0), (100, 0)]), (1, 1, 2, 0, 0, 50, [(100, 0), (200, 0)]), (2, 0, 3, 0, 1, 100, [(0, 0), (100, 100)]), (3, 2, 3, 0, -1, 100, [(200, 0), (100, 100)]), (5, 0, 1, 0, 0, 100, [(0, 0), (50, 40), (100, 0)])]
    return nodes, spark.createDataFrame(roads, "road_id long, a long, b long, kind int, oneway int, speed int, pts array<struct<x:long,y:long>>")


def sides(spark, rows):
    return spark.createDataFrame([(0, i, *r) for i, r in enumerate(rows)], "poly_id long, side_id long, x1 long, y1 long, x2 long, y2 long")


@pytest.mark.parametrize("engine", ["local", "frontier"])
@pytest.mark.parametrize("blocking", ["eager", "lazy"])
def test_small_map(spark, engine, blocking):
    nodes, roads = small_map(spark)
    trips = spark.createDataFrame([(1, 0, 2), (2, 2, 0), (3, 0, 0), (4, 0, 4)], "trip_id long, s long, t long")
    cost = lambda s: {r["trip_id"]: r["cost"] for r in planner.plan(trips, nodes, roads, s, blocking=blocking, engine=engine).collect()}
    assert cost(sides(spark, [])) == {1: 2000, 2: 2000, 3: 0, 4: None}
    wall = sides(spark, [(150, -5, 150, 5)])
    assert cost(wall) == {1: 1415 + 1415, 2: None, 3: 0, 4: None}
    assert {r["road_id"] for r in obstacles.blocked_roads(roads, grid.build_index(wall)).collect()} == {1}
    assert build_arcs(roads).count() == 8


@pytest.mark.parametrize("per_cell", [1.0, 3.0, 30.0])
@pytest.mark.parametrize("cover", ["exact", "bbox"])
def test_index_is_complete(spark, per_cell, cover):
    w = catalogue.World(spark, SF)
    whole = obstacles.blocked_roads_bruteforce(w.roads, w.sides("O2"))
    found = obstacles.blocked_roads(w.roads, w.index("O2", per_cell=per_cell, cover=cover))
    assert found.exceptAll(whole).isEmpty() and whole.exceptAll(found).isEmpty()


def test_findings(spark):
    """Estimates help, more so for distance; far obstacles change nothing; a mean-speed estimate may cost more, never less."""
    w = catalogue.World(spark, SF)
    run = lambda **o: planner.plan(w.trips, w.nodes, w.roads, **o).agg(F.sum("explored"), F.sum("cost")).first()
    distance, time = run(), run(criterion="time")
    assert distance[0] < time[0] < run(criterion="time", heuristic="zero")[0] and distance[0] < run(heuristic="zero")[0]
    assert run(sides=w.sides("O4"))[1] == distance[1]
    assert run(criterion="time", heuristic="average")[1] >= time[1]


def test_index_plan_has_no_nested_loop(spark):
    w = catalogue.World(spark, SF)
    plan = obstacles.blocked_roads(w.roads, w.index("O3"))._jdf.queryExecution().optimizedPlan().toString()
    assert "gx" in plan and "Cartesian" not in plan
