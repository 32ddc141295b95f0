"""Blocked roads by the packed grid of road pieces equal the brute force, and searches use it instead of cell rows."""

import random

import pytest

from routegrid.operators import grid, obstacles, piece_grid
from routegrid.plans import planner

ROADS = "road_id long, a long, b long, kind int, oneway int, speed int, pts array<struct<x:long,y:long>>"
SIDES = "poly_id long, side_id long, x1 long, y1 long, x2 long, y2 long"


def drawn(spark, seed=7, null_id=False):
    r = random.Random(seed)
    at = lambda: (r.randrange(-50, 400), r.randrange(-50, 400))
    near = lambda p, d: (p[0] + r.randrange(-d, d + 1), p[1] + r.randrange(-d, d + 1))
    roads = []
    for i in range(150):
        pts = [at()]
        for _ in range(r.randrange(1, 4)):
            pts.append(near(pts[-1], r.choice((0, 4, 30, 900))))
        roads.append((None if null_id and i == 3 else 5 * i, 0, 1, 0, 0, 50, pts))
    sides = [(0, i, *p, *near(p, r.choice((0, 3, 10, 700)))) for i, p in enumerate(at() for _ in range(60))]
    return spark.createDataFrame(roads, ROADS), spark.createDataFrame(sides, SIDES)


@pytest.mark.parametrize("mode", ["closed", "proper"])
@pytest.mark.parametrize("null_id", [False, True])
@pytest.mark.parametrize("most_bytes", [1 << 20, 1000, 6000])
def test_equals_brute_force(spark, mode, null_id, most_bytes):
    roads, sides = drawn(spark, null_id=null_id)
    want = {r[0] for r in obstacles.blocked_roads_bruteforce(roads, sides, mode).collect()}
    found = [r[0] for r in piece_grid.blocked_roads_packed(roads, grid.build_index(sides), mode, most_bytes).collect()]
    assert set(found) == want and len(found) == len(want) and 0 < len(want) < 150


def test_no_sides_and_far_sides(spark):
    roads, _ = drawn(spark)
    for rows in ([], [(0, 0, 9000, 9000, 9001, 9001)]):
        assert piece_grid.blocked_roads_packed(roads, grid.build_index(spark.createDataFrame(rows, SIDES))).isEmpty()


def test_small_chunks(spark, monkeypatch):
    import numpy as np

    roads, sides = drawn(spark)
    pieces = grid_table(roads)
    whole, parts = piece_grid.PieceGrid(pieces), np.zeros(150, bool)
    ends = tuple(np.array(c, np.int64) for c in zip(*(tuple(r)[2:] for r in sides.collect())))
    hit = np.zeros(150, bool)
    whole.mark(hit, ends, "closed")
    monkeypatch.setattr(piece_grid, "PAIRS", 5)
    whole.mark(parts, ends, "closed")
    assert (hit == parts).all() and hit.any()


def grid_table(roads):
    from routegrid.functions.geometry import explode_segments
    from routegrid.operators.local_search import columns

    return columns(explode_segments(roads, "road_id"), ("road_id", "x1", "y1", "x2", "y2"))


def test_searches_make_no_cell_rows(spark, monkeypatch):
    roads, sides = drawn(spark)
    nodes = spark.createDataFrame([(0, 0, 0), (1, 100, 0)], "node_id long, x long, y long")
    trips = spark.createDataFrame([(1, 0, 1)], "trip_id long, s long, t long")
    want = planner.plan(trips, nodes, roads, sides, blocking="lazy").first()["cost"]

    def cells(*_, **__):
        raise AssertionError("cells of road pieces")

    monkeypatch.setattr(obstacles, "assign_cells", cells)
    assert planner.plan(trips, nodes, roads, sides).first()["cost"] == want
    assert planner.Prepared(nodes, roads).without(grid.build_index(sides)).search(trips).first()["cost"] == want


def test_speed_gap_blocks_roads_once(spark, monkeypatch):
    from routegrid import catalogue

    calls, real = [], planner.blocked_roads_packed
    monkeypatch.setattr(planner, "blocked_roads_packed", lambda *a: calls.append(1) or real(*a))
    sf = "/root/testdata/sf0.001"
    found = catalogue.astar_avg_speed_gap(spark, sf)
    rows = {r["trip_id"]: r for r in found.collect()}
    assert len(calls) == 1
    for h, c in (("straight", "best"), ("average", "approximate")):
        want = {r["trip_id"]: (r["cost"], r["explored"]) for r in catalogue._plan(spark, sf, criterion="time", heuristic=h).collect() if r["cost"] is not None}
        assert {t: (r[c], r[f"explored_{c}"]) for t, r in rows.items()} == want
