"""Pairs of segments counted once without a shuffle of pairs, and brute-force blocking polygon by polygon."""

import random

from pyspark.sql import functions as F

from routegrid.functions import geometry as geo
from routegrid.operators import grid, obstacles
from routegrid.sources import tables

ENDS = "x1 long, y1 long, x2 long, y2 long"


def crossing(a, b):
    turn = lambda p, q, r: (d > 0) - (d < 0) if (d := (q[0] - p[0]) * (r[1] - p[1]) - (q[1] - p[1]) * (r[0] - p[0])) else 0
    box = all(max(a[i], a[i + 2]) >= min(b[i], b[i + 2]) and max(b[i], b[i + 2]) >= min(a[i], a[i + 2]) for i in (0, 1))
    p, q, r, s = a[:2], a[2:], b[:2], b[2:]
    return box and turn(p, q, r) * turn(p, q, s) <= 0 and turn(r, s, p) * turn(r, s, q) <= 0


def test_pairs_are_owned_by_one_cell(spark):
    pick = random.Random(3)
    # coarse ends give many points on cell borders, shared ends, collinear overlaps, upright, level and empty segments
    rows = [(i, *(pick.randrange(-12, 13) * 10 for _ in range(4))) for i in range(260)] + [(i, *(pick.randrange(-10**7, 10**7) for _ in range(4))) for i in range(260, 300)]
    rows += [(300, 0, 0, 0, 0), (301, 0, -50, 0, 70), (302, 0, 0, 0, 120), (303, -60, 0, 60, 0), (304, -120, 0, 30, 0)]
    segs = spark.createDataFrame(rows, "id long, " + ENDS)
    want = sorted((a[0], b[0]) for a in rows for b in rows if crossing(a[1:], b[1:]))
    for per_cell, cover in ((3.0, "exact"), (0.1, "exact"), (1.0, "bbox")):
        assert sorted(map(tuple, grid.intersecting_pairs(segs, segs, "id", "id", per_cell, cover=cover).collect())) == want
    plan = grid.intersecting_pairs(segs, segs, "id", "id")._jdf.queryExecution().optimizedPlan().toString()
    assert "Aggregate [ka" not in plan  # no distinct over pairs


def test_bruteforce_goes_by_polygon(spark):
    roads = tables.roads(spark, "/root/testdata/sf0.001")
    sides = tables.obstacles(spark, "/root/testdata/sf0.001", "O2")
    extra = spark.createDataFrame([(None, 0, 5000, 5000, 45000, 5000)], "poly_id long, side_id long, " + ENDS)
    sides = sides.unionByName(extra)
    segs = geo.explode_segments(roads, "road_id")
    for mode in ("closed", "proper"):
        plain = segs.join(sides.select(*(F.col(c).alias(f"o_{c}") for c in geo.ENDS)), geo.segments_intersect(geo.ends(), geo.ends("o_"), mode)).select("road_id").distinct()
        found = obstacles.blocked_roads_bruteforce(roads, sides, mode)
        assert sorted(r[0] for r in found.collect()) == sorted(r[0] for r in plain.collect())
    semi = next(line for line in found._jdf.queryExecution().optimizedPlan().toString().splitlines() if "LeftSemi" in line)
    assert "<=> poly_id" in semi  # sides are met by polygon, not by a nested loop over all of them
