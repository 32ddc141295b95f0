"""Meetings of segments counted in arrays, without a row for each pair."""

import random

import pytest

from routegrid.operators import grid

from .test_pairs import ENDS, crossing


@pytest.mark.parametrize("scale", [10, 10**8])
def test_counts_equal_pairs(spark, monkeypatch, scale):
    pick = random.Random(5)
    # many points on cell borders, shared ends, collinear overlaps, upright, level and empty segments, equal and null ids
    rows = [(i, *(pick.randrange(-12, 13) * scale for _ in range(4))) for i in range(300)]
    rows += [(300, 0, 0, 0, 0), (301, 0, -5 * scale, 0, 7 * scale), (302, 0, 0, 0, 12 * scale), (303, -6 * scale, 0, 6 * scale, 0), (304, 8 * scale, 0, 9 * scale, 0), (7, 0, 0, scale, scale)]
    segs = spark.createDataFrame([*rows, (None, 0, 0, 9, 9), (400, None, 0, 9, 9)], "id long, " + ENDS)
    some = segs.where("id % 3 > 0")
    for per_cell, most in ((1024, 4096), (5, 7), (0.5, 4096)):
        monkeypatch.setattr(grid, "COUNT_CELL", per_cell)
        monkeypatch.setattr(grid, "COUNT_ROWS", most)
        monkeypatch.setattr(grid, "COUNT_BLOCK", (16, 32))
        for other, theirs in ((segs, rows), (some, [r for r in rows if r[0] % 3])):
            want: dict = {}
            for a in rows:
                for b in theirs:
                    if a[0] < b[0] and crossing(a[1:], b[1:]):
                        want[a[0]] = want.get(a[0], 0) + 1
            found = grid.intersecting_pairs(segs, other, "id", "id", count=True)
            assert dict(map(tuple, found.collect())) == want
    plan = found._jdf.queryExecution().optimizedPlan().toString()
    assert "FlatMapCoGroupsInArrow" in plan and "o_x1" not in plan  # no row for each pair
