"""Above the bound of the broadcast grid, pieces and sides meet in tiles: no cell rows, no grid on the driver."""

import pytest

from routegrid.operators import grid, local_search, obstacles, piece_grid

from .test_piece_grid import drawn


@pytest.mark.parametrize("mode", ["closed", "proper"])
@pytest.mark.parametrize("pieces, sides", [(1 << 16, 1 << 20), (40, 1 << 20), (3, 7)])
def test_tiles_equal_brute_force(spark, monkeypatch, mode, pieces, sides):
    roads, rows = drawn(spark, seed=pieces)
    want = {r[0] for r in obstacles.blocked_roads_bruteforce(roads, rows, mode).collect()}

    def refused(*_, **__):
        raise AssertionError("cells of road pieces, or pieces on the driver")

    monkeypatch.setattr(obstacles, "assign_cells", refused)
    monkeypatch.setattr(piece_grid, "columns", refused)
    monkeypatch.setattr(piece_grid, "TILE_PIECES", pieces)
    monkeypatch.setattr(piece_grid, "TILE_SIDES", sides)
    found = [r[0] for r in piece_grid.blocked_roads_packed(roads, grid.build_index(rows), mode, 100).collect()]
    assert set(found) == want and len(found) == len(want) and 0 < len(want) < 150


def test_pieces_whose_grid_is_too_large_are_halved(spark, monkeypatch):
    from .test_piece_grid import grid_table

    roads, sides = drawn(spark)
    ends = local_search.columns(sides, ("x1", "y1", "x2", "y2"))
    want = set(piece_grid._met(grid_table(roads), ends, "closed").tolist())
    monkeypatch.setattr(piece_grid, "MOST_BYTES", 600)
    assert set(piece_grid._met(grid_table(roads), ends, "closed").tolist()) == want and want
