"""Blocked roads by a packed grid of road pieces that is broadcast once its size is checked: sides stream past it, are never shuffled and
make no cell rows. Above the bound pieces and sides meet in tiles of the sides' box, in blocks of bytes, with a grid for each tile."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.geometry import ENDS, boxes_overlap, ends, explode_segments
from ..sources.shared import written
from .grid import GridIndex
from .local_search import TooLarge, columns, small
from .obstacles import blocked_roads

#: Held for a piece (ends and road), for a piece in one cell, and for a cell.
PIECE_BYTES, CELL_BYTES = 24, 8
#: Bound of the broadcast grid: the driver and every worker hold it, the driver several times over while it is made.
MOST_BYTES = 64 << 20
#: Pieces and sides that a task takes at once of a tile; of a tile with more, parts of the pieces meet parts of the sides.
TILE_PIECES, TILE_SIDES = 1 << 16, 1 << 20
#: Pairs of a side with cells or pieces looked at together.
PAIRS = 1 << 20


class PieceGrid:
    """Road pieces by the cells of their boxes; piece[start[c]] to piece[start[c + 1]] are those of cell c = gx * g + gy."""

    def __init__(self, table: dict, per_cell: float = 3.0, most_bytes: int = MOST_BYTES):
        import numpy as np

        self.roads, self.road = np.unique(table["road_id"], return_inverse=True)
        self.road = self.road.astype(np.int32)
        self.at = {c: small(table[c]) for c in ENDS}
        n = len(self.road)
        low, high = ({v: pick(np.asarray(table[f"{v}1"], np.int64), np.asarray(table[f"{v}2"], np.int64)) for v in "xy"} for pick in (np.minimum, np.maximum))
        self.low = {v: int(low[v].min()) if n else 0 for v in "xy"}
        self.high = {v: int(high[v].max()) if n else -1 for v in "xy"}
        self.g = max(1, math.isqrt(int(n / per_cell)))
        self.step = {v: (self.high[v] - self.low[v]) // self.g + 1 for v in "xy"}
        first, many = self.cells(low, high)
        total = int((many["x"] * many["y"]).sum())
        size = PIECE_BYTES * n + CELL_BYTES * (total + self.g * self.g)
        if size > most_bytes:
            raise TooLarge(f"the grid of road pieces takes about {size} bytes; the bound is {most_bytes}")
        owner, cell = self.spread(np.arange(n), first, many)
        self.piece = owner[np.argsort(cell, kind="stable")].astype(np.int32)
        self.start = np.concatenate([[0], np.cumsum(np.bincount(cell, minlength=self.g * self.g))]).astype(np.int32 if total < 1 << 31 else np.int64)

    def cells(self, low: dict, high: dict) -> tuple[dict, dict]:
        """First cell and number of cells of boxes, on both axes; boxes are cut to the grid's."""
        import numpy as np

        first = {v: (np.maximum(low[v], self.low[v]) - self.low[v]) // self.step[v] for v in "xy"}
        return first, {v: (np.minimum(high[v], self.high[v]) - self.low[v]) // self.step[v] - first[v] + 1 for v in "xy"}

    def spread(self, owners, first: dict, many: dict):
        """Owner and cell, one of each for every cell of each owner's box."""
        import numpy as np

        here, k = runs(many["x"] * many["y"])
        return owners[here], (first["x"][here] + k // many["y"][here]) * self.g + first["y"][here] + k % many["y"][here]

    def mark(self, hit, sides: tuple, mode: str) -> None:
        """Sets hit, by road, where a piece meets one of the sides (arrays x1, y1, x2, y2)."""
        import numpy as np

        if not len(self.road):
            return
        x1, y1, x2, y2 = sides
        low, high = {"x": np.minimum(x1, x2), "y": np.minimum(y1, y2)}, {"x": np.maximum(x1, x2), "y": np.maximum(y1, y2)}
        own = np.flatnonzero((high["x"] >= self.low["x"]) & (low["x"] <= self.high["x"]) & (high["y"] >= self.low["y"]) & (low["y"] <= self.high["y"]))
        first, many = self.cells({v: low[v][own] for v in "xy"}, {v: high[v][own] for v in "xy"})
        for part in chunks(many["x"] * many["y"]):
            side, cell = self.spread(own[part], {v: first[v][part] for v in "xy"}, {v: many[v][part] for v in "xy"})
            count = (self.start[cell + 1] - self.start[cell]).astype(np.int64)
            for some in chunks(count):
                here, k = runs(count[some])
                piece, s = self.piece[self.start[cell[some]][here] + k], side[some][here]
                open_ = ~hit[self.road[piece]]
                piece, s = piece[open_], s[open_]
                for v in "xy":
                    a, b = self.at[f"{v}1"][piece], self.at[f"{v}2"][piece]
                    near = (np.minimum(a, b) <= high[v][s]) & (np.maximum(a, b) >= low[v][s])
                    piece, s = piece[near], s[near]
                a = [self.at[c][piece].astype(np.int64) for c in ENDS]
                met = meets(a, (x1[s], y1[s], x2[s], y2[s]), mode)
                hit[self.road[piece[met]]] = True


def runs(many):
    """For each of many[i] repetitions of i: i, and its number among them."""
    import numpy as np

    here = np.repeat(np.arange(len(many)), many)
    return here, np.arange(len(here)) - np.repeat(np.cumsum(many) - many, many)


def chunks(many):
    """Slices of which the sum of many stays near PAIRS; a single larger one stands alone."""
    import numpy as np

    total = np.cumsum(many)
    a = 0
    while a < len(many):
        b = max(a + 1, int(np.searchsorted(total, (total[a - 1] if a else 0) + PAIRS, "right")))
        yield slice(a, b)
        a = b


def meets(a, b, mode: str):
    """Whether segments whose boxes overlap have a common point; proper: only where they cross inside both."""
    import numpy as np

    turn = lambda px, py, qx, qy, rx, ry: np.sign((qx - px) * (ry - py) - (qy - py) * (rx - px))
    one = turn(*a, *b[:2]) * turn(*a, *b[2:])
    two = turn(*b, *a[:2]) * turn(*b, *a[2:])
    return (one < 0) & (two < 0) if mode == "proper" else (one <= 0) & (two <= 0)


def blocked_roads_packed(roads: DataFrame, index: GridIndex, mode: str = "closed", most_bytes: int = MOST_BYTES) -> DataFrame:
    """road_id of every road of which a piece meets a side, as blocked_roads gives them; by the packed grid of the pieces inside the sides'
    box if it fits most_bytes, else by tiles; where road ids are no whole numbers or null, by the cell join. Runs jobs when called."""
    if index.sides is None or not isinstance(roads.schema["road_id"].dataType, T.IntegralType):
        return blocked_roads(roads, index, mode)
    box = index.spec.select(*(F.col(c).alias(f"o_{e}") for c, e in zip(("x0", "y0", "x9", "y9"), ENDS)))
    pieces = explode_segments(roads, "road_id").crossJoin(F.broadcast(box)).where(boxes_overlap(ends(), ends("o_"))).select("road_id", *ENDS)
    pieces = written(pieces, "pieces")
    try:
        n, known = pieces.agg(F.count("*"), F.count("road_id")).first()
        if n > known:
            return blocked_roads(roads, index, mode)
        if PIECE_BYTES * n > most_bytes:
            return _by_tiles(roads, pieces, n, index, mode)
        packed = PieceGrid(columns(pieces, ("road_id", *ENDS)), most_bytes=most_bytes)
    except TooLarge:
        return _by_tiles(roads, pieces, n, index, mode)
    held = roads.sparkSession.sparkContext.broadcast(packed)

    def run(batches):
        import numpy as np
        import pyarrow as pa

        grid = held.value
        hit = np.zeros(len(grid.roads), bool)
        for batch in batches:
            grid.mark(hit, tuple(c.to_numpy(zero_copy_only=False) for c in batch.columns), mode)
        yield pa.record_batch([pa.array(grid.roads[hit].astype(np.int64))], ["road_id"])

    found = index.sides.select(*(F.col(c).cast("long").alias(c) for c in ENDS)).na.drop().mapInArrow(run, "road_id long").distinct()
    return found.select(F.col("road_id").cast(roads.schema["road_id"].dataType).alias("road_id"))


def _by_tiles(roads: DataFrame, pieces: DataFrame, n: int, index: GridIndex, mode: str) -> DataFrame:
    """The same without a broadcast: every tile's pieces make a grid in a task, which the tile's sides stream past."""
    box = tuple(index.spec.select("x0", "y0", "x9", "y9").first())
    k = max(1, math.isqrt(n // TILE_PIECES))
    parts = {"pieces": _blocks(pieces, ("road_id", *ENDS), box, k, TILE_PIECES), "sides": _blocks(index.sides, ENDS, box, k, TILE_SIDES)}
    each = {name: written(blocks, f"{name}-by-tile") for name, blocks in parts.items()}
    many = lambda name, most: each[name].groupBy("tile").agg(F.ceil(F.sum("n") / most).cast("int").alias(name))
    many = F.broadcast(written(many("pieces", TILE_PIECES).join(many("sides", TILE_SIDES), "tile"), "tile-parts"))
    own = lambda name: F.expr(f"cast(pmod(xxhash64(uid), {name}) as int)")
    every = lambda name: F.explode(F.expr(f"sequence(0, {name} - 1)"))
    dealt = {name: each[name].join(many, "tile") for name in each}
    left = dealt["pieces"].withColumn("a", own("pieces")).withColumn("b", every("sides")).select("tile", "a", "b", "n", "block")
    right = dealt["sides"].withColumn("b", own("sides")).withColumn("a", every("pieces")).select("tile", "a", "b", "n", "block")

    def run(left, right):
        import numpy as np
        import pyarrow as pa

        table = _unpacked(left, ("road_id", *ENDS))
        found = _met(table, _unpacked(right, ENDS), mode) if len(left) and len(right) else np.array([], np.int64)
        return pa.table({"road_id": pa.array(found, pa.int64())})

    found = left.groupBy("tile", "a", "b").cogroup(right.groupBy("tile", "a", "b")).applyInArrow(run, "road_id long").distinct()
    return found.select(F.col("road_id").cast(roads.schema["road_id"].dataType).alias("road_id"))


def _blocks(df: DataFrame, names: tuple[str, ...], box: tuple, k: int, most: int) -> DataFrame:
    """tile, uid, n, block: the rows whose boxes meet the box, once for each of its k * k tiles that they meet, in blocks of at most `most`."""

    def run(batches):
        import uuid

        import numpy as np
        import pyarrow as pa

        low, step = {"x": box[0], "y": box[1]}, {"x": (box[2] - box[0]) // k + 1, "y": (box[3] - box[1]) // k + 1}
        for batch in batches:
            of = {c: batch.column(c).to_numpy(zero_copy_only=False) for c in names}
            low_at = {v: (np.minimum(of[f"{v}1"], of[f"{v}2"]) - low[v]) // step[v] for v in "xy"}
            high_at = {v: (np.maximum(of[f"{v}1"], of[f"{v}2"]) - low[v]) // step[v] for v in "xy"}
            inside = np.flatnonzero((low_at["x"] < k) & (low_at["y"] < k) & (high_at["x"] >= 0) & (high_at["y"] >= 0))
            first = {v: np.maximum(low_at[v][inside], 0) for v in "xy"}
            many = {v: np.minimum(high_at[v][inside], k - 1) - first[v] + 1 for v in "xy"}
            for part in chunks(many["x"] * many["y"]):
                here, j = runs((many["x"] * many["y"])[part])
                tile = (first["x"][part][here] + j // many["y"][part][here]) * k + first["y"][part][here] + j % many["y"][part][here]
                order = np.argsort(tile, kind="stable")
                rows, tile = inside[part][here][order], tile[order]
                cuts = np.flatnonzero(np.diff(tile, prepend=-1))
                cuts = [c for a, b in zip(cuts.tolist(), [*cuts[1:].tolist(), len(tile)]) for c in range(a, b, most)]
                out = [(int(tile[a]), uuid.uuid4().hex, b - a, np.stack([of[c][rows[a:b]] for c in names])) for a, b in zip(cuts, [*cuts[1:], len(tile)])]
                if out:
                    tiles, uids, sizes, blocks = zip(*out)
                    yield pa.record_batch([pa.array(tiles, pa.int64()), pa.array(uids), pa.array(sizes, pa.int64()), pa.array([small(b).tobytes() for b in blocks], pa.binary())], ["tile", "uid", "n", "block"])

    longs = df.select(*(F.col(c).cast("long").alias(c) for c in names)).na.drop()
    return longs.mapInArrow(run, "tile long, uid string, n long, block binary")


def _unpacked(table, names: tuple[str, ...]) -> dict:
    import numpy as np

    rows = zip(table.column("n").to_pylist(), table.column("block").to_pylist())
    blocks = [np.frombuffer(b, np.int32 if len(b) == 4 * len(names) * n else np.int64).reshape(len(names), n) for n, b in rows]
    return {c: np.concatenate([b[i] for b in blocks]).astype(np.int64) if blocks else np.array([], np.int64) for i, c in enumerate(names)}


def _met(table: dict, sides: dict, mode: str):
    """Ids of the roads that the sides meet; pieces whose grid gets too large are halved."""
    import numpy as np

    n = len(table["road_id"])
    try:
        grid = PieceGrid(table, most_bytes=MOST_BYTES)
    except TooLarge:
        if n == 1:
            raise
        return np.concatenate([_met({c: v[half] for c, v in table.items()}, sides, mode) for half in (slice(0, n // 2), slice(n // 2, n))])
    hit = np.zeros(len(grid.roads), bool)
    grid.mark(hit, tuple(sides[c] for c in ENDS), mode)
    return grid.roads[hit]
