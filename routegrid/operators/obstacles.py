"""Roads that touch obstacles: through the grid, by brute force, by a planner that picks; crossings; nodes inside polygons."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.geometry import ENDS, boxes_overlap, ends, explode_segments, segments_intersect
from .grid import GridIndex, assign_cells, build_index, probe


def blocked_roads(roads: DataFrame, index: GridIndex, mode: str = "closed", solid: bool = False) -> DataFrame:
    """road_id of every road of which a piece meets a side; solid: also of every road with a point inside a polygon.

    A semi-join by cells: a piece is done with at the first side it meets. Roads outside the sides' box have no cells. Null ids stay
    null; repeated roads give one row; no sides, no rows.
    """
    pieces = assign_cells(explode_segments(roads, "road_id"), index.spec, index.cover).alias("p")
    cells = index.cells.select(F.col("gx").alias("o_gx"), F.col("gy").alias("o_gy"), *(F.col(c).alias(f"o_{c}") for c in ENDS))
    meet = (F.col("gx") == F.col("o_gx")) & (F.col("gy") == F.col("o_gy")) & segments_intersect(ends(), ends("o_"), mode)
    hit = pieces.join(cells, meet, "left_semi").select("road_id")
    if solid:
        if index.sides is None:
            raise ValueError("solid blocking needs an index that holds its sides")
        points = roads.select("road_id", F.posexplode("pts").alias("j", "p")).select(F.struct("road_id", "j").alias("node_id"), "p.x", "p.y")
        hit = hit.unionByName(nodes_inside(points, index.sides).select("node_id.road_id"))
    return hit.distinct()


def blocked_roads_bruteforce(roads: DataFrame, sides: DataFrame, mode: str = "closed") -> DataFrame:
    """The same without an index: every piece against every side of each polygon whose box it meets. A baseline for small inputs, quadratic
    in pieces and polygons, and within a polygon's box in pieces and sides."""
    other = sides.select("poly_id", *(F.col(c).alias(f"o_{c}") for c in ENDS))
    low = lambda v: F.min(F.least(f"o_{v}1", f"o_{v}2"))
    high = lambda v: F.max(F.greatest(f"o_{v}1", f"o_{v}2"))
    boxes = other.groupBy(F.col("poly_id").alias("near")).agg(low("x").alias("b_x1"), low("y").alias("b_y1"), high("x").alias("b_x2"), high("y").alias("b_y2"))
    segs = explode_segments(roads, "road_id").join(boxes, boxes_overlap(ends(), ends("b_"))).select("road_id", "near", *ENDS)
    return segs.join(other, F.col("near").eqNullSafe(F.col("poly_id")) & segments_intersect(ends(), ends("o_"), mode), "left_semi").select("road_id").distinct()


def plan_blocking(roads: DataFrame, sides: DataFrame, few_sides: int = 64, per_cell: float = 3.0) -> DataFrame:
    """Brute force where the sides are proven few (a broadcast of a bounded table), else the grid."""
    if sides.limit(few_sides + 1).count() <= few_sides:
        return blocked_roads_bruteforce(roads, F.broadcast(sides.limit(few_sides)))
    return blocked_roads(roads, build_index(sides, per_cell))


def crossing_counts(roads: DataFrame, index: GridIndex, mode: str = "closed") -> DataFrame:
    """road_id, crossings: pairs of a piece of the road and a side that meet."""
    hits = probe(explode_segments(roads, "road_id"), index).where(segments_intersect(ends(), ends("o_"), mode))
    return hits.select("road_id", "j", "poly_id", "side_id").distinct().groupBy("road_id").agg(F.count("*").alias("crossings"))


def selectivity(roads: DataFrame, index: GridIndex) -> DataFrame:
    """How the index filters: candidate pairs (distinct), true hits, blocked roads."""
    pairs = probe(explode_segments(roads, "road_id"), index).select("road_id", "j", "poly_id", "side_id", *ENDS, *(f"o_{c}" for c in ENDS)).distinct()
    hit = segments_intersect(ends(), ends("o_"))
    return pairs.agg(F.count("*").alias("candidates"), F.sum(hit.cast("long")).alias("hits"), F.countDistinct(F.when(hit, F.col("road_id"))).alias("blocked"))


def nodes_inside(nodes: DataFrame, sides: DataFrame, per_cell: float = 3.0) -> DataFrame:
    """node_id, poly_id of nodes strictly by ray parity inside a polygon. Sides meet nodes along grid rows only."""
    index = build_index(sides, per_cell, "bbox")
    spec = F.broadcast(index.spec)
    rows = sides.crossJoin(spec.select("y0", "ch")).withColumn("gy", F.explode(F.expr("sequence((least(y1, y2) - y0) div ch, (greatest(y1, y2) - y0) div ch)")))
    points = nodes.crossJoin(spec.select("x0", "y0", "x9", "y9", "ch")).where("x between x0 and x9 and y between y0 and y9").withColumn("gy", F.expr("(y - y0) div ch")).select("node_id", "x", "y", "gy")
    met = points.join(rows.select("gy", "poly_id", *ENDS), "gy").where("(y1 > y) != (y2 > y)")
    # the side's abscissa at the node's height lies right of the node
    right = F.expr("(x - x1) * (y2 - y1) * sign(y2 - y1)::bigint < (y - y1) * (x2 - x1) * sign(y2 - y1)::bigint")
    return met.where(right).groupBy("node_id", "poly_id").agg(F.count("*").alias("n")).where("n % 2 = 1").select("node_id", "poly_id")


def filter_frontier(arcs: DataFrame, roads: DataFrame, index: GridIndex, memo: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Lazy test: only roads of these arcs that the memo (road_id, blocked) lacks are tested. Gives open arcs and the new memo rows."""
    new = arcs.select("road_id").distinct().join(memo, "road_id", "left_anti")
    tested = roads.join(new, "road_id", "left_semi")
    hit = blocked_roads(tested, index).withColumn("blocked", F.lit(True))
    fresh = new.join(hit, "road_id", "left").select("road_id", F.coalesce("blocked", F.lit(False)).alias("blocked"))
    known = memo.unionByName(fresh)
    return arcs.join(known.where("blocked"), "road_id", "left_anti"), fresh


__all__ = ["assign_cells", "blocked_roads", "blocked_roads_bruteforce", "crossing_counts", "filter_frontier", "nodes_inside", "plan_blocking", "selectivity"]
