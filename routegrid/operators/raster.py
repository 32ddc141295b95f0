"""Ways over the cells of an obstacle grid: through the fewest cells, or as far from obstacles as possible.

Cells that hold a side are closed; a free cell leads to its four free neighbours. Safest: every cell costs more the closer obstacles are
(up to `reach` cells, Chebyshev distance), so the total exposure is least, then the number of cells.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .grid import GridIndex

EXPOSED = 10_000


def cell_graph(index: GridIndex, reach: int = 0) -> tuple[DataFrame, DataFrame]:
    """nodes (node_id, x, y: the cell) and arcs (src, dst, road_id, len, time) between free cells; reach 0: every cell costs 1."""
    cells = index.spec.select("g", F.explode(F.expr("sequence(0L, g - 1)")).alias("gx")).select("g", "gx", F.explode(F.expr("sequence(0L, g - 1)")).alias("gy"))
    closed = index.cells.select("gx", "gy").distinct()
    free = cells.join(closed, ["gx", "gy"], "left_anti").withColumn("node_id", F.expr("gy * g + gx"))
    cost = F.lit(1).cast("long")
    if reach:
        steps = F.explode(F.sequence(F.lit(-reach), F.lit(reach)))
        near = closed.withColumn("dx", steps).withColumn("dy", steps).select((F.col("gx") + F.col("dx")).alias("gx"), (F.col("gy") + F.col("dy")).alias("gy"), F.greatest(F.abs("dx"), F.abs("dy")).alias("away"))
        near = near.groupBy("gx", "gy").agg(F.min("away").alias("away"))
        free = free.join(near, ["gx", "gy"], "left").withColumn("away", F.coalesce("away", F.lit(reach + 1)))
        cost = (1 + EXPOSED * (reach + 1 - F.col("away"))).cast("long")
    into = free.select(F.col("gx").alias("x2"), F.col("gy").alias("y2"), F.col("node_id").alias("dst"), cost.alias("len"))
    turns = F.explode(F.expr("array(struct(1L as dx, 0L as dy), struct(-1L as dx, 0L as dy), struct(0L as dx, 1L as dy), struct(0L as dx, -1L as dy))"))
    out = free.select(F.col("node_id").alias("src"), "gx", "gy", turns.alias("d")).select("src", (F.col("gx") + F.col("d.dx")).alias("x2"), (F.col("gy") + F.col("d.dy")).alias("y2"))
    arcs = out.join(into, ["x2", "y2"]).select("src", "dst", F.xxhash64("src", "dst").alias("road_id"), "len", F.col("len").alias("time"))
    return free.select("node_id", F.col("gx").alias("x"), F.col("gy").alias("y")), arcs


def fewest_cells(index: GridIndex) -> tuple[DataFrame, DataFrame]:
    return cell_graph(index)


def safest(index: GridIndex, reach: int = 3) -> tuple[DataFrame, DataFrame]:
    return cell_graph(index, reach)
