"""Integer plane geometry as Column expressions, and exploding of polylines."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

ENDS = ("x1", "y1", "x2", "y2")


def orient(ax: Column, ay: Column, bx: Column, by: Column, cx: Column, cy: Column) -> Column:
    """1 if c lies left of the line from a to b, -1 if right, 0 if on it."""
    return F.signum((bx - ax) * (cy - ay) - (by - ay) * (cx - ax)).cast("int")


def boxes_overlap(a: list[Column], b: list[Column]) -> Column:
    (ax, ay, bx, by), (cx, cy, dx, dy) = a, b
    return (F.greatest(ax, bx) >= F.least(cx, dx)) & (F.greatest(cx, dx) >= F.least(ax, bx)) & (F.greatest(ay, by) >= F.least(cy, dy)) & (F.greatest(cy, dy) >= F.least(ay, by))


def segments_intersect(a: list[Column], b: list[Column], mode: str = "closed") -> Column:
    """closed: any common point (touching, collinear overlap). proper: the insides cross in one point."""
    (ax, ay, bx, by), (cx, cy, dx, dy) = a, b
    first = orient(ax, ay, bx, by, cx, cy) * orient(ax, ay, bx, by, dx, dy)
    second = orient(cx, cy, dx, dy, ax, ay) * orient(cx, cy, dx, dy, bx, by)
    if mode == "proper":
        return boxes_overlap(a, b) & (first < 0) & (second < 0)
    return boxes_overlap(a, b) & (first <= 0) & (second <= 0)


def ends(prefix: str = "") -> list[Column]:
    return [F.col(f"{prefix}{c}") for c in ENDS]


def segment_length(dx: Column, dy: Column) -> Column:
    """Length in mm, rounded up, of a segment in cm."""
    return F.ceil(10 * F.sqrt((dx * dx + dy * dy).cast("double"))).cast("long")


def polyline_length(pts: Column) -> Column:
    pieces = F.zip_with(F.slice(pts, 1, F.size(pts) - 1), F.slice(pts, 2, F.size(pts) - 1), lambda p, q: segment_length(q["x"] - p["x"], q["y"] - p["y"]))
    return F.aggregate(pieces, F.lit(0).cast("long"), lambda s, v: s + v)


def explode_segments(df: DataFrame, id_col: str, pts: str = "pts") -> DataFrame:
    """id, j, x1, y1, x2, y2 for each piece of each polyline."""
    pairs = F.zip_with(F.slice(pts, 1, F.size(pts) - 1), F.slice(pts, 2, F.size(pts) - 1), lambda p, q: F.struct(p["x"].alias("x1"), p["y"].alias("y1"), q["x"].alias("x2"), q["y"].alias("y2")))
    return df.select(id_col, F.posexplode(pairs).alias("j", "s")).select(id_col, "j", "s.*")


def morton(cx: Column, cy: Column, bits: int = 16) -> Column:
    """Bits of two cell numbers, interleaved."""
    out = F.lit(0).cast("long")
    for i in range(bits):
        out = out.bitwiseOR(F.shiftleft(F.shiftright(cx, i).bitwiseAND(1), 2 * i)).bitwiseOR(F.shiftleft(F.shiftright(cy, i).bitwiseAND(1), 2 * i + 1))
    return out


def to_wkt(pts: Column) -> Column:
    return F.concat(F.lit("LINESTRING ("), F.array_join(F.transform(pts, lambda p: F.concat_ws(" ", p["x"].cast("string"), p["y"].cast("string"))), ", "), F.lit(")"))


def to_geojson(pts: Column) -> Column:
    return F.to_json(F.struct(F.lit("LineString").alias("type"), F.transform(pts, lambda p: F.array(p["x"], p["y"])).alias("coordinates")))


def from_wkt(text: Column) -> Column:
    inner = F.regexp_extract(text, r"\((.*)\)", 1)
    return F.transform(F.split(inner, r",\s*"), lambda p: F.struct(F.split(p, " ")[0].cast("long").alias("x"), F.split(p, " ")[1].cast("long").alias("y")))
