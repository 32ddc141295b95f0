"""Uniform grid over segments: sizing, cell assignment, index, probing, densities, and joins of segment sets through it."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.geometry import ENDS, ends, segments_intersect
from ..sources.shared import written

SPEC = ("x0", "y0", "x9", "y9", "cw", "ch", "g")
#: For pairs that are only counted: segments that a cell is meant to hold, rows of a cell that a task takes at once, and pairs looked at together.
COUNT_CELL, COUNT_ROWS, COUNT_BLOCK = 1024, 4096, (128, 2048)
#: Widest box within which turns are exact in doubles.
EXACT = 40_000_000


def grid_spec(sides: DataFrame, per_cell: float = 3.0) -> DataFrame:
    """One row: the box of the segments, cell width and height, g cells per axis so that per_cell segments fall to a cell, n_sides."""
    box = sides.agg(
        F.count("*").alias("n_sides"), F.min(F.least("x1", "x2")).alias("x0"), F.min(F.least("y1", "y2")).alias("y0"), F.max(F.greatest("x1", "x2")).alias("x9"), F.max(F.greatest("y1", "y2")).alias("y9")
    )
    g = F.greatest(F.lit(1), F.floor(F.sqrt(F.col("n_sides") / per_cell))).cast("long")
    return box.withColumn("g", g).withColumn("cw", F.expr("(x9 - x0) div g + 1")).withColumn("ch", F.expr("(y9 - y0) div g + 1")).select(*SPEC, "n_sides")


def assign_cells(segs: DataFrame, spec: DataFrame, cover: str = "exact", owners: bool = False) -> DataFrame:
    """The segment rows once per cell they meet: gx, gy added. Segments are clipped to the box first.

    bbox: every cell of the bounding box. exact: per column of cells, the rows between the segment's heights at the column's borders,
    rounded outwards. owners: also g0, the segment's first row of cells in the column, and the grid's x0 and cw, as `owned` needs them.
    """
    df = segs.crossJoin(F.broadcast(spec.select(*SPEC)))
    lo = {c: F.greatest(F.least(f"{c}1", f"{c}2"), F.col(f"{c}0")) for c in "xy"}
    hi = {c: F.least(F.greatest(f"{c}1", f"{c}2"), F.col(f"{c}9")) for c in "xy"}
    df = df.withColumns({"xl": lo["x"], "xh": hi["x"], "yl": lo["y"], "yh": hi["y"]}).where("xl <= xh and yl <= yh")
    df = df.withColumn("gx", F.explode(F.expr("sequence((xl - x0) div cw, (xh - x0) div cw)")))
    if cover == "exact":
        df = df.withColumns({"xa": F.greatest(F.col("xl"), F.expr("x0 + gx * cw")), "xb": F.least(F.col("xh"), F.expr("x0 + (gx + 1) * cw"))})
        # height at an abscissa, rounded down and up: y1 + dy * (x - x1) / dx
        down = lambda x: F.expr(f"y1 + if(x1 = x2, 0, ((y2 - y1) * ({x} - x1) * sign(x2 - x1)::bigint - pmod((y2 - y1) * ({x} - x1) * sign(x2 - x1)::bigint, abs(x2 - x1))) div abs(x2 - x1))")
        up = lambda x: down(x) + F.expr(f"if(x1 = x2 or pmod((y2 - y1) * ({x} - x1) * sign(x2 - x1)::bigint, abs(x2 - x1)) = 0, 0, 1)")
        flat = F.col("x1") == F.col("x2")
        low = F.when(flat, F.col("yl")).otherwise(F.greatest(F.col("yl"), F.least(down("xa"), down("xb"))))
        high = F.when(flat, F.col("yh")).otherwise(F.least(F.col("yh"), F.greatest(up("xa"), up("xb"))))
        df = df.withColumns({"yl": low, "yh": high}).where("yl <= yh")
    df = df.withColumn("gy", F.explode(F.expr("sequence((yl - y0) div ch, (yh - y0) div ch)")))
    return df.select("gx", "gy", *segs.columns, *((F.expr("(yl - y0) div ch").alias("g0"), "x0", "cw") if owners else ()))


def owned() -> Column:
    """Whether the cell of a row is the one where its two intersecting segments (x1.., o_x1..) count as a pair: in the column of a common
    point, the first row that both meet. Both covers hold the cell of any common point, so each pair has just one such cell.

    The point's abscissa x1 + dx * n / d is taken in doubles, and exactly where that falls within a thousandth of a column's border.
    """
    d = "((x2 - x1) * (o_y2 - o_y1) - (y2 - y1) * (o_x2 - o_x1))"
    n = "((o_x1 - x1) * (o_y2 - o_y1) - (o_y1 - y1) * (o_x2 - o_x1))"
    near = f"(x1 - x0 + (x2 - x1) * (cast({n} as double) / {d}))"
    wide = lambda v: f"cast({v} as decimal(38, 0))"
    exact = f"(({wide('x1 - x0')} * {wide(d)} + {wide('x2 - x1')} * {wide(n)}) * sign({d})::bigint) div ({wide('cw')} * {wide(f'abs({d})')})"
    border = f"abs({near} - round({near} / cw) * cw) < 1e-3"
    column = f"if({d} = 0, (greatest(least(x1, x2), least(o_x1, o_x2)) - x0) div cw, if({border}, {exact}, floor({near} / cw)))"
    return F.expr(f"gy = greatest(g0, o_g0) and gx = {column}")


@dataclass
class GridIndex:
    spec: DataFrame
    cells: DataFrame
    cover: str = "exact"
    sides: DataFrame | None = None


def build_index(sides: DataFrame, per_cell: float = 3.0, cover: str = "exact", keep: bool = False) -> GridIndex:
    """Spec (one row, never collected) and cells of the sides, which are computed once and written. keep: the cells are written as well,
    dealt and sorted by cell, for indexes that many queries use."""
    sides = written(sides, "sides")
    spec = grid_spec(sides, per_cell)
    cells = assign_cells(sides, spec, cover)
    if keep:
        spec, cells = written(spec, "grid-spec"), written(cells.repartition("gx", "gy").sortWithinPartitions("gx", "gy"), "grid-cells")
    return GridIndex(spec, cells, cover, sides)


def save_index(index: GridIndex, path: str) -> None:
    index.spec.write.mode("overwrite").parquet(f"{path}/spec")
    index.cells.repartitionByRange("gx", "gy").sortWithinPartitions("gx", "gy").write.mode("overwrite").parquet(f"{path}/cells")


def load_index(spark: SparkSession, path: str, cover: str = "exact") -> GridIndex:
    return GridIndex(spark.read.parquet(f"{path}/spec"), spark.read.parquet(f"{path}/cells"), cover)


def probe(segs: DataFrame, index: GridIndex) -> DataFrame:
    """Every meeting of a segment with a side in a common cell (a superset of the intersecting pairs): segs' columns, poly_id, side_id, o_*."""
    cells = index.cells.select("gx", "gy", "poly_id", "side_id", *(F.col(c).alias(f"o_{c}") for c in ENDS))
    return assign_cells(segs, index.spec, index.cover).join(cells, ["gx", "gy"])


def density(index: GridIndex) -> DataFrame:
    """g, n_sides, incidences, nonempty, max_per_cell, and averages: sides per cell, incidences per cell and per non-empty cell."""
    per = index.cells.groupBy("gx", "gy").agg(F.count("*").alias("n")).agg(F.coalesce(F.sum("n"), F.lit(0)).alias("incidences"), F.count("*").alias("nonempty"), F.coalesce(F.max("n"), F.lit(0)).alias("max_per_cell"))
    out = per.crossJoin(F.broadcast(index.spec.select("g", "n_sides")))
    return out.select(
        "g", "n_sides", "incidences", "nonempty", "max_per_cell", F.round(F.col("n_sides") / (F.col("g") * F.col("g")), 6).alias("sides_per_cell"),
        F.round(F.col("incidences") / (F.col("g") * F.col("g")), 6).alias("incidences_per_cell"), F.round(F.col("incidences") / F.greatest("nonempty", F.lit(1)), 6).alias("incidences_per_full_cell"),
    )


def intersecting_pairs(a: DataFrame, b: DataFrame, a_id: str, b_id: str, per_cell: float = 3.0, mode: str = "closed", cover: str = "exact", count: bool = False) -> DataFrame:
    """a_id, b_id of all intersecting pairs of rows of two segment sets, by cell equi-join on the grid of b. A pair that meets in several
    cells is kept in one of them, so pairs are not shuffled. count: instead of pairs, ka and n, the number of larger kb (if any) that it meets;
    whole-number ids are counted where they meet, in arrays, so that long segments, of which most meet, make no row for each pair."""
    if count:
        if all(isinstance(df.schema[c].dataType, T.IntegralType) for df, c in ((a, a_id), (b, b_id))):
            return _counted(a, b, a_id, b_id, mode)
        return intersecting_pairs(a, b, a_id, b_id, per_cell, mode, cover).where("ka < kb").groupBy("ka").agg(F.count("*").alias("n"))
    spec = grid_spec(b, per_cell)
    left = assign_cells(a.select(F.col(a_id).alias("ka"), *ENDS), spec, cover, owners=True)
    right = assign_cells(b.select(F.col(b_id).alias("kb"), *ENDS), spec, cover, owners=True).select("gx", "gy", "kb", *(F.col(c).alias(f"o_{c}") for c in (*ENDS, "g0")))
    hits = left.join(right, ["gx", "gy"]).where(segments_intersect(ends(), ends("o_"), mode) & owned())
    return hits.select("ka", "kb")


def _counted(a: DataFrame, b: DataFrame, a_id: str, b_id: str, mode: str) -> DataFrame:
    """ka, n by coarse cells of boxes. A pair belongs to the cell of the larger of its first columns and the larger of its first rows: by
    whether column and row are a segment's first, rows of a cell have four kinds, and only some kinds can be a pair of that cell."""
    spark = a.sparkSession
    spec = written(grid_spec(b, COUNT_CELL), "count-spec")
    first = (F.col("gx") == F.expr("(greatest(least(x1, x2), x0) - x0) div cw")).cast("int") * 2 + (F.col("gy") == F.col("g0")).cast("int")
    longs = lambda df, c: df.select(F.col(c).cast("long").alias("k"), *(F.col(e).cast("long").alias(e) for e in ENDS)).na.drop()
    cells = lambda df, c, name: written(assign_cells(longs(df, c), spec, "bbox", owners=True).select("gx", "gy", "k", *ENDS, first.alias("kind")), name)
    left = cells(a, a_id, "count-left")
    right = left.toDF(*left.columns) if a is b and a_id == b_id else cells(b, b_id, "count-right")
    shares = left.groupBy("gx", "gy").agg(F.ceil(F.count("*") / COUNT_ROWS).cast("int").alias("shares"))
    shares = F.broadcast(written(shares, "count-shares"))
    tasks = max(spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions")))
    # dealt by number, as the rows are few and the pairs many
    dealt = lambda df: df.select("gx", "gy", "share", "k", *ENDS, "kind").repartition(tasks, "gx", "gy", "share").groupBy("gx", "gy", "share")
    left = left.join(shares, ["gx", "gy"]).withColumn("share", F.expr("cast(pmod(xxhash64(k), shares) as int)"))
    right = right.join(shares, ["gx", "gy"]).withColumn("share", F.explode(F.expr("sequence(0, shares - 1)")))
    met = dealt(left).cogroup(dealt(right)).applyInArrow(_count_in_cell(mode), "ka long, n long")
    return met.groupBy("ka").agg(F.sum("n").alias("n"))


def _count_in_cell(mode: str):
    def run(left, right):
        import numpy as np
        import pyarrow as pa

        names = ("k", *ENDS, "kind")
        one, two = ({c: t.column(c).to_numpy() for c in names} for t in (left, right))
        ids, counts = [], []
        if left.num_rows and right.num_rows:
            x, y = (min(int(v[f"{c}{i}"].min()) for v in (one, two) for i in (1, 2)) for c in "xy")
            span = max(int(v[f"{c}{i}"].max()) - low for c, low in (("x", x), ("y", y)) for v in (one, two) for i in (1, 2))
            kind = np.int64 if span > EXACT else np.float64
            sides = [{q: _lines(v, np.flatnonzero(v["kind"] == q), x, y, kind) for q in range(4)} for v in (one, two)]
            # 3: column and row are its first, 2: the column, 1: the row, 0: neither
            for q, others in ((3, (3, 2, 1, 0)), (2, (3, 1)), (1, (3, 2)), (0, (3,))):
                k = sides[0][q][0]
                if len(k):
                    ids.append(k)
                    counts.append(sum(_meetings(sides[0][q], sides[1][r], mode) for r in others))
        n = np.concatenate(counts) if counts else np.array([], np.int64)
        k = np.concatenate(ids) if ids else n
        return pa.table({"ka": pa.array(k[n > 0], pa.int64()), "n": pa.array(n[n > 0], pa.int64())})

    return run


def _lines(v: dict, rows, x: int, y: int, kind):
    """Rows by id: ids, factors of their lines (by which the turn to a point is a product), both ends with 1, and the ends."""
    import numpy as np

    rows = rows[np.argsort(v["k"][rows], kind="stable")]
    x1, y1, x2, y2 = (v[c][rows] - low for c, low in zip(ENDS, (x, y, x, y)))
    line = np.stack([y1 - y2, x2 - x1, x1 * (y2 - y1) - y1 * (x2 - x1)], 1).astype(kind)
    ends = [np.stack([p, q, np.ones_like(p)], 1).astype(kind) for p, q in ((x1, y1), (x2, y2))]
    return v["k"][rows], line, *ends, (x1, y1, x2, y2)


def _meetings(one, two, mode: str):
    """For each row of one, the rows of two with larger ids that it meets."""
    import numpy as np

    (k, line, p, q, own), (k2, line2, p2, q2, far) = one, two
    out = np.zeros(len(k), np.int64)
    high, wide = COUNT_BLOCK
    sign = np.sign if line.dtype.kind == "i" else (lambda v: v)
    for a in range(0, len(k), high):
        i = slice(a, a + high)
        for b in range(int(np.searchsorted(k2, k[a], "right")), len(k2), wide):
            j = slice(b, b + wide)
            # both below or at 0: the ends of each lie on both sides of the other's line, or on it
            r = np.maximum(sign(line[i] @ p2[j].T) * sign(line[i] @ q2[j].T), sign(p[i] @ line2[j].T) * sign(q[i] @ line2[j].T))
            if k2[b] <= k[i][-1]:
                r[k[i][:, None] >= k2[j]] = 1
            out[i] += np.count_nonzero(r < 0, axis=1)
            if mode == "closed":
                u, w = np.nonzero(r == 0)
                if len(u):
                    # ends on a line; on one line all four are, and only boxes tell
                    s, t = [c[a + u] for c in own], [c[b + w] for c in far]
                    near = np.ones(len(u), bool)
                    for c in (0, 1):
                        near &= (np.maximum(s[c], s[c + 2]) >= np.minimum(t[c], t[c + 2])) & (np.maximum(t[c], t[c + 2]) >= np.minimum(s[c], s[c + 2]))
                    out[i] += np.bincount(u[near], minlength=len(k[i]))
    return out


def overlay_counts(sides: DataFrame, other: DataFrame) -> DataFrame:
    """poly_a, poly_b, crossings: pairs of intersecting sides of two polygon sets."""
    key = lambda df: df.withColumn("key", F.struct("poly_id", "side_id"))
    pairs = intersecting_pairs(key(sides), key(other), "key", "key")
    return pairs.groupBy(F.col("ka.poly_id").alias("poly_a"), F.col("kb.poly_id").alias("poly_b")).agg(F.count("*").alias("crossings"))
