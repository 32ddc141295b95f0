"""Road maps, obstacle sides and trips, derived from the star-schema tables (rules: FIXTURES.md). All coordinates are long integers."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F


#: Random trips of the experiments.
TRIPS = 3000


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _lattice(rows: DataFrame) -> DataFrame:
    """One row: n, w columns and h rows of the map."""
    n = rows.agg(F.count("*").alias("n"))
    return n.withColumn("w", F.ceil(F.sqrt("n")).cast("long")).withColumn("h", F.expr("n div w"))


def _points(spark: SparkSession, sf_dir: str, road_map: str) -> DataFrame:
    """node_id, x, y and what decides a node's roads: diagonal, speed, oneway."""
    if road_map == "P":
        t = read(spark, sf_dir, "part")
        speed = F.expr("CASE p_type WHEN 'ECONOMY' THEN 120 WHEN 'LARGE' THEN 100 WHEN 'MEDIUM' THEN 80 WHEN 'PROMO' THEN 60 WHEN 'SMALL' THEN 50 ELSE 30 END")
        rows = t.select(
            F.col("p_partkey").alias("node_id"), (100 * F.col("p_size")).cast("long").alias("dx"), (200 * F.regexp_extract("p_brand", r"(\d+)", 1).cast("long")).alias("dy"),
            F.col("p_type").isin("ECONOMY", "PROMO").alias("diagonal"), speed.alias("speed"),
            F.when(F.col("p_size") % 5 == 0, F.when(F.col("p_partkey") % 2 == 0, 1).otherwise(-1)).otherwise(0).alias("oneway"),
        )
    else:
        t = read(spark, sf_dir, "orders")
        speed = F.expr("CASE substring(o_orderpriority, 1, 1) WHEN '1' THEN 120 WHEN '2' THEN 100 WHEN '3' THEN 80 WHEN '4' THEN 50 ELSE 30 END")
        rows = t.select(
            F.col("o_orderkey").alias("node_id"), (100 * F.dayofmonth("o_orderdate")).cast("long").alias("dx"), (100 * (1 + F.col("o_custkey") % 40)).alias("dy"),
            (F.col("o_orderpriority") == "1-URGENT").alias("diagonal"), speed.alias("speed"),
            F.when((F.col("o_orderstatus") == "P") & (F.col("o_orderkey") % 2 == 0), 1).otherwise(0).alias("oneway"),
        )
    rows = rows.crossJoin(F.broadcast(_lattice(t)))
    return rows.withColumn("x", 10000 * (F.col("node_id") % F.col("w")) + F.col("dx")).withColumn("y", 10000 * F.expr("node_id div w") + F.col("dy"))


def nodes(spark: SparkSession, sf_dir: str, road_map: str = "P") -> DataFrame:
    return _points(spark, sf_dir, road_map).select("node_id", "x", "y")


def roads(spark: SparkSession, sf_dir: str, road_map: str = "P") -> DataFrame:
    """road_id, a, b, kind, oneway (1: a to b, -1: b to a, 0: both), speed, pts."""
    ends = _points(spark, sf_dir, road_map)
    east = (F.col("node_id") % F.col("w") < F.col("w") - 1)
    targets = F.array(
        F.when(east & (F.col("node_id") + 1 < F.col("n")), F.struct(F.lit(0).alias("kind"), (F.col("node_id") + 1).alias("b"))),
        F.when(F.col("node_id") + F.col("w") < F.col("n"), F.struct(F.lit(1).alias("kind"), (F.col("node_id") + F.col("w")).alias("b"))),
        F.when(east & F.col("diagonal") & (F.col("node_id") + F.col("w") + 1 < F.col("n")), F.struct(F.lit(2).alias("kind"), (F.col("node_id") + F.col("w") + 1).alias("b"))),
    )
    out = ends.select("node_id", "x", "y", "speed", "oneway", F.explode(F.array_compact(targets)).alias("r")).select(F.col("node_id").alias("a"), "x", "y", "speed", "oneway", "r.kind", "r.b")
    # dealt by number: a small file is one split, and with a broadcast far side one task would make the points of all roads
    out = out.repartition(2 * spark.sparkContext.defaultParallelism, "a")
    far = ends.select(F.col("node_id").alias("b"), F.col("x").alias("xb"), F.col("y").alias("yb"))
    # spelled out per number of pieces, as an expression over a sequence is interpreted row by row
    inner = lambda v, m, j: F.expr(f"({v} * {m - j} + {v}b * {j}) div {m}") + (0 if j in (0, m) else F.expr(f"100 * (({'31 * a + 17' if v == 'x' else '13 * a + 29'} * {j} + {7 if v == 'x' else 5} * kind) % 11 - 5)"))
    line = lambda m: F.array(*(F.struct(*(inner(v, m, j).alias(v) for v in "xy")) for j in range(m + 1)))
    pts = F.when(F.col("a") % 8 == 0, line(4)).otherwise(line(3))
    return out.join(far, "b").select((4 * F.col("a") + F.col("kind")).alias("road_id"), "a", "b", "kind", "oneway", "speed", pts.alias("pts"))


def _ring(points: DataFrame, radius: Column) -> DataFrame:
    """Ring points poly_id, side_id, x, y from rows with poly_id, i, n, f (per cent), cx, cy."""
    df = points.withColumn("r", radius.cast("long")).withColumn("p", F.expr("4 * r * i div n")).withColumn("o", F.expr("p % r")).withColumn("q", F.expr("p div r"))
    dx = F.expr("CASE q WHEN 0 THEN r - o WHEN 1 THEN -o WHEN 2 THEN o - r ELSE o END")
    dy = F.expr("CASE q WHEN 0 THEN o WHEN 1 THEN r - o WHEN 2 THEN -o ELSE o - r END")
    df = df.withColumn("dx", dx).withColumn("dy", dy)
    return df.select("poly_id", F.col("i").alias("side_id"), "n", F.expr("(100 * cx + f * dx) div 100").alias("x"), F.expr("(100 * cy + f * dy) div 100").alias("y"))


def sides_of(points: DataFrame) -> DataFrame:
    """Sides of rings from their points in order: poly_id, side_id, x1, y1, x2, y2; the last point joins the first."""
    w = Window.partitionBy("poly_id").orderBy("side_id")
    nxt = lambda c: F.coalesce(F.lead(c).over(w), F.first(c).over(w))
    return points.select("poly_id", "side_id", F.col("x").alias("x1"), F.col("y").alias("y1"), nxt("x").alias("x2"), nxt("y").alias("y2"))


def obstacles(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Sides of obstacle set O0 (none), O1 (one diamond), O2 and O3 (rings), O4 (O3 off the map), O4e (O3 half over it)."""
    size = F.broadcast(_lattice(read(spark, sf_dir, "part")).select("w", "h"))
    if name in ("O0", "O1"):
        corner = read(spark, sf_dir, "region").where((F.col("r_regionkey") < 4) & F.lit(name == "O1")).crossJoin(size)
        corner = corner.withColumn("i", F.col("r_regionkey").cast("long"))
        x = F.expr("10000 * w div 2 + CASE i WHEN 0 THEN 15000 WHEN 2 THEN -15000 ELSE 0 END")
        y = F.expr("10000 * h div 2 + CASE i WHEN 1 THEN 15000 WHEN 3 THEN -15000 ELSE 0 END")
        return sides_of(corner.select(F.lit(0).cast("long").alias("poly_id"), F.col("i").alias("side_id"), x.alias("x"), y.alias("y")))
    cx = F.expr("10000 * ((7919 * poly_id) % (w - 2) + 1) + 5000")
    if name == "O2":
        rows = read(spark, sf_dir, "customer").select(F.col("c_nationkey").cast("long").alias("poly_id"), F.col("c_custkey").alias("key"), F.abs(F.round(F.col("c_acctbal") * 100)).cast("long").alias("cents"))
        rows = rows.join(F.broadcast(read(spark, sf_dir, "nation").select(F.col("n_nationkey").cast("long").alias("poly_id"))), "poly_id", "left_semi")
        order, radius = ["key"], F.lit(9000)
        f, cy = 70 + F.col("cents") % 31, F.expr("10000 * ((104729 * poly_id) % (h - 2) + 1) + 5000")
    else:
        b = read(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("poly_id"), F.abs(F.round(F.col("s_acctbal") * 100)).cast("long").alias("b"))
        rows = read(spark, sf_dir, "lineitem").select(F.col("l_suppkey").alias("poly_id"), "l_orderkey", "l_linenumber", "l_partkey", "l_extendedprice", F.col("l_quantity").cast("long").alias("quantity"))
        rows = rows.join(b, "poly_id")
        order, radius = ["l_orderkey", "l_linenumber", "l_partkey", "l_extendedprice"], 8000 + F.col("b") % 5000
        f, cy = 70 + F.expr("3 * quantity div 5"), F.expr("10000 * (b % (h - 2) + 1) + 5000")
    one = Window.partitionBy("poly_id")
    rows = rows.withColumn("i", (F.row_number().over(one.orderBy(*order)) - 1).cast("long")).withColumn("n", F.count("*").over(one)).crossJoin(size)
    points = rows.withColumn("f", f.cast("long")).withColumn("cx", cx).withColumn("cy", cy)
    ring = _ring(points, radius)
    if name in ("O4", "O4e"):
        ring = ring.crossJoin(size.select("w")).withColumn("x", F.col("x") + (10000 * (F.col("w") + 2) if name == "O4" else 10000 * F.expr("w div 2"))).drop("w")
    return sides_of(ring)


def moved(spark: SparkSession, sf_dir: str, rings: DataFrame, name: str) -> DataFrame:
    """Sides of O4 or O4e from those of O3, which are the same rings further east."""
    by = F.expr("10000 * (w + 2)" if name == "O4" else "10000 * (w div 2)")
    far = rings.crossJoin(F.broadcast(_lattice(read(spark, sf_dir, "part")).select("w")))
    return far.select("poly_id", "side_id", *(F.col(c) + by if c[0] == "x" else F.col(c) for c in ("x1", "y1", "x2", "y2"))).toDF("poly_id", "side_id", "x1", "y1", "x2", "y2")


def candidate_trips(spark: SparkSession, sf_dir: str, limit: int = TRIPS) -> DataFrame:
    """trip_id, s, t: from each line of an order to its next; the first `limit` by trip_id, as the workload states."""
    order = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice")
    rows = read(spark, sf_dir, "lineitem").select("l_orderkey", F.row_number().over(order).alias("rn"), F.col("l_partkey").alias("s"), F.lead("l_partkey").over(order).alias("t"))
    return rows.where("t is not null and s != t").select((64 * F.col("l_orderkey") + F.col("rn")).alias("trip_id"), "s", "t").orderBy("trip_id").limit(limit)


def irregular_segments(spark: SparkSession, sf_dir: str) -> DataFrame:
    """id, x1, y1, x2, y2 from the first four numbers of each embedding."""
    at = lambda i: F.floor(F.lit(1e6) * F.element_at("embedding", i).cast("double")).cast("long")
    return read(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), at(1).alias("x1"), at(2).alias("y1"), at(3).alias("x2"), at(4).alias("y2"))
