"""Streams against the same functions in batch, the shapefile round trip, and routes in SQL."""

import pytest
from pyspark.sql import functions as F

from routegrid import catalogue
from routegrid.operators import grid
from routegrid.plans import planner, sql_surface
from routegrid.sources import shapefile, tables
from routegrid.streaming import live, pings

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def events(spark, tmp_path_factory):
    """The events as a folder of files in order of time, and as a stream of one file a trigger."""
    path = str(tmp_path_factory.mktemp("events"))
    rows = tables.read(spark, SF, "events").orderBy("ts").coalesce(1)
    rows.write.option("maxRecordsPerFile", 400).mode("overwrite").parquet(path)
    return spark.read.parquet(path), lambda: spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 2).parquet(path)


def run(df, name, mode="append"):
    query = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    query.awaitTermination(120)
    query.stop()
    return df.sparkSession.table(name), query


def test_tumbling_and_interval_join(spark, events):
    batch, stream = events
    n = tables.read(spark, SF, "part").count()
    whole = {tuple(r) for r in pings.counts(pings.pings(batch, n)).collect()}
    live_rows = {tuple(r) for r in run(pings.counts(pings.pings(stream(), n)), "tumbling")[0].collect()}
    assert live_rows <= whole and len(live_rows) > 0.8 * len(whole)  # the last windows are still open
    both = pings.at_closures(pings.pings(batch, n), pings.closures(batch, n)).collect()
    found = run(pings.at_closures(pings.pings(stream(), n), pings.closures(stream(), n)), "joined")[0].collect()
    assert sorted(map(tuple, both)) == sorted(map(tuple, found))


def test_closed_roads(spark, events):
    batch, stream = events
    n = tables.read(spark, SF, "part").count()
    rows = run(live.closed_roads(pings.closures(stream(), n)), "closed", "update")[0]
    last = {r["road_id"]: r["until"] for r in rows.where("not open").groupBy("road_id").agg(F.max("closed_until").alias("until")).collect()}
    want = {r["road_id"]: r["until"] for r in pings.closures(batch, n).groupBy("road_id").agg(F.max("open_at").alias("until")).collect()}
    assert last == want and rows.where("open").count() > 0


def test_sides_join_a_kept_index(spark, tmp_path):
    w = catalogue.World(spark, SF)
    sides, path = w.sides("O2"), str(tmp_path / "sides")
    sides.unionByName(sides.limit(10)).repartition(3).write.parquet(path)
    spec = grid.grid_spec(spark.read.parquet(path).distinct())
    add = live.upsert_sides(str(tmp_path / "index"), spec)
    query = spark.readStream.schema(sides.schema).option("maxFilesPerTrigger", 1).parquet(path).writeStream.foreachBatch(add).option("checkpointLocation", str(tmp_path / "ck")).trigger(availableNow=True).start()
    query.awaitTermination(120)
    got, want = live.kept_cells(spark, str(tmp_path / "index")), grid.build_index(sides).cells
    assert sorted(map(tuple, got.select("gx", "gy", "poly_id", "side_id").collect())) == sorted(map(tuple, want.select("gx", "gy", "poly_id", "side_id").collect()))


def test_shapefile_round_trip(spark, tmp_path):
    shapefile.register(spark)
    roads = tables.roads(spark, SF).orderBy("road_id").limit(40).collect()
    records = [([[(float(p["x"]), float(p["y"])) for p in r["pts"]]], (r["road_id"], r["speed"])) for r in roads] + [(None, (-1, 0)), ([[(0.0, 0.0), (1.0, 1.0)], [(5.0, 5.0), (6.0, 7.5)]], (-2, 30))]
    shapefile.write_shapefile(str(tmp_path / "roads.shp"), records, [("id", 12), ("speed", 5)])
    got = spark.read.format("shapefile").load(str(tmp_path)).orderBy("record").collect()
    assert [(None if r["parts"] is None else [[tuple(p) for p in part] for part in r["parts"]], (int(r["id"]), int(r["speed"]))) for r in got] == records


def test_routes_in_sql(spark):
    w = catalogue.World(spark, SF, 20)
    sql_surface.register_plan_route(spark, w.prepared)
    w.trips.createOrReplaceTempView("some_trips")
    got = spark.sql("SELECT trip_id, r.cost FROM some_trips, LATERAL plan_route(s, t, 'distance') r").collect()
    want = planner.plan(w.trips, w.nodes, w.roads).select("trip_id", "cost").collect()
    assert sorted((r[0], r[1] or -1) for r in got) == sorted((r[0], r[1] or -1) for r in want)
