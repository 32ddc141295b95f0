"""The recursive query reads written steps, so that its rounds do not work the arcs out again."""

from routegrid.plans import sql_surface


def test_rounds_read_written_steps(spark):
    nodes = spark.createDataFrame([(i, 100 * i, 0) for i in range(4)], "node_id long, x long, y long")
    arcs = spark.createDataFrame([(0, 1, 1000), (0, 1, 1200), (1, 2, 1000), (2, 3, 1500), (0, 2, 2500)], "src long, dst long, len long")
    trips = spark.createDataFrame([(1, 0, 2, 2000), (2, 0, 3, 3500), (3, 3, 0, 9000), (4, 1, 1, 0)], "trip_id long, s long, t long, bound long")
    found = sql_surface.recursive_costs(trips, nodes, arcs)
    plan = found._jdf.queryExecution().optimizedPlan().toString()
    assert "LogicalRDD" not in plan and "parquet" in plan.lower()
    assert {r["trip_id"]: r["cost"] for r in found.collect()} == {1: 2000, 2: 3500, 4: 0}


def test_ways_are_merged_between_passes(spark):
    """All ways of 14 x 14 roads of one length are cheapest: unrolled whole, there are 40 million, above the limit of a recursion."""
    n = 15
    nodes = spark.createDataFrame([(n * i + j, 100 * i, 100 * j) for i in range(n) for j in range(n)], "node_id long, x long, y long")
    ends = [(n * i + j, n * (i + a) + j + b) for i in range(n) for j in range(n) for a, b in ((0, 1), (1, 0)) if i + a < n and j + b < n]
    arcs = spark.createDataFrame([(*e, 1000 + e[0] % 3) for a, b in ends for e in ((a, b), (b, a))], "src long, dst long, len long")
    trips = spark.createDataFrame([(1, 0, n * n - 1, 28060), (2, n * n - 1, 0, 28060), (3, 0, n * n - 1, 27999)], "trip_id long, s long, t long, bound long")
    out = {(a, b): 1000 + a % 3 for pair in ends for a, b in (pair, pair[::-1])}
    want = {}
    for trip, s, t in ((1, 0, n * n - 1), (2, n * n - 1, 0)):
        best = {s: 0}
        for _ in range(n * n):
            for (a, b), w in out.items():
                if a in best and best[a] + w < best.get(b, 1 << 60):
                    best[b] = best[a] + w
        want[trip] = best[t]
    assert {r["trip_id"]: r["cost"] for r in sql_surface.recursive_costs(trips, nodes, arcs).collect()} == want
