"""The queries over all 3,000 trips, against plain Python on the smallest tables."""

import heapq
import statistics

import pytest

from routegrid import catalogue
from routegrid.operators import obstacles
from routegrid.operators.graph import build_arcs, usable_arcs

SF = "/root/testdata/sf0.001"


def cheapest(arcs, starts):
    """Start, node -> least length, by Dijkstra's algorithm."""
    out: dict = {}
    for r in arcs.collect():
        out.setdefault(r["src"], []).append((r["dst"], r["len"]))
    best = {}
    for s in starts:
        queue = [(0, s)]
        while queue:
            g, v = heapq.heappop(queue)
            if (s, v) not in best:
                best[s, v] = g
                for u, n in out.get(v, ()):
                    heapq.heappush(queue, (g + n, u))
    return best


@pytest.fixture(scope="module")
def world(spark):
    w = catalogue.World(spark, SF)
    rows = sorted(spark.read.parquet(f"{SF}/lineitem.parquet").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice").collect())
    orders: dict = {}
    for r in rows:
        orders.setdefault(r[0], []).append(r[2])
    trips = [(64 * order + rn, s, t) for order, parts in orders.items() for rn, (s, t) in enumerate(zip(parts, parts[1:]), 1)]
    return w, [t for t in trips if t[1] != t[2]][:3000]


def test_all_trips_are_routed(spark, world):
    w, trips = world
    found = catalogue.queries()
    assert sorted(map(tuple, found["trips_candidates"](spark, SF).collect())) == trips and len(trips) == 3000
    best = cheapest(build_arcs(w.roads), {s for _, s, _ in trips})
    assert {r["trip_id"]: r["cost"] for r in found["routes_free"](spark, SF).collect()} == {i: best.get((s, t)) for i, s, t in trips}
    costs = [(best[s, t], i) for i, s, t in trips if (s, t) in best]
    middle = int(2 * statistics.median(c for c, _ in costs))
    for name, key in (("close", lambda c: c), ("far", lambda c: -c), ("median", lambda c: abs(2 * c - middle))):
        want = [i for _, i in sorted((key(c), i) for c, i in costs)[:20]]
        assert [r["trip_id"] for r in sorted(found[f"trips_{name}"](spark, SF).collect(), key=lambda r: r["rank"])] == want


def test_frontier_takes_every_trip_set(spark, world):
    w, _ = world
    arcs = usable_arcs(build_arcs(w.roads), obstacles.blocked_roads(w.roads, w.index("O2")))
    found = catalogue.queries()["frontier_costs"](spark, SF).collect()
    chosen = {r["trip_id"] for r in w.trip_sets().collect()}
    best = cheapest(arcs, {r["s"] for r in found})
    assert {r["trip_id"] for r in found} == chosen and len(chosen) > 40
    assert all(r["cost"] == best.get((r["s"], r["t"])) for r in found)
