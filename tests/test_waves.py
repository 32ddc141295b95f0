"""Searches in waves of arrays against searches of one node at a time, and the size of map that the packed graph takes."""

import random

import numpy as np
import pytest

from routegrid import catalogue
from routegrid.operators import local_search, waves
from routegrid.operators.graph import build_arcs
from routegrid.operators.lexicographic import lexicographic

SPEEDS = (120, 70)


def lattice(side=12, seed=5):
    """A map with one-way arcs, two arcs of one pair, pockets that are left but not entered, and ties."""
    pick = random.Random(seed)
    nodes = {"node_id": [3 * i + 7 for i in range(side * side)], "x": [10_000 * (i % side) + pick.randrange(5) * 500 for i in range(side * side)], "y": [10_000 * (i // side) for i in range(side * side)]}
    arcs = []
    for i in range(side * side):
        for j in (i + 1 if i % side < side - 1 else None, i + side if i + side < side * side else None):
            for u, v in ((i, j), (j, i)):
                if j is not None and pick.random() < 0.75 and v != 40:
                    length = 10 * 12_100 + pick.randrange(3) * 1000
                    arcs.append((3 * u + 7, 3 * v + 7, len(arcs) // 2, length, -(-36 * length // (10 * pick.choice((50, 120))))))
    arcs.append((*arcs[0][:2], 9999, arcs[0][3] + 1, arcs[0][4]))
    return nodes, dict(zip(("src", "dst", "road_id", "len", "time"), map(list, zip(*arcs))))


@pytest.mark.parametrize("criterion", ["distance", "time"])
@pytest.mark.parametrize("heuristic, weight", [("straight", (1, 1)), ("straight", (1, 2)), ("zero", (1, 1)), ("landmark", (1, 1))])
@pytest.mark.parametrize("closed", [(), tuple(range(0, 200, 7))])
def test_routes_equal_single_searches(criterion, heuristic, weight, closed):
    graph = local_search.Packed(*lattice())
    graph = graph.without(np.array(closed)) if closed else graph
    if heuristic == "landmark":
        graph.add_landmarks(criterion)
    pick = random.Random(1)
    trips = [(pick.randrange(144), pick.randrange(144)) for _ in range(150)] + [(3, 3), (0, 40), (40, 40)]
    found = {i: rest for i, *rest in waves.routes(graph, [s for s, _ in trips], [t for _, t in trips], criterion, heuristic, SPEEDS, weight)}
    assert len(found) == len(trips)
    at = {(r[0], r[1], r[2]): r[3] for v in range(144) for r in [(v, *arc[:2], arc[2 if criterion == "distance" else 3]) for arc in graph.lists()[0][v]]}
    for i, (s, t) in enumerate(trips):
        want = local_search.best_first(graph, s, t, criterion, local_search.estimator(graph, t, criterion, heuristic, *SPEEDS, weight), lambda road: False)
        cost, explored, path, _ = found[i]
        assert cost == want[0]
        if cost is not None:
            assert explored == want[1] or (heuristic == "landmark" and explored > want[1])  # also nodes that no longer reach a landmark
            hops = [((a - 7) // 3, (b - 7) // 3) for a, b in zip(path, path[1:])]
            assert (path[0] - 7) // 3 == s and (path[-1] - 7) // 3 == t
            assert cost == sum(min(w for (u, v, _), w in at.items() if (u, v) == hop) for hop in hops)
        else:
            assert path == []


def test_single_searches_on_slices(monkeypatch):
    graph = local_search.Packed(*lattice()).without(np.array([3, 9]))
    rows, _, _, index = graph.lists()
    monkeypatch.setattr(local_search, "LISTED_ARCS", 0)
    lean = graph.without(np.array([], np.int64))
    again, _, _, positions = lean.lists()
    assert isinstance(again, local_search.Slices) and list(again) == rows
    assert [positions.get(k) for k in (7, 10, 8, None)] == [index.get(k) for k in (7, 10, 8, None)] == [0, 1, None, None]


def test_a_map_of_a_gigabyte_is_packed():
    """1.2 million nodes and 4.9 million arcs were refused, so queries failed or fell back on rounds of joins."""
    assert local_search.ARC_BYTES * 4_900_000 + local_search.NODE_BYTES * 1_200_000 <= local_search.MOST_BYTES
    nodes, arcs = lattice()
    graph = local_search.Packed(nodes, arcs)
    held = sum(a.nbytes for side in (graph, graph.reversed()) for a in (side.dst, side.road, side.len, side.time))
    assert held <= local_search.ARC_BYTES * len(arcs["src"])


def test_reach_and_lexicographic(spark):
    nodes, arcs = lattice()
    graph = local_search.Packed(nodes, arcs)
    sources = spark.createDataFrame([(7,), (7,), (31,), (-1,)], "s long")
    found = {r["src"]: (r["reached"], r["total"]) for r in local_search.reach(sources, graph).collect()}
    rows = local_search.sssp(sources, graph).collect()
    assert found == {s: (len(own), sum(own)) for s in (7, 31) for own in [[r["g"] for r in rows if r["src"] == s]]}
    for s in (7, 31):
        single = [local_search.best_first(graph, (s - 7) // 3, t, "distance", lambda v: 0, lambda road: False)[0] for t in range(144)]
        assert {r["node_id"]: r["g"] for r in rows if r["src"] == s} == {3 * t + 7: c for t, c in enumerate(single) if c is not None}
    pick = random.Random(2)
    ranked = arcs | {"forbidden": [pick.choice((0, 0, 0, 500)) for _ in arcs["src"]], "climb": [pick.randrange(3) for _ in arcs["src"]]}
    trips = spark.createDataFrame([(1, 7, 7 + 3 * 143), (2, 7, 7), (3, 7, 7 + 3 * 40), (4, -1, 7)], "trip_id long, s long, t long")
    got = {r["trip_id"]: r[3:] for r in lexicographic(trips, local_search.Packed(nodes, ranked, ("forbidden", "climb"))).collect()}
    best = {7: (0, 0, 0)}
    for _ in range(144):
        for u, v, f, c, n in zip(*(ranked[k] for k in ("src", "dst", "forbidden", "climb", "len"))):
            if u in best:
                best[v] = min(best.get(v, (1 << 60,)), (best[u][0] + f, best[u][1] + c, best[u][2] + n))
    assert got == {1: ("found", *best[7 + 3 * 143]), 2: ("found", 0, 0, 0), 3: ("unreachable", None, None, None), 4: ("unreachable", None, None, None)}


def test_pack_keeps_wide_numbers(spark):
    w = catalogue.World(spark, "/root/testdata/sf0.001")
    arcs = build_arcs(w.roads).selectExpr("src", "dst", "road_id + 5000000000 as road_id", "len", "time")
    graph = local_search.pack(w.nodes, arcs)
    assert graph.road.dtype == np.int64 and int(graph.road.min()) >= 5_000_000_000 and len(graph.road) == arcs.count()
    with pytest.raises(local_search.TooLarge):
        local_search.pack(w.nodes, arcs, most_bytes=1000)
