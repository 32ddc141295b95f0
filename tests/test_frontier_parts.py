"""The frontier search follows labels through whole parts of the map a round, not one road."""

import random

import pytest

from routegrid.operators import frontier

from .test_whole_trips import cheapest


@pytest.mark.parametrize("delta", [None, 12000])
def test_parts_give_every_cost_and_path(spark, monkeypatch, delta):
    pick = random.Random(7)
    n = 24
    nodes = [(n * i + j, 100 * i + pick.randrange(30), 100 * j + pick.randrange(30)) for i in range(n) for j in range(n)] + [(n * n, 0, 50)]
    at = {k: (x, y) for k, x, y in nodes}
    ends = [(n * i + j, n * (i + a) + j + b) for i in range(n) for j in range(n) for a, b in ((0, 1), (1, 0), (0, -1), (-1, 0)) if 0 <= i + a < n and 0 <= j + b < n]
    far = lambda a, b: int(10 * ((at[a][0] - at[b][0]) ** 2 + (at[a][1] - at[b][1]) ** 2) ** 0.5) + 1
    rows = [(a, b, i, far(a, b) + pick.randrange(900), 1) for i, (a, b) in enumerate(ends) if pick.random() < 0.8]
    rows += [(n * n, 5, 10**6, 1500, 1), (7, 10**9, 10**6 + 1, 1, 1)]
    trips = [(i, pick.randrange(n * n), pick.randrange(n * n)) for i in range(30)] + [(30, 3, 3), (31, 3, n * n), (32, n * n, 400), (33, 4, -1), (34, None, 4)]
    arcs = spark.createDataFrame(rows, "src long, dst long, road_id long, len long, time long")
    rounds, keep = [], frontier.written
    monkeypatch.setattr(frontier, "written", lambda df, name: (rounds.append(name), keep(df, name))[1])
    monkeypatch.setattr(frontier, "PART_NODES", 60)
    speeds = spark.createDataFrame([(100, 60)], "vmax int, vavg long")
    found = frontier.search(spark.createDataFrame(trips, "trip_id long, s long, t long"), spark.createDataFrame(nodes, "node_id long, x long, y long"), arcs, "distance", speeds, delta=delta).collect()
    best, least = cheapest(arcs, {s for _, s, _ in trips if s is not None}), {}
    for a, b, _, w, _ in rows:
        least[a, b] = min(w, least.get((a, b), w))
    assert sorted(r["trip_id"] for r in found) == list(range(35))
    for r in found:
        known = r["s"] in at and r["t"] in at
        assert r["cost"] == (best.get((r["s"], r["t"])) if known else None) and r["status"] == ("unreachable" if r["cost"] is None else "found")
        path = r["path"]
        if r["cost"] is None:
            assert path == []
        else:
            assert (path[0], path[-1]) == (r["s"], r["t"]) and sum(least[hop] for hop in zip(path, path[1:])) == r["cost"]
            straight = lambda v: int(10 * ((at[v][0] - at[r["t"]][0]) ** 2 + (at[v][1] - at[r["t"]][1]) ** 2) ** 0.5)  # noqa: B023, E731
            assert r["explored"] == sum(1 for v in at if best.get((r["s"], v), 1 << 60) + straight(v) < r["cost"])
    # the longest ways have more than 30 roads; a round for each road wrote as many tables of labels
    if delta is None:
        assert rounds.count("wave") < 20
