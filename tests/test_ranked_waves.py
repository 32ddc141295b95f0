"""Costs in order of rank, in waves of arrays over the graph that is packed already."""

import random

import numpy as np

from routegrid import catalogue, variants
from routegrid.operators import local_search, waves

SF = "/root/testdata/sf0.001"


def test_ranked_equals_relaxation(monkeypatch):
    pick = random.Random(4)
    n = 40
    rows = [(pick.randrange(n), pick.randrange(n), k, pick.randrange(1, 9), 1, pick.choice((0, 0, 0, 1 << 40)), pick.choice((0, 1, 50))) for k in range(110)]
    arcs = dict(zip(("src", "dst", "road_id", "len", "time", "forbidden", "climb"), (list(c) for c in zip(*rows))))
    graph = local_search.Packed({"node_id": range(n), "x": range(n), "y": [0] * n}, arcs)
    order = np.array([arcs["road_id"].index(r) for r in graph.road.tolist()])
    graph = graph.with_extra(**{c: np.array(arcs[c])[order] for c in ("forbidden", "climb")}).without(np.array([3, 5, 8]))
    trips = [(s, t) for s in range(0, n, 3) for t in range(n)]
    for labels in (1, 3 * 7 * n):  # one trip at a time, and seven
        monkeypatch.setattr(waves, "LABELS", labels)
        found = dict(waves.ranked(graph, [s for s, _ in trips], [t for _, t in trips], ("forbidden", "climb", "distance")))
        assert sorted(found) == list(range(len(trips)))
        for s in range(0, n, 3):
            best = {s: (0, 0, 0)}
            for _ in range(n):
                for u, v, road, length, _, forbidden, climb in rows:
                    if u in best and road not in (3, 5, 8):
                        best[v] = min(best.get(v, (1 << 60,)), (best[u][0] + forbidden, best[u][1] + climb, best[u][2] + length))
            assert {t: found[i] for i, (a, t) in enumerate(trips) if a == s and found[i]} == best


def test_the_map_is_packed_once(spark, monkeypatch):
    """A second graph for the ranked costs took the driver over 2 GB on a map of 1.2 million nodes."""
    packs, pack = [], local_search.pack
    monkeypatch.setattr(local_search, "pack", lambda *a, **k: packs.append(1) or pack(*a, **k))
    rows = variants.lex_cost(spark, SF).collect()
    assert len(packs) == 1 and len(rows) == catalogue.frontier_costs(spark, SF).count()
