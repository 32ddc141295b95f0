"""A wave is two mean weights wide, and costs do not hang on the width."""

import numpy as np

from routegrid.operators import waves
from routegrid.operators.local_search import Packed


def test_width(monkeypatch):
    r = np.random.default_rng(3)
    src, dst, w = r.integers(0, 60, 300), r.integers(0, 60, 300), r.integers(1, 50, 300)
    graph = Packed({"node_id": np.arange(60), "x": r.integers(0, 9, 60), "y": r.integers(0, 9, 60)}, {"src": src, "dst": dst, "road_id": np.arange(300), "len": w, "time": w})
    assert waves.Waves(graph, "distance").width == 2 * int(np.mean(graph.len))
    of = lambda: {i: g.tolist() for i, g in waves.costs(graph, np.arange(60), "distance")}
    wide, plain = of(), waves.Waves.__init__

    def narrow(self, *a):
        plain(self, *a)
        self.width = 1

    monkeypatch.setattr(waves.Waves, "__init__", narrow)
    assert of() == wide
