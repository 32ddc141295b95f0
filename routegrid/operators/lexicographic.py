"""Routes by several costs in order of rank: least length inside forbidden areas, then least climb, then least length."""

from __future__ import annotations

from pyspark.sql import DataFrame

from . import waves
from .local_search import Packed, Positions

#: Tasks a core: few trips may each search the whole map, and a core that is done takes the next.
TASKS = 4


def lexicographic(trips: DataFrame, graph: Packed) -> DataFrame:
    """trip_id, s, t, status, forbidden, climb, len. The graph's arcs have the extra columns forbidden and climb, 0 or more. Unknown ends
    are unreachable. One search in waves per cost, each on the ways that are cheapest by the costs before it."""
    sc = trips.sparkSession.sparkContext
    held = graph.shared(sc)

    def run(batches):
        import pandas as pd

        graph = held()
        index = Positions(graph.ids)
        for batch in batches:
            rows = list(batch.itertuples(index=False))
            known = [(row, index.get(row.s), index.get(row.t)) for row in rows]
            known = [k for k in known if k[1] is not None and k[2] is not None]
            found = {known[i][0]: costs for i, costs in waves.ranked(graph, [k[1] for k in known], [k[2] for k in known], ("forbidden", "climb", "distance"))}
            best = [found.get(row) for row in rows]
            out = [(row.trip_id, row.s, row.t, "found" if costs else "unreachable", *(costs or (None, None, None))) for row, costs in zip(rows, best)]
            frame = pd.DataFrame(out, columns=["trip_id", "s", "t", "status", "forbidden", "climb", "len"])
            yield frame.astype({c: "Int64" for c in ("forbidden", "climb", "len")})

    dealt = trips.select("trip_id", "s", "t").repartition(TASKS * sc.defaultParallelism, "trip_id")
    return dealt.mapInPandas(run, "trip_id long, s long, t long, status string, forbidden long, climb long, len long")
