"""Streams that change the map: which roads are closed now, and obstacle sides that join a kept index."""

from __future__ import annotations

from pyspark.sql import DataFrame

from ..operators.grid import assign_cells



def closed_roads(closures: DataFrame, late: str = "10 minutes") -> DataFrame:
    """road_id, closed_until, open: a row whenever a road's closing time moves on, and one when it is over in event time.

    closures: road_id, closed_at, open_at. A road closed again while closed stays closed until the later time.
    """
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def run(key, frames, state: GroupState):
        import pandas as pd

        if state.hasTimedOut:
            (until,) = state.get
            state.remove()
            yield pd.DataFrame({"road_id": [key[0]], "closed_until": [until], "open": [True]})
            return
        (until,) = state.get if state.exists else (pd.Timestamp(0),)
        last = max([until, *(f["open_at"].max() for f in frames)])
        moved = last > until
        state.update((last,))
        watermark = state.getCurrentWatermarkMs()
        state.setTimeoutTimestamp(max(int(last.value // 1_000_000), watermark + 1))
        if moved:
            yield pd.DataFrame({"road_id": [key[0]], "closed_until": [last], "open": [False]})

    rows = closures.withWatermark("closed_at", late).select("road_id", "closed_at", "open_at")
    return rows.groupBy("road_id").applyInPandasWithState(run, "road_id long, closed_until timestamp, open boolean", "closed_until timestamp", "update", GroupStateTimeout.EventTimeTimeout)


def upsert_sides(path: str, spec: DataFrame, cover: str = "exact"):
    """A foreachBatch function that appends the cells of new sides to the kept index at path, a folder a batch.

    A batch that is run again replaces its own folder, so nothing is counted twice; sides are taken once by (poly_id, side_id) in a batch.
    """

    def apply(batch: DataFrame, batch_id: int) -> None:
        sides = batch.dropDuplicates(["poly_id", "side_id"])
        assign_cells(sides, spec, cover).sortWithinPartitions("gx", "gy").write.mode("overwrite").parquet(f"{path}/cells/batch={batch_id}")

    return apply


def kept_cells(spark, path: str) -> DataFrame:
    """The cells of all batches, a side that came in several of them once."""
    rows = spark.read.parquet(f"{path}/cells")
    return rows.drop("batch").dropDuplicates(["gx", "gy", "poly_id", "side_id"])


