"""Connected components of a link table: smallest label spreads along links, labels jump to their label's label, until nothing moves."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import written


def connected(links: DataFrame) -> DataFrame:
    """id, component (smallest id reachable) for every id in links (a, b). Each round is written to the shared folder."""
    both = links.select("a", "b").unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b"))).where("a != b").distinct()
    edges = written(both, "links")
    labels = written(edges.groupBy(F.col("a").alias("id")).agg(F.least(F.min("b"), F.first("a")).alias("component")), "labels")
    while True:
        near = edges.join(labels, edges.b == labels.id).groupBy("a").agg(F.min("component").alias("near"))
        spread = labels.join(near, labels.id == near.a).select("id", F.col("component").alias("old"), F.least("component", "near").alias("component"))
        up = spread.select(F.col("id").alias("up"), F.col("component").alias("top"))
        moved = written(spread.join(up, spread.component == up.up, "left").select("id", "old", F.least("component", "top").alias("component")), "labels")
        labels = moved.drop("old")
        if moved.where("old != component").isEmpty():
            return labels
