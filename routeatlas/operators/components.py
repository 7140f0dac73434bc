"""Connected components of an edge table by min-label rounds with shortcuts."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from routeatlas.functions.lineage import written


def connected_components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node, component): component is the smallest node id reachable.

    Each round takes the smallest label among a node's neighbours and then jumps
    to that label's own label, so chains shrink geometrically. Neighbours meet in
    a map-side combined minimum, so a hub costs no more than its edges. Edges with
    a null end are ignored; nodes without edges don't occur; no edges, no rows.
    """
    ends = edges.select(F.col(a).alias("x"), F.col(b).alias("y")).where("x is not null and y is not null")
    both = ends.unionByName(ends.select(F.col("y").alias("x"), F.col("x").alias("y")))
    both = written(both.distinct())
    labels = written(both.groupBy("x").agg(F.least(F.col("x"), F.min("y")).alias("lab")))
    while True:
        heard = both.join(labels.select(F.col("x").alias("y"), "lab"), "y").groupBy("x").agg(F.min("lab").alias("heard"))
        lower = labels.join(heard, "x").select("x", F.col("lab").alias("old"), F.least("lab", "heard").alias("lab"))
        jump = labels.select(F.col("x").alias("lab"), F.col("lab").alias("far"))
        labels = written(
            lower.join(jump, "lab", "left").select("x", "old", F.least("lab", F.coalesce("far", "lab")).alias("lab"))
        )
        changed = not labels.where("lab <> old").isEmpty()
        labels = labels.drop("old")
        if not changed:
            return labels.select(F.col("x").alias("node"), F.col("lab").alias("component"))
