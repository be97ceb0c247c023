"""Connected components of a distributed edge table by least-label propagation with pointer jumping."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ridsets.llm.storage import written


def components(edges: DataFrame) -> DataFrame:
    """(id, component) for every id in edges (a, b); the component is its least id. Each round is a written table, so nothing is held on the driver and a lost executor costs one round.

    Rounds grow with the logarithm of the longest path, as labels jump to their labels' labels.
    """
    both = edges.select("a", "b").unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct()
    both = written(both, "edges")
    labels = written(both.groupBy("a").agg(F.least(F.min("b"), F.first("a")).alias("component")).select(F.col("a").alias("id"), "component"), "labels")
    while True:
        near = both.join(labels.select(F.col("id").alias("b"), F.col("component").alias("c")), "b").groupBy("a").agg(F.min("c").alias("c"))
        lower = labels.join(near, labels["id"] == near["a"]).select("id", F.col("component").alias("old"), F.least("component", "c").alias("component"))
        lower = written(lower, "labels")
        jump = lower.select(F.col("id").alias("component"), F.col("component").alias("further"))
        moved = written(lower.join(jump, "component", "left").select("id", "old", F.least("component", F.coalesce("further", "component")).alias("component")), "labels")
        if moved.where("component <> old").isEmpty():
            return moved.select("id", "component")
        labels = moved.select("id", "component")
