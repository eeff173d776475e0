"""Connected components of an edge table."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise


def connected_components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(id, comp) for every id in edges(a, b): comp is the smallest id of its component.

    Each round takes the smallest label of the neighbours, then the label's own label, so the number of rounds grows
    with the logarithm of the diameter. Labels are written to the shared folder after each round."""
    both = materialise(edges.select("a", "b").union(edges.select("b", "a")).filter("a <> b").distinct())
    label = materialise(both.groupBy("a").agg(F.min("b").alias("b")).select(F.col("a").alias("id"), F.least("a", "b").alias("comp")))
    for _ in range(max_rounds):
        near = both.join(label.withColumnRenamed("id", "b"), "b").groupBy(F.col("a").alias("id")).agg(F.min("comp").alias("near"))
        step = label.join(near, "id").select("id", F.col("comp").alias("old"), F.least("comp", "near").alias("comp"))
        step = materialise(step)
        up = step.select(F.col("id").alias("comp"), F.col("comp").alias("up"))
        label_new = materialise(step.join(up, "comp", "left").select("id", "old", F.least("comp", F.coalesce("up", "comp")).alias("comp")))
        moved = label_new.filter("comp <> old").limit(1).count()
        label = label_new.select("id", "comp")
        if not moved:
            return label
    raise RuntimeError(f"components did not settle in {max_rounds} rounds")
