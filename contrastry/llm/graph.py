"""Connected components of links between numbered nodes, by minimum labels with pointer jumping."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise


def components(links: DataFrame, most_rounds: int = 100) -> DataFrame:
    """node and label (smallest node reachable) of every node in links (a, b); each round is written, so lineage stays short."""
    both = materialise(links.select("a", "b").unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), "links")
    labels = materialise(both.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("b")).select("node", F.least("node", "b").alias("label")), "labels")
    for _ in range(most_rounds):
        near = both.join(labels.select(F.col("node").alias("b"), F.col("label").alias("other")), "b").groupBy(F.col("a").alias("node")).agg(F.min("other").alias("other"))
        lower = labels.join(near, "node").select("node", F.col("label").alias("old"), F.least("label", "other").alias("label"))
        jump = labels.select(F.col("node").alias("label"), F.col("label").alias("far"))
        lower = lower.join(jump, "label").select("node", "old", F.least("label", "far").alias("label"))
        lower = materialise(lower, "labels")
        changed = lower.filter("old != label").limit(1).count()
        labels = lower.select("node", "label")
        if not changed:
            return labels
    raise RuntimeError("labels did not settle")
