"""Connected components by smallest-label spreading and pointer jumping over DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .stage import settle


def components(links: DataFrame) -> DataFrame:
    """(node, component): the smallest node reachable; ``links`` has columns a and b. Nodes without links are absent."""
    both = settle(links.select("a", "b").union(links.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), "links")
    labels = settle(both.groupBy(F.col("a").alias("node")).agg(F.least(F.min("b"), F.col("node")).alias("component")), "labels")
    while True:
        heard = both.join(labels, F.col("b") == F.col("node")).groupBy("a").agg(F.min("component").alias("heard"))
        told = labels.join(heard, F.col("node") == F.col("a"), "left").select("node", F.col("component").alias("was"), F.least("component", "heard").alias("component"))
        up = labels.select(F.col("node").alias("up"), F.col("component").alias("upper"))
        jumped = told.join(up, F.col("component") == F.col("up"), "left").select("node", "was", F.least("component", "upper").alias("component"))
        new = settle(jumped, "labels")
        changed = new.where("component <> was").limit(1).count()
        labels = new.select("node", "component")
        if not changed:
            return labels
