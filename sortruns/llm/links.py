"""Connected components of undirected links, by least labels with pointer jumping."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialize


def components(links: DataFrame) -> DataFrame:
    """(node, component) for every end of links (a, b); the component is its least node.

    Each round takes the least label among a node and its neighbours, then the label of that label.
    Only aggregates and splittable joins touch a hub, so no node's neighbours meet in one task.
    """
    both = materialize(links.select("a", "b").union(links.select("b", "a")).where("a <> b").distinct())
    labels = materialize(both.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("node"), F.least("a", "m").alias("component")))
    while True:
        near = both.join(labels, both["b"] == labels["node"]).groupBy("a").agg(F.min("component").alias("near"))
        low = near.join(labels, near["a"] == labels["node"]).select("node", "component", F.least("near", "component").alias("low"))
        at = labels.select(F.col("node").alias("low"), F.col("component").alias("lower"))
        stepped = materialize(low.join(at, "low").select("node", "component", F.least("low", "lower").alias("next")))
        labels = stepped.select("node", F.col("next").alias("component"))
        if stepped.where("next <> component").isEmpty():
            return labels
