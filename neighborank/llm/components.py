"""Connected components by minimum labels with pointer jumping; every step is a table in the shared folder."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut


def components(edges: DataFrame) -> DataFrame:
    """(node, component) for the nodes of ``edges`` (a, b): the smallest node reachable. In each round a node
    takes the least label around it, then its label's label, so chains shorten by half or more."""
    both = cut(edges.select("a", "b").unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).where("a <> b").distinct(), "cc-edges")
    labels = cut(both.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("node"), F.least("a", "m").alias("component")), "cc-labels")
    while True:
        around = both.join(labels, both["b"] == labels["node"]).groupBy("a").agg(F.min("component").alias("m"))
        near = labels.join(around, labels["node"] == around["a"]).select("node", F.col("component").alias("old"), F.least("component", "m").alias("label"))
        near = cut(near, "cc-near")
        up = near.select(F.col("node").alias("label"), F.col("label").alias("up"))
        step = near.join(up, "label", "left").select("node", "old", F.least("label", "up").alias("component"))
        step = cut(step, "cc-step")
        if step.where("component <> old").isEmpty():
            return step.select("node", "component")
        labels = step.select("node", "component")
