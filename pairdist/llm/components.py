"""Connected components by label propagation with pointer jumping."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairdist.session import discard, materialise


def components(edges: DataFrame, most_rounds: int = 60) -> DataFrame:
    """(node, component) of all ends of ``edges`` (a, b); the component is its least node.

    Every round is written to the shared folder, and the one before it deleted. In each round a node takes the least label among its own and its neighbours', then
    the label of its label. The labels of
    stars settle in two rounds; a path of n nodes takes about log n.
    """
    both = materialise(edges.select("a", "b").union(edges.select("b", "a")).where("a <> b").distinct(), "edges")
    labels = materialise(both.groupBy("a").agg(F.min("b").alias("least")).select(F.col("a").alias("node"), F.least("a", "least").alias("label")), "labels")
    for _ in range(most_rounds):
        near = both.join(labels, both.b == labels.node).groupBy("a").agg(F.min("label").alias("near"))
        lower = labels.join(near, labels.node == near.a).select("node", F.least("label", "near").alias("label"), F.col("label").alias("was"))
        lower, before = materialise(lower, "lower"), labels
        up = lower.select(F.col("node").alias("label"), F.col("label").alias("above"))
        labels = materialise(lower.join(up, "label", "left").select("node", F.least("label", "above").alias("label"), "was"), "labels")
        discard(before, lower)
        if labels.where("label <> was").isEmpty():
            discard(both)
            return labels.select("node", F.col("label").alias("component"))
    raise RuntimeError(f"components did not settle in {most_rounds} rounds")
