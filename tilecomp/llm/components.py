"""Connected components of a links table by least labels and pointer jumping, all in DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tilecomp.llm._tables import written


def components(links: DataFrame, rounds: int = 60) -> DataFrame:
    """(node, component) for every node of ``links`` (a, b); the component is its least node.

    Each round takes the least label among neighbours and then the label's own
    label, so long chains halve. Rounds are written tables; the driver sees one
    count for each. Both sides of every join come from tables, which lets Spark
    split a node with very many links.
    """
    both = written(links.select("a", "b").union(links.select("b", "a")).where("a <> b").distinct(), "links")
    labels = written(both.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("node"), F.least("a", "m").alias("component")), "labels")
    for _ in range(rounds):
        near = both.join(labels, both.b == labels.node).groupBy("a").agg(F.min("component").alias("m"))
        low = labels.join(near, labels.node == near.a).select("node", F.least("component", "m").alias("low"), F.col("component").alias("was"))
        to = labels.select(F.col("node").alias("t_node"), F.col("component").alias("t_component"))
        labels = written(low.join(to, F.col("low") == F.col("t_node")).select("node", F.col("t_component").alias("component"), "was"), "labels")
        if not labels.where("component <> was").take(1):
            return labels.select("node", "component")
        labels = labels.select("node", "component")
    raise RuntimeError("components did not settle")
