"""Connected components of a graph given as a table of links."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialize


def connected(links: DataFrame) -> DataFrame:
    """node, component (the smallest node reachable) for every end of the links (columns a, b).

    Every round a node takes the least label among its neighbours and then the
    label of that label, so long chains shrink quickly; the driver sees one
    count a round, and every round is a table in the shared folder.
    """
    both = materialize(links.select("a", "b").union(links.select(F.col("b").alias("a"), F.col("a").alias("b"))).filter("a <> b").distinct(), "links")
    labels = materialize(both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("label")).withColumnRenamed("a", "node"), "labels")
    while True:
        near = both.join(labels.withColumnsRenamed({"node": "b", "label": "seen"}), "b").groupBy("a").agg(F.min("seen").alias("seen"))
        lower = labels.join(near.withColumnRenamed("a", "node"), "node").select("node", F.col("label").alias("old"), F.least("label", "seen").alias("low"))
        jump = labels.withColumnsRenamed({"node": "low", "label": "further"})
        step = lower.join(jump, "low").select("node", "old", F.least("low", "further").alias("label"))
        step = materialize(step, "labels")
        labels = step.select("node", "label")
        if step.filter("label < old").isEmpty():
            return labels.withColumnRenamed("label", "component")
