"""Single linkage at a threshold: connected components of the pairs that reach it."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.tables import settle


def components(items: DataFrame, pairs: DataFrame) -> DataFrame:
    """query_id, item_id, cluster_id (the smallest item reachable) for every item.

    Labels fall by the least label of the neighbours and by following the label
    itself; rounds are written to the shared folder, the driver sees one flag a round.
    """
    edges = pairs.select("query_id", F.col("i").alias("item_id"), F.col("j").alias("other")).union(pairs.select("query_id", "j", "i"))
    edges = settle(edges, "edges")
    labels = items.select("query_id", "item_id").distinct().withColumn("cluster_id", F.col("item_id"))
    while True:
        near = edges.join(labels.select("query_id", F.col("item_id").alias("other"), F.col("cluster_id").alias("seen")), ["query_id", "other"])
        near = near.groupBy("query_id", "item_id").agg(F.min("seen").alias("seen"))
        lower = labels.join(near, ["query_id", "item_id"], "left").select("query_id", "item_id", F.col("cluster_id").alias("old"), F.least("cluster_id", F.coalesce("seen", "cluster_id")).alias("low"))
        ends = labels.select("query_id", F.col("item_id").alias("low"), F.col("cluster_id").alias("further"))
        step = settle(lower.join(ends, ["query_id", "low"]).select("query_id", "item_id", "old", F.least("low", "further").alias("cluster_id")), "labels")
        labels = step.select("query_id", "item_id", "cluster_id")
        if step.filter("cluster_id < old").isEmpty():
            return labels
