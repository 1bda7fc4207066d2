"""What the three-stage clustering is compared with: words, visual vectors, hybrids, trivial partitions."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.text import clip_window, tokens
from ..functions.vectors import histogram
from ..sources.tables import load
from .hac import MAX_ARRAYS, MAX_GROUP, hac, hac_arrays
from .similarity import cosine_pairs, dense_pairs
from .tri_stage import clusters_of, compose


def bow_vectors(items: DataFrame, idf: str = "corpus", kb: DataFrame | None = None, window: int | None = None, group: tuple[str, ...] = ("query_id",)) -> DataFrame:
    """group, item_id, concept_id, weight with words for axes (named by a hash): count times ln(items / items with the word) within the group.

    With a knowledge base only its titles count, but nothing else of it is used.
    """
    words = tokens(F.col("text"))
    words = clip_window(words, window) if window else words
    rows = items.select(*group, "item_id", F.explode(words).alias("word"))
    if kb is not None:
        rows = rows.join(kb.select(F.col("surface").alias("word")).distinct(), "word", "left_semi")
    tf = rows.groupBy(*group, "item_id", "word").agg(F.count("*").alias("tf"))
    if idf == "none":
        return tf.select(*group, "item_id", F.xxhash64("word").alias("concept_id"), F.col("tf").cast("double").alias("weight"), "word")
    n = items.groupBy(*group).agg(F.countDistinct("item_id").alias("n_items"))
    df = tf.groupBy(*group, "word").agg(F.count("*").alias("df"))
    joined = tf.join(df, [*group, "word"]).join(F.broadcast(n), [*group])  # one row a query
    weight = F.col("tf") * F.log(F.col("n_items") / F.col("df"))
    return joined.select(*group, "item_id", F.xxhash64("word").alias("concept_id"), weight.alias("weight"), "word").filter("weight > 0")


def visual_features(results: DataFrame, embeddings: DataFrame, planted: DataFrame | None = None, strength: float = 0.0) -> DataFrame:
    """query_id, item_id, vector: the embedding whose number is the page's, modulo their count.

    The given vectors carry no signal about the labels. ``planted`` (item_id,
    label) adds ``strength`` at a place that the label picks, to exercise the
    hybrids; results with it must be named as planted.
    """
    n = embeddings.count()
    rows = results.select("query_id", F.col("page_id").alias("item_id"), F.pmod("page_id", F.lit(n)).alias("vec_id"))
    found = rows.join(embeddings.select("vec_id", F.col("embedding").alias("vector")), "vec_id")
    if planted is not None and strength:
        found = found.join(planted, "item_id")
        at = F.pmod(F.xxhash64("label"), F.size("vector")).cast("int")
        found = found.withColumn("vector", F.transform("vector", lambda x, i: x + F.when(i == at, F.lit(strength)).otherwise(0.0)))
    return found.select("query_id", "item_id", "vector")


def sparse(features: DataFrame) -> DataFrame:
    """Dense vectors as rows, their places for axes."""
    rows = features.select("query_id", "item_id", F.posexplode("vector").alias("place", "value"))
    return rows.select("query_id", "item_id", F.col("place").cast("long").alias("concept_id"), F.col("value").cast("double").alias("weight"))


def histogram_features(embeddings: DataFrame, bins: int = 16) -> DataFrame:
    """vec_id, vector: quantized histogram of the components, the stand-in for a colour histogram."""
    return embeddings.select("vec_id", histogram(F.col("embedding"), bins).alias("vector"))


def visual_clusters(features: DataFrame, threshold: float, linkage: str = "average", most: int = MAX_ARRAYS) -> DataFrame:
    """Agglomeration of the vectors alone; rounds are dealt out while a query has more than ``most`` items. Average linkage makes no pairs, others do."""
    if linkage == "average":
        return hac_arrays(features, threshold, most)
    largest = features.groupBy("query_id").agg(F.count("*").alias("n")).agg(F.max("n").alias("n")).first()["n"] or 0
    return hac(sparse(features), features, threshold, linkage, engine="rounds" if largest > min(most, MAX_GROUP) else "grouped")


def _top(pairs: DataFrame, m: int) -> DataFrame:
    """Each item's m most similar items, both directions, weights summing to 1."""
    both = pairs.select("query_id", F.col("i").alias("a"), F.col("j").alias("b"), "sim").union(pairs.select("query_id", "j", "i", "sim"))
    order = Window.partitionBy("query_id", "a").orderBy(F.desc("sim"), "b")
    near = both.filter("sim > 0").withColumn("r", F.row_number().over(order)).filter(F.col("r") <= m)
    return near.withColumn("w", F.col("sim") / F.sum("sim").over(Window.partitionBy("query_id", "a"))).select("query_id", "a", "b", "w")


def _smooth(pairs: DataFrame, graph: DataFrame, hops: int) -> DataFrame:
    """Similarities averaged over the other signal's neighbours, so many hops."""
    now = pairs
    for _ in range(hops):
        both = now.select("query_id", F.col("i").alias("b"), F.col("j").alias("c"), "sim").union(now.select("query_id", "j", "i", "sim"))
        moved = graph.join(both, ["query_id", "b"]).groupBy("query_id", "a", "c").agg(F.sum(F.col("w") * F.col("sim")).alias("sim")).filter("a <> c")
        ends = moved.select("query_id", F.least("a", "c").alias("i"), F.greatest("a", "c").alias("j"), (F.col("sim") / 2).alias("sim"))
        now = ends.groupBy("query_id", "i", "j").agg(F.sum("sim").alias("sim"))
    return now


def fused_pairs(text: DataFrame, features: DataFrame, mix: float = 0.5, hops: int = 2, m: int = 10) -> DataFrame:
    """query_id, i < j, sim: both signals, each smoothed over the other's neighbours, mixed."""
    words = cosine_pairs(text)
    visual = dense_pairs(features).withColumn("sim", F.greatest("sim", F.lit(0.0)))
    a, b = _smooth(words, _top(visual, m), hops), _smooth(visual, _top(words, m), hops)
    joined = a.withColumnRenamed("sim", "x").join(b.withColumnRenamed("sim", "y"), ["query_id", "i", "j"], "full")
    return joined.select("query_id", "i", "j", ((1 - mix) * F.coalesce("x", F.lit(0.0)) + mix * F.coalesce("y", F.lit(0.0))).alias("sim"))


def cluster_pairs(pairs: DataFrame, items: DataFrame, threshold: float, linkage: str = "average") -> DataFrame:
    """Agglomeration of similarities given as pairs."""
    import numpy as np
    import pandas as pd

    from .hac import ASSIGNMENT, labels_of, merges

    def cluster(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        names = np.unique(rows[["i", "j"]].to_numpy())
        sim = np.zeros((len(names), len(names)))
        a, b = np.searchsorted(names, rows["i"]), np.searchsorted(names, rows["j"])
        sim[a, b] = sim[b, a] = rows["sim"]
        label = labels_of(len(names), merges(np.zeros((len(names), 1)), threshold, linkage, sim=sim))
        return pd.DataFrame({"query_id": key[0], "item_id": names, "cluster_id": names[label]})

    found = pairs.groupBy("query_id").applyInPandas(cluster, ASSIGNMENT)
    every = items.select("query_id", "item_id").distinct().join(found, ["query_id", "item_id"], "left")
    return every.withColumn("cluster_id", F.coalesce("cluster_id", "item_id"))


def hybrid(text: DataFrame, features: DataFrame, items: DataFrame, mode: str = "fused", threshold: float = 0.05, second: float = 0.3, mix: float = 0.5, hops: int = 2, m: int = 10, first: str = "text") -> DataFrame:
    """``fused``: one clustering of the mixed similarities. ``two_phase``: clustered by one signal, then the clusters by the other."""
    if mode == "fused":
        return cluster_pairs(fused_pairs(text, features, mix, hops, m), items, threshold)
    from .tri_stage import profile

    one, two = (text, sparse(features)) if first == "text" else (sparse(features), text)
    begun = hac(one, items, threshold, "average")
    return compose(begun, hac(profile(begun, two), clusters_of(begun), second, "profile"))


def trivial(items: DataFrame, kind: str) -> DataFrame:
    """All items in one cluster, or each alone."""
    rows = items.select("query_id", "item_id").distinct()
    one = F.min("item_id").over(Window.partitionBy("query_id"))
    return rows.withColumn("cluster_id", one if kind == "one" else F.col("item_id"))


def embeddings_of(spark, sf_dir) -> DataFrame:
    return load(spark, sf_dir, "embeddings", ["vec_id", "embedding", "label"])
