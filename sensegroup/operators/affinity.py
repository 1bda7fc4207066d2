"""Affinity propagation: exemplars found by passing messages between the items of a query."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..sources.tables import settle
from .hac import dense_rows, similarities
from .similarity import cosine_pairs

SCHEMA = "query_id long, item_id long, cluster_id long, exemplar long, converged boolean"


def propagate(s: np.ndarray, preference: float | str = "median", damping: float = 0.7, max_iter: int = 200, stable_iter: int = 15) -> tuple[np.ndarray, bool]:
    """The exemplar of each row, and whether the exemplars settled.

    A tiny amount that grows with the rank is taken off, so equal similarities
    do not swing for ever; exemplars stand for themselves; without any
    exemplar every row is its own.
    """
    n = len(s)
    if n < 2:
        return np.arange(n), True
    off = ~np.eye(n, dtype=bool)
    s = s.astype(float).copy()
    level = float(np.median(s[off])) if preference == "median" else float(np.quantile(s[off], float(preference[1:]))) if isinstance(preference, str) else float(preference)
    np.fill_diagonal(s, level)
    s -= 1e-9 * (np.arange(n)[:, None] + np.arange(n)[None, :] * 0.5)
    rows = np.arange(n)
    r, a, stable, before = np.zeros((n, n)), np.zeros((n, n)), 0, None
    for _ in range(max_iter):
        both = a + s
        top = both.argmax(axis=1)
        first = both[rows, top]
        both[rows, top] = -np.inf
        new = s - first[:, None]
        new[rows, top] = s[rows, top] - both.max(axis=1)
        r = damping * r + (1 - damping) * new
        positive = np.maximum(r, 0)
        np.fill_diagonal(positive, r.diagonal())
        new = positive.sum(axis=0)[None, :] - positive
        own = new.diagonal().copy()
        new = np.minimum(new, 0)
        np.fill_diagonal(new, own)
        a = damping * a + (1 - damping) * new
        chosen = (a + r).diagonal() > 0
        stable = stable + 1 if before is not None and (chosen == before).all() else 0
        before = chosen
        if stable >= stable_iter and chosen.any():
            break
    exemplars = np.flatnonzero(before)
    if not len(exemplars):
        return np.arange(n), False
    out = exemplars[s[:, exemplars].argmax(axis=1)]
    out[exemplars] = exemplars
    return out, stable >= stable_iter


def affinity(vectors: DataFrame, items: DataFrame, preference: float | str = "median", damping: float = 0.7, max_iter: int = 200, stable_iter: int = 15) -> DataFrame:
    """query_id, item_id, cluster_id (lowest item of the cluster), exemplar, converged; items without a vector stay alone."""

    def cluster(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        names, x = dense_rows(rows["item_id"].to_numpy(), rows["concept_id"].to_numpy(), rows["weight"].to_numpy())
        at, ok = propagate(similarities(x), preference, damping, max_iter, stable_iter)
        lowest = {e: names[at == e].min() for e in np.unique(at)}
        return pd.DataFrame({"query_id": key[0], "item_id": names, "cluster_id": [lowest[e] for e in at], "exemplar": names[at], "converged": ok})

    grouped = vectors.select("query_id", "item_id", "concept_id", "weight").groupBy("query_id").applyInPandas(cluster, SCHEMA)
    every = items.select("query_id", "item_id").distinct().join(grouped, ["query_id", "item_id"], "left")
    alone = {"cluster_id": F.coalesce("cluster_id", "item_id"), "exemplar": F.coalesce("exemplar", "item_id"), "converged": F.coalesce("converged", F.lit(True))}
    return every.withColumns(alone)


def affinity_rounds(vectors: DataFrame, items: DataFrame, preference: float | str = "median", damping: float = 0.7, max_iter: int = 200, stable_iter: int = 15, min_sim: float = 0.0, settle_every: int = 5) -> DataFrame:
    """The same on a list of edges, for groups too large for a task: messages are rows, a round is two shuffles of them.

    Pairs below ``min_sim`` or without a common axis have no edge and cannot
    choose each other; ``median`` is that of all pairs, where absent ones count
    as 0. A query is left alone once its exemplars have not changed for
    ``stable_iter`` rounds (looked at whenever a table is written); rounds end
    when all are, or after ``max_iter``.
    """
    found = cosine_pairs(vectors, min_sim).withColumn("sim", F.round("sim", 12))
    pairs = settle(found.select("query_id", "i", "j", "sim"), "edges")
    members = vectors.select("query_id", "item_id").distinct()
    ranked = settle(members.withColumn("nth", F.row_number().over(Window.partitionBy("query_id").orderBy("item_id")) - 1), "members")
    if isinstance(preference, str):
        share = 0.5 if preference == "median" else float(preference[1:])
        # places among all ordered pairs: those without an edge come first, as 0; then every edge twice
        counts = ranked.groupBy("query_id").agg(F.count("*").alias("n_items")).join(pairs.groupBy("query_id").agg(F.count("*").alias("n_edges")), "query_id", "left").fillna(0, ["n_edges"])
        every = F.col("n_items") * (F.col("n_items") - 1)
        at, zeros = share * (every - 1), every - 2 * F.col("n_edges")
        nth = F.row_number().over(Window.partitionBy("query_id").orderBy("sim")) - 1
        sought = counts.select("query_id", at.alias("at"), F.explode(F.array(F.floor(at), F.ceil(at))).alias("place"), zeros.alias("zeros"))
        sought = sought.withColumn("nth", F.when(F.col("place") >= F.col("zeros"), F.floor((F.col("place") - F.col("zeros")) / 2)))
        held = sought.join(pairs.select("query_id", "sim", nth.alias("nth")), ["query_id", "nth"], "left").withColumn("sim", F.coalesce("sim", F.lit(0.0)))
        low, high = F.min_by("sim", "place"), F.max_by("sim", "place")
        levels = held.groupBy("query_id", "at").agg((low + (F.col("at") - F.floor("at")) * (high - low)).alias("level")).select("query_id", "level")
    else:
        levels = ranked.select("query_id").distinct().withColumn("level", F.lit(float(preference)))
    own = ranked.join(levels, "query_id").select("query_id", F.col("item_id").alias("i"), F.col("item_id").alias("k"), F.col("level").alias("s"))
    edges = pairs.select("query_id", "i", F.col("j").alias("k"), F.col("sim").alias("s")).union(pairs.select("query_id", "j", "i", "sim")).union(own)
    rank = lambda c: ranked.select("query_id", F.col("item_id").alias(c), F.col("nth").alias(f"nth_{c}"))
    edges = edges.join(rank("i"), ["query_id", "i"]).join(rank("k"), ["query_id", "k"])
    edges = edges.withColumn("s", F.col("s") - 1e-9 * (F.col("nth_i") + 0.5 * F.col("nth_k"))).drop("nth_i", "nth_k")
    now = settle(edges.withColumns({"r": F.lit(0.0), "a": F.lit(0.0), "chosen": F.lit(None).cast("boolean"), "stable": F.lit(0)}), "messages")
    row, column = Window.partitionBy("query_id", "i"), Window.partitionBy("query_id", "k")
    order = row.orderBy(F.desc(F.col("a") + F.col("s")), "k")
    mine, done = F.col("i") == F.col("k"), None
    for number in range(1, max_iter + 1):
        best = order.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
        now = now.withColumns({"place": F.row_number().over(order), "first": F.first(F.col("a") + F.col("s")).over(best), "second": F.nth_value(F.col("a") + F.col("s"), 2).over(best)})
        other = F.when(F.col("place") == 1, F.coalesce("second", F.lit(float("-inf")))).otherwise(F.col("first"))
        now = now.withColumn("r", damping * F.col("r") + (1 - damping) * (F.col("s") - F.greatest(other, F.lit(-1e300)))).drop("place", "first", "second")
        positive = F.when(mine, F.col("r")).otherwise(F.greatest("r", F.lit(0.0)))
        now = now.withColumn("offer", F.sum(positive).over(column) - positive)
        now = now.withColumn("a", damping * F.col("a") + (1 - damping) * F.when(mine, F.col("offer")).otherwise(F.least("offer", F.lit(0.0)))).drop("offer")
        picked = (F.col("a") + F.col("r")) > 0
        same = F.coalesce(F.col("chosen") == picked, F.lit(False))
        now = now.withColumn("stable", F.when(~mine, 0).when(same, F.col("stable") + 1).otherwise(0)).withColumn("chosen", F.when(mine, picked))
        if number % settle_every == 0 or number == max_iter:
            now = settle(now, "messages")
            state = now.filter(mine).groupBy("query_id").agg((F.min("stable") >= stable_iter).alias("stable"), F.bool_or("chosen").alias("any"))
            over = settle(state.filter("stable AND any").select("query_id"), "settled")
            ended = now.join(over, "query_id", "left_semi")
            done = ended if done is None else done.unionByName(ended)
            now = now.join(over, "query_id", "left_anti")
            if now.isEmpty():
                break
    now = done.unionByName(now)
    state = now.filter(mine).groupBy("query_id").agg((F.min("stable") >= stable_iter).alias("converged"))
    exemplars = now.filter(mine & F.col("chosen")).select("query_id", F.col("k"))
    order = Window.partitionBy("query_id", "i").orderBy(F.desc(mine), F.desc("s"), "k")
    at = now.join(exemplars, ["query_id", "k"]).withColumn("nth", F.row_number().over(order)).filter("nth = 1").select("query_id", F.col("i").alias("item_id"), F.col("k").alias("exemplar"))
    every = items.select("query_id", "item_id").distinct().join(at, ["query_id", "item_id"], "left").withColumn("exemplar", F.coalesce("exemplar", "item_id"))
    every = every.join(state, "query_id", "left").withColumn("converged", F.coalesce("converged", F.lit(True)))
    return every.select("query_id", "item_id", F.min("item_id").over(Window.partitionBy("query_id", "exemplar")).alias("cluster_id"), "exemplar", "converged")
