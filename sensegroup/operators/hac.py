"""Hierarchical agglomerative clustering by cosine, with single, complete, average and profile linkage."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..sources.tables import settle
from .components import components
from .similarity import cosine_pairs, dot_pairs

LINKAGES = ("single", "complete", "average", "profile")
#: Items of one query that one task may hold, and bytes of its matrices; larger groups need the engine of rounds.
MAX_GROUP, MAX_BYTES = 4_000, 1 << 30
#: Arrays of one query that one task may hold (no matrix of them is made), those of a block, and cosines that a task holds at once.
MAX_ARRAYS, BLOCK, CELLS = 1 << 15, 2048, 1 << 22
ASSIGNMENT = "query_id long, item_id long, cluster_id long"
MERGES = "query_id long, step int, a long, b long, height double"


def dense_rows(items: np.ndarray, concepts: np.ndarray, weights: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Items in order, and their vectors over the axes that occur. Groups too large for a task are refused before anything is allocated."""
    names, row = np.unique(items, return_inverse=True)
    axes, col = np.unique(concepts, return_inverse=True)
    if len(names) > MAX_GROUP or 8 * len(names) * (len(axes) + 4 * len(names)) > MAX_BYTES:
        raise ValueError(f"a query has {len(names)} items over {len(axes)} axes, more than one task holds: use engine='rounds'")
    x = np.zeros((len(names), max(1, len(axes))))
    np.add.at(x, (row, col), weights)
    return names, x


def similarities(x: np.ndarray) -> np.ndarray:
    with np.errstate(all="ignore"):
        size = np.sqrt((x * x).sum(axis=1))
    fit = np.isfinite(size) & (size > 0)  # what is not finite is near nothing, and does not spoil its group
    unit = np.where(fit[:, None], x, 0.0) / np.where(fit, size, 1.0)[:, None]
    return np.round(unit @ unit.T, 12)


def merges(x: np.ndarray, threshold: float, linkage: str, n_clusters: int | None = None, sim: np.ndarray | None = None) -> list[tuple[int, int, float]]:
    """Merges (kept row, merged row, height) in their order, greatest similarity first, ties to the lower rows.

    Each row remembers its best partner, so a merge costs one pass over the
    rows and new searches only where the partner has gone. Empty vectors are
    never merged; neither is anything of similarity 0.
    """
    s = similarities(x) if sim is None else np.round(sim.astype(float), 12)
    n = len(s)
    total = s.copy() if linkage == "average" else None
    np.fill_diagonal(s, -np.inf)
    sizes, alive, profile = np.ones(n), np.ones(n, bool), x.copy() if linkage == "profile" else None
    best = s.argmax(axis=1) if n else np.zeros(0, int)
    value = s[np.arange(n), best] if n else np.zeros(0)
    out, left = [], n
    while left > (n_clusters or 1):
        a = int(value.argmax())
        if not value[a] >= threshold or value[a] <= 0:
            break
        a, b = min(a, int(best[a])), max(a, int(best[a]))
        out.append((a, b, float(value[a])))
        if linkage == "single":
            row = np.maximum(s[a], s[b])
        elif linkage == "complete":
            row = np.minimum(s[a], s[b])
        elif linkage == "average":
            total[a] += total[b]
            total[:, a] = total[a]
            row = np.round(total[a] / ((sizes[a] + sizes[b]) * sizes), 12)
        else:
            profile[a] += profile[b]
            length = np.sqrt((profile * profile).sum(axis=1))
            row = np.round(profile @ profile[a] / np.where(length > 0, length, 1.0) / (length[a] or 1.0), 12)
        sizes[a] += sizes[b]
        alive[b] = False
        row[~alive] = -np.inf
        row[a] = -np.inf
        s[a], s[:, a], s[b], s[:, b] = row, row, -np.inf, -np.inf
        value[b] = -np.inf
        for i in np.flatnonzero(alive & ((best == a) | (best == b))):
            best[i] = int(s[i].argmax())
            value[i] = s[i, best[i]]
        best[a] = int(s[a].argmax())
        value[a] = s[a, best[a]]
        better = alive & ((row > value) | ((row == value) & (a < best)))
        best[better], value[better] = a, row[better]
        left -= 1
    return out


def labels_of(n: int, log: list[tuple[int, int, float]], threshold: float = -np.inf) -> np.ndarray:
    """Cluster of each row (its lowest row) after the merges, up to the first one below the threshold."""
    label = np.arange(n)
    for a, b, height in log:
        if height < threshold:
            break
        label[label == b] = a
    return label


def hac(vectors: DataFrame, items: DataFrame, threshold: float, linkage: str = "average", n_clusters: int | None = None, engine: str = "grouped") -> DataFrame:
    """query_id, item_id, cluster_id (lowest item) of every row of ``items``; items without a vector stay alone.

    ``n_clusters`` ends the merges at that number of clusters of items with a
    vector. ``grouped``: one task holds the vectors of one query. ``rounds``:
    pairs as a table, for groups too large for a task.
    """
    if engine == "rounds":
        return hac_rounds(vectors, items, threshold, linkage, n_clusters)

    def cluster(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        names, x = dense_rows(rows["item_id"].to_numpy(), rows["concept_id"].to_numpy(), rows["weight"].to_numpy())
        label = labels_of(len(names), merges(x, threshold, linkage, n_clusters))
        return pd.DataFrame({"query_id": key[0], "item_id": names, "cluster_id": names[label]})

    grouped = vectors.select("query_id", "item_id", "concept_id", "weight").groupBy("query_id").applyInPandas(cluster, ASSIGNMENT)
    every = items.select("query_id", "item_id").distinct().join(grouped, ["query_id", "item_id"], "left")
    return every.withColumn("cluster_id", F.coalesce("cluster_id", "item_id"))


def dendrogram(vectors: DataFrame, linkage: str = "average") -> DataFrame:
    """query_id, step, a, b, height: all merges above similarity 0; a is the lower item of the two clusters' lowest."""

    def log(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        names, x = dense_rows(rows["item_id"].to_numpy(), rows["concept_id"].to_numpy(), rows["weight"].to_numpy())
        found = merges(x, 0.0, linkage)
        return pd.DataFrame({"query_id": key[0], "step": np.arange(len(found), dtype=np.int32), "a": [int(names[a]) for a, _, _ in found], "b": [int(names[b]) for _, b, _ in found], "height": [h for *_, h in found]})

    return vectors.select("query_id", "item_id", "concept_id", "weight").groupBy("query_id").applyInPandas(log, MERGES)


def cut(merge_log: DataFrame, items: DataFrame, thresholds: list[float]) -> DataFrame:
    """query_id, threshold, item_id, cluster_id: the partition at each threshold, from one dendrogram."""
    members = items.select("query_id", "item_id").distinct()
    rows = members.select("query_id", F.lit(None).cast("int").alias("step"), F.col("item_id").alias("a"), F.lit(None).cast("long").alias("b"), F.lit(None).cast("double").alias("height"))

    def replay(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        names = np.sort(rows.loc[rows["step"].isna(), "a"].to_numpy())
        log = rows[rows["step"].notna()].sort_values("step")
        steps = [(int(np.searchsorted(names, a)), int(np.searchsorted(names, b)), h) for a, b, h in zip(log["a"], log["b"].astype("int64"), log["height"], strict=True)]
        parts = [pd.DataFrame({"query_id": key[0], "threshold": t, "item_id": names, "cluster_id": names[labels_of(len(names), steps, t)]}) for t in thresholds]
        return pd.concat(parts)

    return rows.unionByName(merge_log).groupBy("query_id").applyInPandas(replay, "query_id long, threshold double, item_id long, cluster_id long")


def hac_rounds(vectors: DataFrame, items: DataFrame, threshold: float, linkage: str, n_clusters: int | None = None) -> DataFrame:
    """The same by rounds: clusters that are each other's best partner merge, all at once.

    For single, complete and average linkage a merge never creates a better
    partner, so this cuts the same dendrogram; with ``n_clusters`` its highest
    merges are kept, as many as leave that number in each query. Profile linkage
    lacks that property: where a merge draws its cluster nearer to a third one,
    the partition may differ from that of one merge at a time. Pairs hold the
    sum, count, least and greatest of the item similarities (of the plain
    products for profiles); pairs that share nothing count as 0.
    """
    if linkage not in LINKAGES:
        raise ValueError(f"no such linkage: {linkage}")
    profile = linkage == "profile"
    # single and complete linkage never look at a pair below the threshold, so frequent axes are pruned; a mean needs pairs below 0 too
    some = cosine_pairs(vectors, threshold, "prefix") if linkage in ("single", "complete") and threshold > 0 else None if profile else cosine_pairs(vectors, None if linkage == "average" else 0.0)
    start = dot_pairs(vectors) if profile else some.withColumn("sim", F.round("sim", 12))
    pairs = settle(start.select("query_id", F.col("i").alias("a"), F.col("j").alias("b"), F.col("sim").alias("total"), F.lit(1).cast("long").alias("n"), F.col("sim").alias("low"), F.col("sim").alias("high")), "pairs")
    squares = vectors.groupBy("query_id", F.col("item_id").alias("cluster_id")).agg(F.sum(F.col("weight") * F.col("weight")).alias("square"))
    own = items.select("query_id", "item_id").distinct().withColumn("cluster_id", F.col("item_id"))
    sizes = settle(own.join(squares, ["query_id", "cluster_id"], "left").select("query_id", "cluster_id", F.lit(1).cast("long").alias("size"), F.coalesce("square", F.lit(0.0)).alias("square")), "sizes")
    log = None
    while True:
        of = lambda c: sizes.select("query_id", F.col("cluster_id").alias(c), F.col("size").alias(f"size_{c}"), F.col("square").alias(f"square_{c}"))
        full = F.col("size_a") * F.col("size_b")
        length = F.sqrt(F.col("square_a")) * F.sqrt(F.col("square_b"))
        value = {"single": F.col("high"), "average": F.col("total") / full, "complete": F.when(F.col("n") == full, F.col("low")).otherwise(0.0), "profile": F.col("total") / F.when(length > 0, length)}[linkage]
        sims = pairs.join(of("a"), ["query_id", "a"]).join(of("b"), ["query_id", "b"]).withColumn("sim", F.round(value, 12)).filter((F.col("sim") >= threshold) & (F.col("sim") > 0))
        both = sims.select("query_id", "a", "b", "sim", "total").union(sims.select("query_id", "b", "a", "sim", "total"))
        best = both.groupBy("query_id", "a").agg(F.max_by(F.struct("b", "sim", "total"), F.struct("sim", -F.col("b"))).alias("best")).select("query_id", "a", "best.*")
        mutual = best.join(best.select("query_id", F.col("a").alias("b"), F.col("b").alias("a")), ["query_id", "a", "b"]).filter("a < b")
        mutual = settle(mutual, "mutual")
        if mutual.isEmpty():
            break
        log = mutual if log is None else log.unionByName(mutual)
        to = lambda c: mutual.select("query_id", F.col("b").alias(c), F.col("a").alias(f"to_{c}"), F.col("total").alias("between"))
        moved = sizes.join(to("cluster_id"), ["query_id", "cluster_id"], "left")
        grown = moved.groupBy("query_id", F.coalesce("to_cluster_id", "cluster_id").alias("cluster_id")).agg(F.sum("size").alias("size"), F.sum(F.col("square") + 2 * F.coalesce("between", F.lit(0.0))).alias("square"))
        sizes = settle(grown, "sizes")
        moved = pairs.join(to("a").drop("between"), ["query_id", "a"], "left").join(to("b").drop("between"), ["query_id", "b"], "left")
        moved = moved.withColumns({"x": F.coalesce("to_a", "a"), "y": F.coalesce("to_b", "b")}).filter("x <> y")
        ends = [F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")]
        pairs = settle(moved.groupBy("query_id", *ends).agg(F.sum("total").alias("total"), F.sum("n").alias("n"), F.min("low").alias("low"), F.max("high").alias("high")), "pairs")
    if log is None:
        return own
    if n_clusters is not None:
        counts = vectors.groupBy("query_id").agg(F.countDistinct("item_id").alias("n_items"))
        order = Window.partitionBy("query_id").orderBy(F.desc("sim"), "a", "b")
        log = log.join(counts, "query_id").withColumn("nth", F.row_number().over(order)).filter(F.col("nth") <= F.col("n_items") - n_clusters)
    return components(own.select("query_id", "item_id"), settle(log.select("query_id", F.col("a").alias("i"), F.col("b").alias("j")), "merges"))


def hac_arrays(features: DataFrame, threshold: float, most: int = MAX_ARRAYS, block: int = BLOCK) -> DataFrame:
    """query_id, item_id, cluster_id (lowest item) of every row of arrays (query_id, item_id, vector): average linkage by cosine, without pairs.

    The mean cosine of two clusters is the product of the sums of their items' unit vectors over the product of their sizes, so a
    cluster is one sum and one size, and neither a table nor a matrix of pairs is made. Clusters that are each other's best partner
    merge, all at once (see :func:`hac_rounds`); one without a partner at the threshold never gets one and is done. One task
    holds the arrays of a query; while a query has more than ``most`` open clusters, its rounds are dealt out by blocks, with
    the same values and the same order of ties. Nulls within an array count as 0; arrays that are null, all zeros or not
    finite are near nothing.
    """
    items = features.select("query_id", "item_id").distinct()
    sums = _sums(features)
    # a count of rows bounds that of the items
    large = features.groupBy("query_id").agg(F.count("*").alias("n")).filter(F.col("n") > most)
    now = _dealt_rounds(sums, items, threshold, most, block) if not large.isEmpty() else None
    sums = now[1] if now else sums

    def cluster(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values("cluster_id")
        names = rows["cluster_id"].to_numpy()
        label = merged_sums(_stacked(rows["total"]), rows["size"].to_numpy(float), threshold)
        return pd.DataFrame({"query_id": key[0], "item_id": names, "cluster_id": names[label]})

    done = sums.groupBy("query_id").applyInPandas(cluster, ASSIGNMENT)
    if now is None:
        every = items.join(done, ["query_id", "item_id"], "left")
        return every.withColumn("cluster_id", F.coalesce("cluster_id", "item_id"))
    return settle(_moved(now[0], done.select("query_id", F.col("item_id").alias("cluster_id"), F.col("cluster_id").alias("to"))), "visual")


def _moved(items: DataFrame, moves: DataFrame) -> DataFrame:
    """Items (query_id, item_id, cluster_id) after the moves of their clusters (query_id, cluster_id, to)."""
    return items.join(moves, ["query_id", "cluster_id"], "left").select("query_id", "item_id", F.coalesce("to", "cluster_id").alias("cluster_id"))


def _sums(features: DataFrame) -> DataFrame:
    """query_id, cluster_id, size, total: every item by itself, its array (repeated ones added) at length 1."""

    def unit(batches):
        for batch in batches:
            arrays = batch.column("all")
            row = np.repeat(np.arange(len(arrays)), arrays.value_lengths().to_numpy(zero_copy_only=False))
            each = arrays.flatten()
            size = each.value_lengths().to_numpy(zero_copy_only=False).astype(np.int64)
            place = np.arange(size.sum()) - np.repeat(np.cumsum(size) - size, size)
            x = np.zeros((len(arrays), int(size.max(initial=0))))
            np.add.at(x, (np.repeat(row, size), place), each.flatten().cast(pa.float64()).fill_null(0).to_numpy(zero_copy_only=False))
            with np.errstate(all="ignore"):
                length = np.sqrt((x * x).sum(axis=1))
            fit = np.isfinite(length) & (length > 0)
            x = x[fit] / length[fit, None]
            total = pa.ListArray.from_arrays(pa.array(np.arange(len(x) + 1, dtype=np.int32) * x.shape[1], pa.int32()), pa.array(x.ravel()))
            ids = [pa.array(batch.column(c).to_numpy()[fit]) for c in ("query_id", "item_id")]
            yield pa.RecordBatch.from_arrays([*ids, pa.array(np.ones(len(x), np.int64)), total], ["query_id", "cluster_id", "size", "total"])

    given = features.filter("query_id IS NOT NULL AND item_id IS NOT NULL AND vector IS NOT NULL")
    ids = [F.col(c).cast("long").alias(c) for c in ("query_id", "item_id")]
    whole = given.groupBy(*ids).agg(F.collect_list("vector").alias("all"))
    return whole.mapInArrow(unit, "query_id long, cluster_id long, size long, total array<double>")


def _stacked(arrays) -> np.ndarray:
    """Arrays as rows; shorter ones end in zeros."""
    out = np.zeros((len(arrays), max(map(len, arrays), default=0)))
    for row, array in zip(out, arrays, strict=True):
        row[: len(array)] = array
    return out


def merged_sums(total: np.ndarray, size: np.ndarray, threshold: float) -> np.ndarray:
    """Cluster (its lowest row) of each row, given sums of unit vectors and numbers of items."""
    total, size, label = total.copy(), size.copy(), np.arange(len(size))
    best, value = label.copy(), np.full(len(size), -np.inf)
    live = stale = label.copy()
    while len(live) > 1:
        others, step = total[live], max(1, CELLS // len(live))
        for some in (stale[i : i + step] for i in range(0, len(stale), step)):
            sim = _means(total[some] @ others.T, size[some], size[live])
            sim[np.arange(len(some)), np.searchsorted(live, some)] = -np.inf
            at = sim.argmax(axis=1)  # ties stay with the lower row
            best[some], value[some] = live[at], sim[np.arange(len(some)), at]
        live = live[(value[live] >= threshold) & (value[live] > 0)]
        if not len(live):
            break
        a = live[(best[best[live]] == live) & (live < best[live])]
        if not len(a):  # the last digits of a cosine may hang on which side it is computed from
            top = live[[value[live].argmax()]]
            a, b = np.minimum(top, best[top]), np.maximum(top, best[top])
        else:
            b = best[a]
        total[a] += total[b]
        size[a] += size[b]
        label[b] = a
        live = live[~np.isin(live, b)]
        stale = live[np.isin(live, a) | np.isin(best[live], np.concatenate([a, b]))]
    while (further := label[label]).tolist() != label.tolist():
        label = further
    return label


def _means(products: np.ndarray, left: np.ndarray, right: np.ndarray) -> np.ndarray:
    products /= left[:, None] * right
    return np.round(products, 12, out=products)


def _dealt_rounds(sums: DataFrame, items: DataFrame, threshold: float, most: int, block: int) -> tuple[DataFrame, DataFrame]:
    """Rounds by blocks until no query has more than ``most`` open clusters: items with their clusters so far, and the open clusters."""
    sums, now = settle(sums, "sums"), settle(items.withColumn("cluster_id", F.col("item_id")), "clusters")
    while True:
        counts = sums.groupBy("query_id").agg(F.count("*").alias("n"))
        if counts.filter(F.col("n") > most).isEmpty():
            return now, sums
        dealt = sums.join(counts, "query_id").withColumn("blocks", F.ceil(F.col("n") / F.lit(block)).cast("int")).withColumn("own", F.pmod(F.xxhash64("cluster_id"), "blocks").cast("int"))
        other = dealt.select("*", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("other"))
        rows = other.select("query_id", F.least("own", "other").alias("p"), F.greatest("own", "other").alias("q"), "own", "cluster_id", "size", "total")
        found = rows.groupBy("query_id", "p", "q").applyInArrow(_best_of_blocks(threshold), "query_id long, a long, b long, sim double")
        best = found.groupBy("query_id", "a").agg(F.max_by("b", F.struct("sim", -F.col("b"))).alias("b"))
        best = settle(best, "best")
        mutual = best.join(best.select("query_id", F.col("a").alias("b"), F.col("b").alias("a")), ["query_id", "a", "b"]).filter("a < b")
        moves = mutual.select("query_id", F.col("b").alias("cluster_id"), F.col("a").alias("to"))
        open_ = sums.join(best.select("query_id", F.col("a").alias("cluster_id")), ["query_id", "cluster_id"], "left_semi").join(moves, ["query_id", "cluster_id"], "left")
        add = lambda x, y: F.zip_with(x, y, lambda m, n: F.coalesce(m, F.lit(0.0)) + F.coalesce(n, F.lit(0.0)))
        grown = open_.groupBy("query_id", F.coalesce("to", "cluster_id").alias("cluster_id")).agg(F.sum("size").alias("size"), F.collect_list("total").alias("all"))
        sums = settle(grown.select("query_id", "cluster_id", "size", F.reduce("all", F.array().cast("array<double>"), add).alias("total")), "sums")
        now = settle(_moved(now, moves), "clusters")


def _best_of_blocks(threshold: float):
    """The function for two blocks (or one with itself): each cluster's best partner in the other block, if one reaches the threshold."""

    def best(key: tuple, table: pa.Table) -> pa.Table:
        own = table.column("own").to_numpy()
        ids, size = table.column("cluster_id").to_numpy(), table.column("size").to_numpy().astype(float)
        total = _stacked([row.values.to_numpy(zero_copy_only=False) for row in table.column("total")])
        sides = [rows[np.argsort(ids[rows])] for rows in (np.flatnonzero(own == key[k].as_py()) for k in (1, 2))]
        left, right = sides
        x = total[left]
        y = x if key[1] == key[2] else total[right]
        sim = _means(x @ y.T, size[left], size[right])  # each pair is computed once, so both ends see one value
        if y is x:
            np.fill_diagonal(sim, -np.inf)
        out = []
        for at, to, values in [(left, right, sim)] + [(right, left, sim.T)] * (y is not x):
            if len(at) and len(to):
                near = values.argmax(axis=1)  # ties stay with the lower cluster
                value = values[np.arange(len(at)), near]
                some = (value >= threshold) & (value > 0)
                out.append((ids[at][some], ids[to[near]][some], value[some]))
        a, b, value = (np.concatenate(c) for c in zip(*out, strict=True)) if out else (np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0))
        return pa.table([pa.array([key[0].as_py()] * len(a), pa.int64()), pa.array(a), pa.array(b), pa.array(value)], ["query_id", "a", "b", "sim"])

    return best
