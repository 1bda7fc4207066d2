"""Cosine between the vectors of one query: exact, exact with pruning, approximate, and dense."""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.vectors import dense_cosine
from ..sources.tables import settle
from .components import components

GROUP = ("query_id",)
#: Items of a block: a task compares two blocks of a group; and products that it holds at once.
BLOCK, CELLS = 4096, 1 << 22


def normalized(vectors: DataFrame, group=GROUP) -> DataFrame:
    """group, item_id, concept_id, w: weights over the length of the vector, those below 0 too; vectors that are all zeros or not finite have no rows."""
    size = F.sqrt(F.sum(F.col("weight") * F.col("weight")).over(Window.partitionBy(*group, "item_id")))
    return vectors.select(*group, "item_id", "concept_id", (F.col("weight") / F.when(size > 0, size)).alias("w")).filter("w <> 0 AND NOT isnan(w)")


def _join(unit: DataFrame, group) -> DataFrame:
    """Sums of products over the axes that two items share. An axis that many items have makes all their pairs, which are
    all in the result; with a least similarity, ``prefix`` is the exact way round frequent axes."""
    left = unit.select(*group, "concept_id", F.col("item_id").alias("i"), F.col("w").alias("wi"))
    right = unit.select(*group, "concept_id", F.col("item_id").alias("j"), F.col("w").alias("wj"))
    pairs = left.join(right, [*group, "concept_id"]).filter("i < j")
    return pairs.groupBy(*group, "i", "j").agg(F.sum(F.col("wi") * F.col("wj")).alias("sim"))


def cosine_pairs(vectors: DataFrame, min_sim: float | None = 0.0, prune: str | None = None, group=GROUP, tables: int | None = None, bits: int = 5, missed: float = 0.02) -> DataFrame:
    """group, i < j, sim for all pairs with sim >= min_sim (> 0); with None, for all that share an axis, whatever their sign.

    ``prefix``: axes are ordered from rare to frequent; an item indexes only
    its first axes, until the rest's length falls below the threshold, so
    exactly the pairs below it may be missed. ``lsh``: only pairs that agree on
    the ``bits`` signs of random projections in one of ``tables`` tables, by
    default so many that a pair just at the threshold is missed with the chance ``missed``.
    """
    unit = normalized(vectors, group)
    if min_sim is None:
        return _join(unit, group)
    if prune == "prefix" and min_sim > 0:
        seen = unit.groupBy(*group, "concept_id").agg(F.count("*").alias("seen"))
        ordered = unit.join(seen, [*group, "concept_id"])
        rest = Window.partitionBy(*group, "item_id").orderBy("seen", "concept_id").rowsBetween(0, Window.unboundedFollowing)
        kept = ordered.withColumn("rest", F.sqrt(F.sum(F.col("w") * F.col("w")).over(rest))).filter(F.col("rest") >= min_sim - 1e-9)
        short = kept.select(*group, "concept_id", "item_id")
        left, right = short.withColumnRenamed("item_id", "i"), short.withColumnRenamed("item_id", "j")
        candidates = left.join(right, [*group, "concept_id"]).filter("i < j").select(*group, "i", "j").distinct()
        return _of(candidates, unit, group).filter(F.col("sim") >= min_sim)
    if prune == "lsh":
        agree = 1 - math.acos(min(1.0, max(0.0, min_sim))) / math.pi  # chance of one equal sign at the threshold
        tables = tables or math.ceil(math.log(missed) / math.log(1 - agree**bits)) if agree < 1 else 1
        return _of(_lsh(unit, group, tables, bits), unit, group).filter(F.col("sim") >= min_sim)
    return _join(unit, group).filter((F.col("sim") >= min_sim) & (F.col("sim") > 0))


def dot_pairs(vectors: DataFrame, group=GROUP) -> DataFrame:
    """group, i < j, sim: the plain products of the vectors that share an axis."""
    return _join(vectors.select(*group, "item_id", "concept_id", F.col("weight").alias("w")), group)


def _of(candidates: DataFrame, unit: DataFrame, group) -> DataFrame:
    """Similarities of the candidate pairs alone."""
    left = unit.select(*group, F.col("item_id").alias("i"), "concept_id", F.col("w").alias("wi"))
    right = unit.select(*group, F.col("item_id").alias("j"), "concept_id", F.col("w").alias("wj"))
    joined = candidates.join(left, [*group, "i"]).join(right, [*group, "j", "concept_id"])
    return joined.groupBy(*group, "i", "j").agg(F.sum(F.col("wi") * F.col("wj")).alias("sim"))


def _lsh(unit: DataFrame, group, tables: int, bits: int) -> DataFrame:
    """Pairs with one equal key: the signs of projections on hashed random directions."""
    signs = [(F.pmod(F.xxhash64("concept_id", F.lit(b)), F.lit(2)) * 2 - 1) * F.col("w") for b in range(tables * bits)]
    sums = unit.groupBy(*group, "item_id").agg(*(F.sum(s).alias(f"s{b}") for b, s in enumerate(signs)))
    keys = [F.struct(F.lit(t).alias("t"), sum(F.when(F.col(f"s{t * bits + b}") > 0, 1 << b).otherwise(0) for b in range(bits)).alias("key")) for t in range(tables)]
    rows = sums.select(*group, "item_id", F.explode(F.array(*keys)).alias("k")).select(*group, "item_id", "k.t", "k.key")
    left, right = rows.withColumnRenamed("item_id", "i"), rows.withColumnRenamed("item_id", "j")
    return left.join(right, [*group, "t", "key"]).filter("i < j").select(*group, "i", "j").distinct()


def dense_pairs(features: DataFrame, min_sim: float = -1.0, group=GROUP) -> DataFrame:
    """group, i < j, sim of arrays (group, item_id, vector): cosine within each group."""
    left = features.select(*group, F.col("item_id").alias("i"), F.col("vector").alias("a"))
    right = features.select(*group, F.col("item_id").alias("j"), F.col("vector").alias("b"))
    pairs = left.join(right, [*group]).filter("i < j") if group else left.join(right, F.col("i") < F.col("j"))
    return pairs.select(*group, "i", "j", dense_cosine(F.col("a"), F.col("b")).alias("sim")).filter(F.col("sim") >= min_sim)


def dense_links(features: DataFrame, min_sim: float, block: int = BLOCK) -> DataFrame:
    """query_id, item_id, cluster_id, n_links, nearest, sim of arrays (query_id, item_id, vector): all pairs of a group are compared, but not made rows.

    Two items are linked if their cosine is ``min_sim`` or more; cluster_id is the smallest item reachable over links, ``nearest`` the
    other item of the largest cosine (to nine places, ties to the smaller). A group is dealt out in blocks of about ``block`` items, and
    a task compares two of them by products of matrices. Arrays that are null, all zeros or not finite are near nothing; null ids are dropped.
    """
    known = settle(features.filter("query_id IS NOT NULL AND item_id IS NOT NULL").select("query_id", "item_id", "vector"), "features")
    blocks = known.groupBy("query_id").agg(F.ceil(F.count("*") / F.lit(block)).cast("int").alias("blocks"))
    dealt = known.filter("vector IS NOT NULL").join(blocks, "query_id").withColumn("own", F.pmod(F.xxhash64("item_id"), "blocks").cast("int"))
    other = dealt.select("query_id", "item_id", "vector", "own", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("other"))
    rows = other.select("query_id", F.least("own", "other").alias("p"), F.greatest("own", "other").alias("q"), "own", "item_id", "vector")
    found = rows.groupBy("query_id", "p", "q").applyInArrow(_compared(min_sim), "query_id long, item_id long, least long, n_links long, nearest long, sim double")
    found = settle(found, "links")
    best = F.max_by(F.struct("nearest", "sim"), F.struct(F.round("sim", 9), -F.col("nearest")))  # nothing near: null, and never the largest
    each = found.groupBy("query_id", "item_id").agg(F.sum("n_links").alias("n_links"), best.alias("best"))
    edges = found.filter("least <> item_id").select("query_id", F.col("least").alias("i"), F.col("item_id").alias("j")).distinct()
    made = components(known, edges).join(each, ["query_id", "item_id"], "left")
    return made.select("query_id", "item_id", "cluster_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), "best.nearest", "best.sim")


def _compared(min_sim: float):
    """The function for two blocks (or one with itself): for each item how many of the other block it is linked with, the nearest one, and the least item that the links of the two blocks reach."""

    def unit(table: pa.Table, width: int) -> tuple[np.ndarray, np.ndarray]:
        lists = table.column("vector").combine_chunks()
        sizes = lists.value_lengths().to_numpy(zero_copy_only=False)
        at = np.repeat(np.arange(len(lists)), sizes)
        place = np.arange(len(at)) - np.repeat(np.cumsum(sizes) - sizes, sizes)
        x = np.zeros((len(lists), width))
        x[at, place] = lists.flatten().fill_null(0).to_numpy(zero_copy_only=False)
        with np.errstate(all="ignore"):
            length = np.sqrt((x * x).sum(axis=1))
        fit = np.isfinite(length) & (length > 0)
        items = table.column("item_id").to_numpy()[fit]
        order = np.argsort(items, kind="stable")
        return items[order], (x[fit] / length[fit, None])[order]

    def compare(key: tuple, table: pa.Table) -> pa.Table:
        group, p, q = (k.as_py() for k in key)
        width = max([0, *table.column("vector").combine_chunks().value_lengths().to_pylist()])
        own = table.column("own").to_numpy()
        left, x = unit(table.filter(pa.array(own == p)), width)
        right, y = (left, x) if p == q else unit(table.filter(pa.array(own == q)), width)
        linked = np.zeros((len(left), len(right)), bool)
        most = [np.full(len(left), -np.inf), np.full(len(right), -np.inf)]
        near = [np.zeros(len(left), np.int64), np.zeros(len(right), np.int64)]
        value = [m.copy() for m in most]  # the cosines as they are; ``most`` has nine places
        step = max(1, CELLS // max(1, len(right)))
        for i in range(0, len(left) if len(right) else 0, step):
            some = slice(i, i + step)
            sim = x[some] @ y.T
            if p == q:
                sim[left[some, None] == right] = -np.inf
            linked[some] = sim >= min_sim - 5e-13  # as far as cosines are told apart elsewhere
            most[0][some] = np.round(sim.max(axis=1), 9)
            at = (sim >= most[0][some, None] - 5e-10).argmax(axis=1)
            near[0][some], value[0][some] = right[at], sim[np.arange(len(at)), at]
            if p != q:
                top = np.round(sim.max(axis=0), 9)
                better = top > most[1]  # ties stay with the smaller item
                at = (sim[:, better] >= top[better] - 5e-10).argmax(axis=0)
                near[1][better], value[1][better], most[1][better] = left[some][at], sim[at, np.flatnonzero(better)], top[better]
        least = _least(linked, left, right)
        sides = [(left, least[0], linked.sum(axis=1), near[0], value[0])] + ([(right, least[1], linked.sum(axis=0), near[1], value[1])] if p != q else [])
        items, least, n, near, value = (np.concatenate(c) for c in zip(*sides, strict=True))
        none = ~np.isfinite(value)
        columns = [pa.array(np.full(len(items), group, np.int64)), pa.array(items), pa.array(least), pa.array(n.astype(np.int64)), pa.array(near, mask=none), pa.array(value, mask=none)]
        return pa.table(columns, ["query_id", "item_id", "least", "n_links", "nearest", "sim"])

    return compare


def _least(linked: np.ndarray, left: np.ndarray, right: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The least item that each item of two blocks reaches over the links between them; every row and column is passed once."""
    out = left.copy(), right.copy()
    fresh, ahead, across = linked.any(axis=1), linked.any(axis=0), np.ascontiguousarray(linked.T)
    for start in range(len(left)):
        if not fresh[start]:
            continue
        fresh[start], rows = False, np.array([start])
        members = [rows], []
        while len(rows):
            columns = np.flatnonzero(linked[rows].any(axis=0) & ahead)
            ahead[columns] = False
            rows = np.flatnonzero(across[columns].any(axis=0) & fresh)
            fresh[rows] = False
            members[0].append(rows)
            members[1].append(columns)
        ends = [np.concatenate(m) for m in members]
        low = min(left[ends[0]].min(), right[ends[1]].min())
        for side, end in zip(out, ends, strict=True):
            side[end] = low
    return out


def intersection_pairs(features: DataFrame, group=GROUP) -> DataFrame:
    """group, i < j, sim: shared part of two histograms, over the larger one's size."""
    total = lambda c: F.aggregate(c, F.lit(0.0), lambda acc, x: acc + x)
    left = features.select(*group, F.col("item_id").alias("i"), F.col("vector").alias("a"))
    right = features.select(*group, F.col("item_id").alias("j"), F.col("vector").alias("b"))
    shared = total(F.zip_with("a", "b", lambda x, y: F.least(x, y).cast("double")))
    return left.join(right, [*group]).filter("i < j").select(*group, "i", "j", (shared / F.greatest(total(F.col("a")), total(F.col("b")))).alias("sim"))
