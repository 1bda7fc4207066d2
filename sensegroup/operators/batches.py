"""The three stages for many small queries at once: a task takes whole blocks of queries and merges in all of them side by side."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import RunConfig
from .hac import dense_rows, labels_of, merges

#: Queries with more items than this are merged one by one; entries of vectors that a task unfolds at once; bags of concepts in a block.
ALONE, ENTRIES, LINES = 256, 1 << 19, 2_000_000
STAGES = "query_id long, item_id long, cluster_1 long, cluster_2 long, cluster_3 long"


def blocks_of(n_links: int, least: int) -> int:
    """Number of blocks of queries: a task holds the vectors of one, and the lists of neighbours go once to each block that asks."""
    return max(least, -(-n_links // LINES))


def tri_stage_blocks(bags: DataFrame, lists: DataFrame, n_articles: int, cfg: RunConfig, blocks: int, carry: dict[str, str]) -> DataFrame:
    """query_id, item_id, cluster_1 to cluster_3 and the columns ``carry`` (name and type) of ``bags``: what :func:`tri_stage` makes of the same vectors, one row an item.

    ``bags`` (query_id, item_id, concepts, tagged, carry): an item's concepts, as often as they occur, and whether the occurrence is
    one of its tag. ``lists`` (concept_id, df, degree, itself, packed, see :func:`packed_lists`): in how many articles a concept is, and the concepts that
    replace it in the last stage, each with an equal share of its weight. Concepts without a list are left out.
    The expanded vectors, the largest table of all, exist only inside the tasks; a concept's list goes to a block once.
    """
    if (cfg.stages, cfg.expand_weight, cfg.keep_source) != ((1, 2, 3), "share", False):
        raise ValueError(f"blocks take all stages and shares: {cfg}")
    block = F.pmod(F.xxhash64("query_id"), F.lit(blocks)).cast("int").alias("block")
    asked = bags.select(block, F.explode("concepts").alias("concept_id")).groupBy("concept_id").agg(F.collect_set("block").alias("blocks"))
    sent = lists.join(asked, "concept_id").select(F.explode("blocks").alias("block"), "concept_id", "df", "degree", "itself", "packed")
    kinds = STAGES + "".join(f", {name} {kind}" for name, kind in carry.items())
    rows = bags.select(block, "query_id", "item_id", "concepts", "tagged", *carry)
    return rows.groupBy("block").cogroup(sent.groupBy("block")).applyInArrow(_staged(n_articles, cfg, [*carry]), kinds)


def packed_lists(lists: DataFrame) -> DataFrame:
    """concept_id, df, degree, itself, packed of lists (concept_id, df, neighbours): the neighbours in order, each as its distance to the one
    before in as few bytes as it needs (seven bits a byte), so that a list that goes to many tasks is short. A null neighbour stands for
    the concept itself, with the whole weight; it counts in ``degree``."""

    def pack(batches):
        for batch in batches:
            held = batch.column("neighbours")
            size = held.value_lengths().fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
            flat, row = held.flatten(), np.repeat(np.arange(len(held)), size)
            none = flat.is_null().to_numpy(zero_copy_only=False)
            value, itself = flat.fill_null(0).to_numpy(zero_copy_only=False)[~none], np.bincount(row[none], minlength=len(held)) > 0
            row = row[~none]
            order = np.lexsort((value, row))
            value, row = value[order], row[order]
            fresh = np.concatenate([[True], row[1:] != row[:-1]])[: len(row)]
            gap = np.where(fresh, (value << 1) ^ (value >> 63), value - np.concatenate([[0], value[:-1]])[: len(row)]).astype(np.uint64)  # the first may be below 0
            width = 1 + sum((gap >> np.uint64(7 * k) > 0).astype(np.int64) for k in range(1, 10))
            start = np.cumsum(width) - width
            out = np.zeros(int(width.sum()), np.uint8)
            for k in range(10):
                some = width > k
                out[start[some] + k] = ((gap[some] >> np.uint64(7 * k)) & np.uint64(127)).astype(np.uint8) | np.where(width[some] > k + 1, 128, 0).astype(np.uint8)
            ends = np.concatenate([[0], np.cumsum(np.bincount(row, width, len(held)))]).astype(np.int32)
            packed = pa.Array.from_buffers(pa.binary(), len(held), [None, pa.py_buffer(ends), pa.py_buffer(out)])
            columns = [batch.column("concept_id"), batch.column("df"), pa.array(size), pa.array(itself), packed]
            yield pa.RecordBatch.from_arrays(columns, ["concept_id", "df", "degree", "itself", "packed"])

    return lists.select("concept_id", "df", "neighbours").mapInArrow(pack, "concept_id long, df long, degree long, itself boolean, packed binary")


def _bytes(column: pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """Where each row begins and ends, and all bytes; a task's lists may pass 2 GB, so places have 64 bits."""
    column = pa.concat_arrays([c.cast(pa.large_binary()) for c in column.chunks]) if column.num_chunks else pa.array([], pa.large_binary())
    ends = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + len(column) + 1] if len(column) else np.zeros(1, np.int64)
    data = column.buffers()[2] if len(column) else None
    return ends, np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)


def _unpacked(rows: np.ndarray, ends: np.ndarray, raw: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """How many neighbours each of the rows has, and all of them in that order."""
    size = ends[rows + 1] - ends[rows]
    row = np.repeat(np.arange(len(rows)), size)
    data = raw[np.repeat(ends[rows] - np.cumsum(size) + size, size) + np.arange(len(row))]
    last = data < 128
    if not len(data):
        return np.zeros(len(rows), np.int64), np.zeros(0, np.int64)
    begin = np.concatenate([[0], np.flatnonzero(last)[:-1] + 1])
    nth = np.arange(len(data)) - np.repeat(begin, np.diff(np.concatenate([begin, [len(data)]])))
    gap = np.add.reduceat((data & 127).astype(np.uint64) << (7 * nth).astype(np.uint64), begin)
    of = row[last]
    fresh = np.concatenate([[True], of[1:] != of[:-1]])
    gap = np.where(fresh, (gap >> np.uint64(1)) ^ (np.uint64(0) - (gap & np.uint64(1))), gap).astype(np.int64)
    run = np.cumsum(gap)
    first = np.flatnonzero(fresh)
    return np.bincount(of, minlength=len(rows)), run - np.repeat((run - gap)[first], np.diff(np.concatenate([first, [len(of)]])))


def _staged(n_articles: int, cfg: RunConfig, carry: list[str]):
    def staged(bags: pa.Table, lists: pa.Table) -> pa.Table:
        lists = lists.take(pa.array(np.argsort(lists.column("concept_id").to_numpy(), kind="stable")))
        known, df = lists.column("concept_id").to_numpy(), lists.column("df").to_numpy()
        idf = np.log(n_articles / np.maximum(df, 1)) if len(df) else np.zeros(0)
        degree, itself = lists.column("degree").to_numpy(), lists.column("itself").to_numpy(zero_copy_only=False).astype(bool)
        ends, raw = _bytes(lists.column("packed"))
        bags = bags.select(["query_id", "item_id", "concepts", "tagged", *carry])
        order = np.lexsort((bags.column("item_id").to_numpy(), bags.column("query_id").to_numpy()))
        bags = bags.take(pa.array(order))
        query, item = bags.column("query_id").to_numpy(), bags.column("item_id").to_numpy()
        concepts = bags.column("concepts").combine_chunks()
        many = concepts.value_lengths().fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
        own = np.repeat(np.arange(len(bags)), many)
        at, place = _found(concepts.flatten().to_numpy(zero_copy_only=False), known)
        tagged = bags.column("tagged").combine_chunks().flatten().to_numpy(zero_copy_only=False).astype(bool)
        own, place, tagged = own[at], place[at], tagged[at]
        out = [np.empty(len(bags), np.int64) for _ in range(3)]
        # whole queries at a time, so many that their unfolded lists fit
        first = np.flatnonzero(np.concatenate([[True], query[1:] != query[:-1]])) if len(bags) else np.zeros(0, np.int64)
        cost = np.cumsum(np.bincount(own, degree[place] + 1, len(bags)) + 1)
        begin = 0
        while begin < len(bags):
            limit = (cost[begin - 1] if begin else 0) + ENTRIES
            k = np.searchsorted(first, np.searchsorted(cost, limit, "right"), "right") - 1
            end = int(first[k]) if k >= 0 and first[k] > begin else int(first[np.searchsorted(first, begin) + 1]) if first[-1] > begin else len(bags)
            end = len(bags) if cost[-1] <= limit else end
            some = slice(*np.searchsorted(own, [begin, end]))
            group = np.cumsum(np.concatenate([[0], (query[begin + 1 : end] != query[begin : end - 1]).astype(np.int64)]))
            labels = _stages(own[some] - begin, place[some], tagged[some], group, idf, known, degree, itself, ends, raw, cfg)
            for column, label in zip(out, labels, strict=True):
                column[begin:end] = item[begin:end][label]
            begin = end
        return pa.table([pa.array(query), pa.array(item), *map(pa.array, out), *(bags.column(c) for c in carry)], ["query_id", "item_id", "cluster_1", "cluster_2", "cluster_3", *carry])

    return staged


def _found(values: np.ndarray, known: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Where the values are that occur in ``known`` (in order), and their places there."""
    place = np.minimum(np.searchsorted(known, values), max(0, len(known) - 1))
    at = np.flatnonzero(known[place] == values) if len(known) else np.zeros(0, np.int64)
    return at, place[at]


def _summed(key: np.ndarray, *values: np.ndarray) -> tuple[np.ndarray, ...]:
    """Each key once, in order, and the sums of its values."""
    order = np.argsort(key, kind="stable")
    key = key[order]
    first = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]])) if len(key) else np.zeros(0, np.int64)
    return key[first], *(np.add.reduceat(v[order], first) if len(key) else v for v in values)


def _stages(own, place, tagged, group, idf, known, degree, itself, ends, raw, cfg: RunConfig):
    """Labels (the lowest row) of the rows after each stage."""
    width = max(1, len(known))
    key, n, tags = _summed(own * width + place, np.ones(len(own)), tagged.astype(float))
    node, axis = np.divmod(key, width)
    weight = n * idf[axis]
    some = weight > 0
    node, axis, weight, tags = node[some], axis[some], weight[some], tags[some] > 0
    one = merged_together(node[tags], axis[tags], weight[tags], group, cfg.tag_sim, cfg.linkage)
    key, total = _summed(one[node] * width + axis, weight)
    two = merged_together(*np.divmod(key, width), total, group, cfg.text_sim, "profile")[one]
    key, total = _summed(two[node] * width + axis, weight)
    node, axis = np.divmod(key, width)
    order = np.lexsort((known[axis], -np.round(total, 12), node))  # a cluster's concepts of most weight, ties to the smaller
    node, axis, total = node[order], axis[order], total[order]
    rank = np.arange(len(node)) - np.searchsorted(node, node)
    top = rank < cfg.expand_top_k
    node, axis, total = node[top], axis[top], total[top]
    asked, which = np.unique(axis, return_inverse=True)
    many, neighbour = _unpacked(asked, ends, raw)
    count, start = many[which], (np.cumsum(many) - many)[which]
    each = np.repeat(np.arange(len(node)), count)
    to = neighbour[start[each] + np.arange(len(each)) - np.repeat(np.cumsum(count) - count, count)]
    stays = np.flatnonzero(itself[axis] | (count == 0))
    share = np.concatenate([total[each] / degree[axis[each]], total[stays]])
    each, to = np.concatenate([each, stays]), np.concatenate([to, known[axis[stays]]])
    names, to = np.unique(to, return_inverse=True)
    key, share = _summed(node[each] * max(1, len(names)) + to, share)
    three = merged_together(*np.divmod(key, max(1, len(names))), share, group, cfg.expand_sim, "profile")[two]
    return one, two, three


def merged_together(node: np.ndarray, axis: np.ndarray, weight: np.ndarray, group: np.ndarray, threshold: float, linkage: str) -> np.ndarray:
    """Label (the lowest row) of every row after the merges of its group, by average or profile linkage; one entry a row and axis, groups in order of rows.

    As :func:`sensegroup.operators.hac.merges` of each group by itself: in every step each group merges its pair of greatest similarity, ties to the
    lower rows. Only pairs that share an axis are held. Rows without an entry stay alone.
    """
    if linkage not in ("average", "profile"):
        raise ValueError(f"not for many queries at once: {linkage}")
    m, label = len(group), np.arange(len(group))
    square = np.bincount(node, weight * weight, m)
    large = np.bincount(group[np.unique(node)], minlength=group[-1] + 1 if m else 0) > ALONE
    if large.any():
        mine = large[group[node]]
        for g in np.flatnonzero(large):
            here = group[node] == g
            names, x = dense_rows(node[here], axis[here], weight[here])
            label[names] = names[labels_of(len(names), merges(x, threshold, linkage))]
        node, axis, weight = node[~mine], axis[~mine], weight[~mine]
    average = linkage == "average"
    if average:
        weight = weight / np.sqrt(square[node])
    a, b, dot = _pairs(node, axis, weight, group)
    if average:
        dot = np.round(dot, 12)
    size, parent = np.ones(m), label
    while len(a):
        value = np.round(dot / (size[a] * size[b] if average else np.sqrt(square[a]) * np.sqrt(square[b])), 12)
        first = np.flatnonzero(np.concatenate([[True], group[a][1:] != group[a][:-1]]))
        most = np.maximum.reduceat(value, first)
        many = np.diff(np.concatenate([first, [len(a)]]))
        hits = np.flatnonzero(value == np.repeat(most, many))
        best = hits[np.searchsorted(hits, first)]  # the first of a group: pairs are in order of their rows
        go = (most >= threshold) & (most > 0)
        best, kept = best[go], np.repeat(go, many)
        x, y, between = a[best], b[best], dot[best]
        parent[y] = x
        size[x] += size[y]
        square[x] += square[y] + 2 * between
        to = np.arange(m)
        to[y] = x
        kept[best] = False
        a, b, dot = to[a[kept]], to[b[kept]], dot[kept]
        key, dot = _summed(np.minimum(a, b) * m + np.maximum(a, b), dot)
        a, b = np.divmod(key, m)
    while not np.array_equal(further := parent[parent], parent):
        parent = further
    return parent


def _pairs(node: np.ndarray, axis: np.ndarray, weight: np.ndarray, group: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Rows a < b of one group that share an axis, in order, and the product of their vectors."""
    order = np.lexsort((node, axis, group[node]))
    node, axis, weight = node[order], axis[order], weight[order]
    of = group[node]
    start = np.flatnonzero(np.concatenate([[True], (axis[1:] != axis[:-1]) | (of[1:] != of[:-1])])) if len(node) else np.zeros(0, np.int64)
    end = np.repeat(np.concatenate([start[1:], [len(node)]]), np.diff(np.concatenate([start, [len(node)]]))) if len(node) else start
    after = end - np.arange(len(node)) - 1
    left = np.repeat(np.arange(len(node)), after)
    right = left + 1 + np.arange(len(left)) - np.repeat(np.cumsum(after) - after, after)
    key, dot = _summed(node[left] * len(group) + node[right], weight[left] * weight[right])
    return *np.divmod(key, max(1, len(group))), dot
