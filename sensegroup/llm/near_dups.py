"""Near-duplicates: SuperMinHash signatures, banding, verification on full shingle sets, connected groups."""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import join_counted, materialize, mix, spread, text_chunks, tidy
from .components import connected
from .shingles import distinct, shingle_hashes

VALUES, BAND_ROWS = 128, 4
#: Chance that a pair just at the threshold shares no band, and deviations by which an estimate may fall short.
MISSED, DEVIATIONS = 1e-6, 4.0
#: Members of one group that are compared in one task, and shingles that these may have together.
CHUNK_MEMBERS, CHUNK_SHINGLES = 4096, 1 << 22
#: Bytes of text that are signed at once, about.
TEXTS_AT_ONCE = 1 << 18
NOT_SET = np.uint64(0xFFFFFFFFFFFFFFFF)


def superminhash(hashes: np.ndarray, cuts: np.ndarray, n: int = VALUES) -> np.ndarray:
    """Signatures of sets of hashes (without repeats), one row of ``n`` values for each set.

    Every element walks through a random permutation of the places; at step j
    it offers j plus a random fraction to its j-th place, and each place keeps
    the least offer. A set is done as soon as all its places are filled, since
    later offers are larger; for sets of many elements that is after a step or two.
    """
    sets = len(cuts) - 1
    out = np.full(sets * n, NOT_SET)
    owner = np.repeat(np.arange(sets), np.diff(cuts))
    places = None
    for j in range(n):
        offer = mix(hashes + np.uint64((0x9E3779B97F4A7C15 * (2 * j + 1)) & 0xFFFFFFFFFFFFFFFF))
        pick = j + ((mix(offer) >> np.uint64(32)) * np.uint64(n - j) >> np.uint64(32)).astype(np.int64)
        if j:
            rows = np.arange(len(hashes))
            place = places[rows, pick]
            places[rows, pick] = places[:, j]
            places[:, j] = place
        else:
            place = pick
        np.minimum.at(out, owner * n + place, np.uint64(j) << np.uint64(56) | offer >> np.uint64(8))
        todo = (out.reshape(sets, n) == NOT_SET).any(axis=1)[owner]
        if not todo.any():
            break
        if not j:
            places = np.broadcast_to(np.arange(n, dtype=np.uint8 if n <= 256 else np.int32), (int(todo.sum()), n)).copy()
            rows = np.arange(len(places))
            places[rows, place[todo]] = 0
            places[:, 0] = place[todo]
        elif not todo.all():
            places = places[todo]
        hashes, owner = hashes[todo], owner[todo]
    return out.reshape(sets, n)


def band_count(share: float) -> int:
    return min(VALUES // BAND_ROWS, math.ceil(math.log(MISSED) / math.log(1 - share**BAND_ROWS)))


def _signed(docs: DataFrame, words: int, bands: int) -> DataFrame:
    """doc_id, n_shingles, two halves of a digest of the whole set, the keys of the bands, and a byte of each value."""

    def sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in text_chunks(batches, "text", TEXTS_AT_ONCE):
            hashes, cuts = distinct(*shingle_hashes(part.column("text"), words, lower=True))
            n, full = np.diff(cuts), np.flatnonzero(np.diff(cuts))
            whole = np.zeros((len(n), 2), np.int64)
            keys, marks = [[]] * len(n), [b""] * len(n)
            if len(full):
                begin = cuts[:-1][full]
                for at in full:
                    whole[at] = np.frombuffer(hashlib.sha256(hashes[cuts[at] : cuts[at + 1]]).digest()[:16], np.int64)
                values = superminhash(hashes, np.append(begin, cuts[-1]))
                key = np.zeros((len(full), bands), np.uint64)
                for k in range(BAND_ROWS):
                    key = mix(key * np.uint64(31) + values[:, k : bands * BAND_ROWS : BAND_ROWS])
                small = (mix(values) & np.uint64(0xFF)).astype(np.uint8)
                for at, k, v in zip(full, key.view(np.int64), small, strict=True):
                    keys[at], marks[at] = k, v.tobytes()
            yield pa.record_batch(
                [part.column("doc_id"), pa.array(n), pa.array(whole[:, 0]), pa.array(whole[:, 1]), pa.array(keys, pa.list_(pa.int64())), pa.array(marks, pa.binary())],
                ["doc_id", "n_shingles", "hash_a", "hash_b", "bands", "marks"],
            )

    return docs.select("doc_id", "text").mapInArrow(tidy(sign), "doc_id long, n_shingles long, hash_a long, hash_b long, bands array<long>, marks binary")


def _sets(docs: DataFrame, nodes: DataFrame, words: int) -> DataFrame:
    """node and its sorted shingle set, for the documents that have a candidate."""

    def sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in text_chunks(batches, "text", TEXTS_AT_ONCE):
            hashes, cuts = distinct(*shingle_hashes(part.column("text"), words, lower=True))
            yield pa.record_batch([part.column("node"), pa.array([hashes[a:b].tobytes() for a, b in zip(cuts, cuts[1:], strict=False)], pa.binary())], ["node", "shingles"])

    wanted = docs.select(F.col("doc_id").alias("node"), "text").join(nodes.hint("merge"), "node")  # nodes grow with the input: never broadcast
    return wanted.mapInArrow(tidy(sets), "node long, shingles binary").dropDuplicates(["node"])


def _verified(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The pairs (a, b) whose sets have 100 * intersection >= percent * union."""

    def judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in batches:
            left, right = (part.column(c).to_pylist() for c in ("set_a", "set_b"))
            ok = []
            for x, y in zip(left, right, strict=True):
                ok.append(_linked(np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64), percent))
            yield pa.RecordBatch.from_arrays([part.column(c).filter(pa.array(ok, pa.bool_())) for c in ("a", "b")], ["a", "b"])

    of = lambda c: sets.select(F.col("node").alias(c), F.col("shingles").alias(f"set_{c}"))
    return pairs.join(of("a"), "a").join(of("b"), "b").select("a", "b", "set_a", "set_b").mapInArrow(tidy(judge), "a long, b long")


def _groups(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.Table]:
    """The rows of each (cluster, chunk), of batches in their order; one group is held at a time."""
    held: list[pa.RecordBatch] = []
    last = None
    for part in batches:
        if not part.num_rows:
            continue
        cluster, chunk = part.column("cluster").to_numpy(), part.column("chunk").to_numpy()
        cuts = np.flatnonzero(np.concatenate([[True], (cluster[1:] != cluster[:-1]) | (chunk[1:] != chunk[:-1]), [True]]))
        for a, b in zip(cuts, cuts[1:], strict=False):
            if held and last != (cluster[a], chunk[a]):
                yield pa.Table.from_batches(held)
                held = []
            held.append(part.slice(a, b - a))
            last = (cluster[a], chunk[a])
    if held:
        yield pa.Table.from_batches(held)


def _spanning(rows: pa.Table, percent: int) -> Iterator[tuple[int, int]]:
    """Links that join the group's components: for each probe, members of other components from the likeliest down, verified on the sets."""
    share = percent / 100
    least = share - DEVIATIONS * math.sqrt(share * (1 - share) / VALUES)
    node, component, n = (rows.column(c).to_numpy() for c in ("node", "component", "n_shingles"))
    probe = rows.column("probe").to_numpy(zero_copy_only=False)
    marks = np.frombuffer(b"".join(rows.column("marks").to_pylist()), np.uint8).reshape(-1, VALUES)
    sets = [np.frombuffer(x, np.uint64) for x in rows.column("shingles").to_pylist()]
    _, label = np.unique(component, return_inverse=True)
    for p in np.flatnonzero(probe):
        other = np.flatnonzero((label != label[p]) & (np.minimum(n, n[p]) * 100 >= percent * np.maximum(n, n[p])))
        if not len(other):
            continue
        guess = (marks[other] == marks[p]).mean(axis=1)
        other = other[guess >= least][np.argsort(-guess[guess >= least], kind="stable")]
        for q in other:
            if label[q] != label[p] and _linked(sets[p], sets[q], percent):
                yield int(min(node[p], node[q])), int(max(node[p], node[q]))
                label[label == label[q]] = label[p]


def _linked(x: np.ndarray, y: np.ndarray, percent: int) -> bool:
    both = int((y[np.minimum(np.searchsorted(y, x), len(y) - 1)] == x).sum())
    return 100 * both >= percent * (len(x) + len(y) - both)


def _within(members: DataFrame, percent: int) -> DataFrame:
    """a, b: verified links between components of one (cluster, chunk), as few as join them."""

    def join(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in _groups(batches):
            found = [*_spanning(rows, percent)] if rows.num_rows > 1 else []
            yield pa.record_batch([pa.array([x[i] for x in found], pa.int64()) for i in (0, 1)], ["a", "b"])

    dealt = spread(members, "cluster", "chunk").sortWithinPartitions("cluster", "chunk", "node")
    return dealt.mapInArrow(tidy(join), "a long, b long")


def _chunks(members, shingles):
    """Into how many parts a group goes, so that each is bounded in members and in bytes."""
    return F.greatest(F.ceil(members / CHUNK_MEMBERS), F.ceil(shingles / CHUNK_SHINGLES), F.lit(1)).cast("int")


def _open_buckets(members: DataFrame, total: int) -> DataFrame:
    """node, cluster, chunk, component, probe: the buckets (band, key) whose members hang together in several components.

    A pair that no bucket holds is no candidate, so each bucket is settled for
    itself; buckets of the same members are settled once. All members outside a
    bucket's largest component are probes; blocks of them meet chunks of the
    whole bucket, so what one task holds is bounded however large a bucket is.
    """
    mark = F.xxhash64("node").cast("decimal(38,0)")
    parts = members.groupBy("band", "key", "component").agg(F.count("*").alias("n"), F.sum("n_shingles").alias("shingles"), F.sum(mark).alias("mark"))
    buckets = parts.groupBy("band", "key").agg(
        F.max_by("component", F.struct("n", -F.col("component"))).alias("major"), F.sum("n").alias("held"), F.count("*").alias("parts"),
        F.sum("mark").alias("mark"), _chunks(F.sum("n"), F.sum("shingles")).alias("chunks"),
        _chunks(F.sum("n") - F.max("n"), F.sum("shingles") - F.max_by("shingles", "n")).alias("blocks"),
    ).filter("parts > 1 AND held > 2").dropDuplicates(["held", "mark"])
    rows = join_counted(members.select("node", "component", "band", "key"), buckets, ["band", "key"], "held", total)
    every = lambda n: F.sequence(F.lit(0), n - 1)
    of = lambda n, salt: F.pmod(F.xxhash64("node", F.lit(salt)), n).cast("int")
    cell = lambda chunk, block, probe: F.struct((chunk * F.col("blocks") + block).alias("chunk"), F.lit(probe).alias("probe"))
    held = F.transform(every(F.col("blocks")), lambda b: cell(of(F.col("chunks"), 1), b, False))
    asks = F.transform(every(F.col("chunks")), lambda c: cell(c, of(F.col("blocks"), 2), True))
    places = F.explode(F.when(F.col("component") == F.col("major"), held).otherwise(F.concat(held, asks))).alias("place")
    named = F.xxhash64("band", "key", F.lit(3)).alias("cluster")
    return rows.select("node", "component", named, places).select("node", "cluster", "place.chunk", "component", "place.probe")


def near_duplicates(docs: DataFrame, words: int = 5, percent: int = 80) -> DataFrame:
    """doc_id, n_shingles, component_id and kept for every row of ``docs`` (doc_id, text).

    Sets are the distinct shingles of ``words`` words of the whole text, A-Z
    lower-cased; shorter texts are one shingle, texts without words have an
    empty set and are linked with nothing. Documents are linked where
    100 * intersection >= percent * union; component_id is the smallest id
    reachable, kept says whether it is the document's own.

    Equal sets become one node first. Nodes that share a bucket of some band,
    directly or through others, form a cluster. A cluster of bounded size is
    settled in one task: from the likeliest pair of different components down,
    pairs whose signatures come within four deviations of the threshold are
    verified, until all that is linked is joined. In a larger cluster all
    members of a bucket are first verified against one leader, the member that
    shares most buckets; buckets that still hold several components are then
    settled each for itself (:func:`_open_buckets`). No group's pairs are all
    emitted, and no key that holds many rows is joined by a shuffle.

    Null texts are empty; a row with a null id has a null component and is
    kept; repeated rows stay repeated; rows of one id with different texts
    count as linked; other columns are not read; an empty table gives no rows.
    """
    share, bands = percent / 100, band_count(percent / 100)
    signed = materialize(_signed(docs, words, bands), "signed")
    sets_of = signed.filter("n_shingles > 0 AND doc_id IS NOT NULL")
    total = sets_of.count()
    nodes = sets_of.groupBy("hash_a", "hash_b").agg(F.min("doc_id").alias("node"), F.count("*").alias("copies"))
    own = F.when(F.col("doc_id") == F.col("node"), F.struct("bands", "marks")).alias("own")
    placed = join_counted(sets_of, nodes, ["hash_a", "hash_b"], "copies", total).select("doc_id", "n_shingles", "node", own)
    placed = materialize(placed, "placed")
    first = placed.filter("own IS NOT NULL").dropDuplicates(["node"])
    rows = first.select("node", "n_shingles", F.posexplode("own.bands").alias("band", "key"))
    sizes = rows.groupBy("band", "key").agg(F.count("*").alias("size")).filter("size > 1")
    live = materialize(join_counted(rows, sizes, ["band", "key"], "size", total), "buckets")
    weights = live.groupBy("node").agg(F.sum("size").alias("weight"))
    leaders = live.join(weights, "node").groupBy("band", "key").agg(F.max_by("node", F.struct("weight", -F.col("node"))).alias("leader"), F.count("*").alias("held"))
    led = join_counted(live.select("node", "band", "key"), leaders, ["band", "key"], "held", total).filter("node <> leader")
    stars = materialize(led.select(F.least("node", "leader").alias("a"), F.greatest("node", "leader").alias("b")).distinct(), "stars")
    clusters = connected(stars).withColumnRenamed("component", "cluster").join(first.select("node", "n_shingles"), "node")
    counts = clusters.groupBy("cluster").agg(_chunks(F.count("*"), F.sum("n_shingles")).alias("chunks"))
    grouped = materialize(clusters.select("node", "cluster").join(counts, "cluster"), "clusters")
    sets = _sets(docs, grouped.select("node"), words)
    apart = grouped.filter("chunks = 1").select("node", "cluster", F.lit(0).alias("chunk"), F.col("node").alias("component"), F.lit(True).alias("probe"))
    large, links = grouped.filter("chunks > 1"), None
    if not large.isEmpty():
        sets = materialize(sets, "sets")
        links = materialize(_verified(stars.join(large.select(F.col("node").alias("a")), "a", "left_semi"), sets, percent), "verified")
        labelled = large.select("node").join(connected(links), "node", "left").withColumn("component", F.coalesce("component", "node"))
        apart = apart.unionByName(_open_buckets(live.join(labelled, "node"), total))
    apart = apart.join(first.select("node", "n_shingles", "own.marks"), "node").join(sets.hint("merge"), "node")
    more = materialize(_within(apart, percent), "verified-within")
    found = connected(links.union(more) if links is not None else more)
    joined = placed.select("doc_id", "n_shingles", "node").join(found, "node", "left").withColumn("component_id", F.coalesce("component", "node"))
    alone = signed.filter("n_shingles = 0 OR doc_id IS NULL").select("doc_id", "n_shingles", F.col("doc_id").alias("component_id"))
    every = joined.select("doc_id", "n_shingles", "component_id").union(alone)
    return every.withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))
