"""Document fingerprints: MinHash signatures by universal hashing, banded and verified."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf

from .common import materialize, partitions, text_chunks
from .components import connected
from .near_dups import CHUNK_MEMBERS, VALUES, _within
from .shingles import shingle_hashes

PERMUTATIONS = 128
SHINGLE_WORDS = 5
#: Rows of a fingerprint that make one band when candidates are joined.
BAND_ROWS = 4
ROWS_IN_STEP = 1 << 16


def _coefficients(n: int, seed: int = 5) -> tuple[np.ndarray, np.ndarray]:
    draw = np.random.default_rng(seed)
    return draw.integers(0, 1 << 63, n, np.uint64) * np.uint64(2) + np.uint64(1), draw.integers(0, 1 << 63, n, np.uint64)


def signatures(texts: pa.Array, n: int = PERMUTATIONS, words: int = SHINGLE_WORDS) -> np.ndarray:
    """One row of ``n`` 16-bit values for each text: the top bits of the least value that each
    permutation a * x + b (mod 2^64) gives over the text's shingles; all ones for a text without words."""
    hashes, cuts = shingle_hashes(texts, words)
    out = np.full((len(texts), n), 0xFFFF, np.uint16)
    full = np.flatnonzero(np.diff(cuts))
    a, b = _coefficients(n)
    at = 0
    while at < len(full):  # some texts at a time, so that the values stay in the processor's cache
        stop = max(at + 1, int(np.searchsorted(cuts[full + 1], cuts[full[at]] + ROWS_IN_STEP, "right")))
        x, begin = hashes[cuts[full[at]] : cuts[full[stop - 1] + 1]], cuts[full[at:stop]] - cuts[full[at]]
        value = np.empty_like(x)
        for k in range(n):
            np.multiply(x, a[k], out=value)
            np.add(value, b[k], out=value)
            least = np.minimum.reduceat(value, begin)
            out[full[at:stop], k] = ((least * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(48)).astype(np.uint16)
        at = stop
    return out


def likeness(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Share of equal values, row by row."""
    return (a == b).mean(axis=1) if len(a) else np.zeros(0)


def as_hex(rows: np.ndarray) -> list[str]:
    return [r.tobytes().hex() for r in rows.astype(">u2")]


def with_next(docs: DataFrame) -> DataFrame:
    """doc_id, part and guest for every row, so that the rows of one part, by descending doc_id,
    end with the row that follows the part's last one (marked ``guest``).

    Ids are cut into ranges at their approximate quantiles; each range's first
    id also goes to the range before it, the very first to the last range. The
    driver sees one row for each range.
    """
    spark = docs.sparkSession
    n = partitions(spark)
    ids = docs.select("doc_id").dropna()
    bounds = ids.agg(F.percentile_approx("doc_id", [i / n for i in range(1, n)] or [0.5], 10_000)).first()[0]
    edges = np.unique(np.array(bounds or [], np.int64))

    @pandas_udf("int")
    def part(doc_id: pd.Series) -> pd.Series:
        return pd.Series(np.searchsorted(edges, doc_id.to_numpy(), "left").astype(np.int32))

    parted = docs.filter("doc_id IS NOT NULL").withColumn("part", part("doc_id"))
    firsts = ids.withColumn("part", part("doc_id")).groupBy("part").agg(F.max("doc_id").alias("first")).orderBy(F.desc("part")).collect()
    if not firsts:
        return parted.withColumn("guest", F.lit(False))
    goes = {r["first"]: before["part"] for before, r in zip([firsts[-1], *firsts[:-1]], firsts, strict=True)}
    host = F.create_map(*(F.lit(x).cast(t) for k, v in goes.items() for x, t in ((k, "long"), (v, "int"))))
    guest = F.when(F.col("doc_id").isin([*goes]), F.try_element_at(host, F.col("doc_id")))
    # the very first id follows the very last one, after the rows of its part
    to = F.array(F.struct(F.col("part"), F.lit(False).alias("guest")), F.struct(guest.alias("part"), F.lit(True).alias("guest")))
    dealt = parted.select(*docs.columns, F.explode(to).alias("to")).filter("to.part IS NOT NULL")
    return dealt.select(*docs.columns, "to.*")


def fingerprint_edits(docs: DataFrame, n: int = PERMUTATIONS, words: int = SHINGLE_WORDS) -> DataFrame:
    """Fingerprints of every text and of its edited text, whose last third is the beginning of the next document's text.

    Next is by descending doc_id, after the last the first; rows of equal id
    stand by text. n_chars counts code points; likenesses are shares of equal
    signature values. Null and empty texts are empty: their fingerprint is all
    ones, and two of them are alike. Rows with a null id take no part in the
    order: they are edited with themselves. A table of one row is its own next;
    an empty table gives no rows. Other columns are not read.

    One shuffle deals the texts out by id range, one range to a task, which streams its rows in order.
    """
    schema = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"
    plain = docs.select("doc_id", "text")

    def edit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict | None = None
        for part in text_chunks(batches, "text"):
            rows = part.to_pylist()
            if held:
                rows.insert(0, held)
            out = [(r, s) for r, s in zip(rows, rows[1:], strict=False) if r["part"] == s["part"] and not r["guest"]]
            held = rows[-1]
            if out:
                yield judged(out)

    def judged(pairs: list[tuple[dict, dict]]) -> pa.RecordBatch:
        texts, nexts = ([p[i]["text"] or "" for p in pairs] for i in (0, 1))
        edited = [t[: len(t) - len(t) // 3] + u[: len(t) // 3] for t, u in zip(texts, nexts, strict=True)]
        # a next text is mostly the following row's own text
        own = [*texts, *(u for i, u in enumerate(nexts) if i + 1 == len(texts) or u is not texts[i + 1])]
        place, spare = [], len(texts)
        for i, u in enumerate(nexts):
            if i + 1 < len(texts) and u is texts[i + 1]:
                place.append(i + 1)
            else:
                place.append(spare)
                spare += 1
        marks, changed = signatures(pa.array(own, pa.string()), n, words), signatures(pa.array(edited, pa.string()), n, words)
        mine = marks[: len(texts)]
        return pa.record_batch(
            [
                pa.array([p[0]["doc_id"] for p in pairs], pa.int64()), pa.array([len(t) for t in texts], pa.int64()),
                pa.array([hashlib.sha256(e.encode()).hexdigest() for e in edited]), pa.array(as_hex(mine)), pa.array(as_hex(changed)),
                pa.array(likeness(mine, changed)), pa.array(likeness(mine, marks[place])),
            ],
            ["doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"],
        )

    dealt = with_next(plain).repartitionById(partitions(docs.sparkSession), F.col("part")).sortWithinPartitions("part", "guest", F.desc("doc_id"), "text")
    ordered = dealt.mapInArrow(edit, schema)

    def alone(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in text_chunks(batches, "text"):
            if part.num_rows:
                yield judged([(r, r) for r in part.to_pylist()])

    return ordered.unionByName(plain.filter("doc_id IS NULL").mapInArrow(alone, schema))


def near_pairs(docs: DataFrame, least: float = 0.8, n: int = PERMUTATIONS, words: int = SHINGLE_WORDS) -> DataFrame:
    """doc_id, near_id (the smaller one), jaccard: pairs verified on the full shingle sets, such that documents
    hang together by them as by all pairs of ``least`` and more; equal texts count as well.

    Documents that share a band bucket, directly or through others, form a
    cluster. Each bucket's members are first compared with its first document;
    what that leaves apart from the largest part of a cluster is then compared
    with the whole cluster, in chunks (:func:`near_dups._within`). So a large
    group gives about one pair for each member, not all pairs.
    """

    def band(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in text_chunks(batches, "text"):
            marks = signatures(part.column("text"), n, words)
            full = np.flatnonzero((marks != 0xFFFF).any(axis=1))
            cut = np.ascontiguousarray(marks[full]).reshape(len(full), -1, BAND_ROWS).view(np.uint64)[:, :, 0]
            bands = cut.shape[1]
            ids = part.column("doc_id").take(pa.array(np.repeat(full, bands)))
            yield pa.record_batch([ids, pa.array(np.tile(np.arange(bands, dtype=np.int32), len(full))), pa.array(cut.reshape(-1).view(np.int64))], ["doc_id", "band", "key"])

    plain = docs.select("doc_id", "text").filter("doc_id IS NOT NULL AND text IS NOT NULL")
    rows = materialize(plain.mapInArrow(band, "doc_id long, band int, key long"), "bands")
    first = rows.groupBy("band", "key").agg(F.min("doc_id").alias("near_id"), F.count("*").alias("n")).filter("n > 1").drop("n")
    pairs = materialize(rows.join(first, ["band", "key"]).filter("doc_id > near_id").select("doc_id", "near_id").distinct(), "stars")
    clusters = materialize(connected(pairs.toDF("b", "a")).withColumnRenamed("component", "cluster"), "clusters")

    def sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in text_chunks(batches, "text"):
            hashes, cuts = shingle_hashes(part.column("text"), words)
            made = [np.unique(hashes[a:b]) for a, b in zip(cuts, cuts[1:], strict=False)]
            marks = signatures(part.column("text"), VALUES, words).astype(np.uint8)
            yield pa.record_batch(
                [part.column("node"), pa.array([len(m) for m in made], pa.int64()), pa.array([m.tobytes() for m in marks], pa.binary()), pa.array([m.tobytes() for m in made], pa.binary())],
                ["node", "n_shingles", "marks", "shingles"],
            )

    wanted = plain.withColumnRenamed("doc_id", "node").join(clusters.select("node").hint("merge"), "node")  # nodes grow with the input: never broadcast
    members = materialize(wanted.mapInArrow(sets, "node long, n_shingles long, marks binary, shingles binary").dropDuplicates(["node"]), "sets")

    def judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in batches:
            both = [len(np.intersect1d(np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64), assume_unique=True)) for x, y in zip(*(part.column(c).to_pylist() for c in ("x", "y")), strict=True)]
            n = part.column("n").to_numpy()
            yield pa.record_batch([part.column("doc_id"), part.column("near_id"), pa.array(np.array(both, np.int64) / (n - np.array(both, np.int64)))], ["doc_id", "near_id", "jaccard"])

    def judged(found: DataFrame) -> DataFrame:
        x = members.select(F.col("node").alias("doc_id"), F.col("shingles").alias("x"), F.col("n_shingles").alias("n_x"))
        y = members.select(F.col("node").alias("near_id"), F.col("shingles").alias("y"), F.col("n_shingles").alias("n_y"))
        joined = found.join(x, "doc_id").join(y, "near_id").select("doc_id", "near_id", "x", "y", (F.col("n_x") + F.col("n_y")).alias("n"))
        return joined.mapInArrow(judge, "doc_id long, near_id long, jaccard double").filter(F.col("jaccard") >= least)

    near = materialize(judged(pairs), "near-first")
    linked = connected(near.select(F.col("near_id").alias("a"), F.col("doc_id").alias("b")))
    labelled = clusters.join(linked, "node", "left").withColumn("component", F.coalesce("component", "node"))
    shares = labelled.groupBy("cluster", "component").agg(F.count("*").alias("n"))
    split = shares.groupBy("cluster").agg(F.max_by("component", F.struct("n", -F.col("component"))).alias("major"), F.sum("n").alias("members"), F.count("*").alias("parts")).filter("parts > 1")
    chunks = F.ceil(F.col("members") / CHUNK_MEMBERS).cast("int")
    here = F.array(F.struct(F.pmod(F.xxhash64("node"), chunks).cast("int").alias("chunk"), F.lit(False).alias("probe")))
    everywhere = F.transform(F.sequence(F.lit(0), chunks - 1), lambda i: F.struct(i.alias("chunk"), F.lit(True).alias("probe")))
    places = F.explode(F.when(F.col("component") == F.col("major"), here).otherwise(everywhere))
    apart = labelled.join(split, "cluster").select("node", "cluster", "component", places.alias("place")).select("node", "cluster", "component", "place.*")
    rest = _within(apart.join(members.hint("merge"), "node"), 100 * least)
    return near.unionByName(judged(rest.select(F.col("b").alias("doc_id"), F.col("a").alias("near_id")).distinct())).distinct()
