"""Nearest neighbours by inner product: randomly rotated one-bit codes, error bounds, exact reranking."""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import materialize

#: Bits of a code: vectors are padded with zeros to this many dimensions (or their own, if more) before the rotation.
BITS = 128
#: Bits that a rotated query's components are rounded to, so that an estimate is a few counts of common bits.
QUERY_BITS = 4
#: Deviations that the error bound allows for.
CONFIDENCE = 3.0
BLOCK_VECTORS, BLOCK_QUERIES = 32_768, 4_096
#: Pairs of a query and a vector that are estimated together.
PAIRS_AT_ONCE = 1 << 17
#: Vectors that the lists' centres are fitted on, at most about this many; vectors to a list, and lists at most.
CENTRE_SAMPLE, LIST_VECTORS, MOST_LISTS = 20_000, 2_000, 1_024
#: Vectors in the lists that a query searches first, to get a score that other lists must be able to beat.
FIRST_VECTORS = 8_192


@lru_cache(4)
def rotation(dimensions: int, seed: int = 11) -> np.ndarray:
    """Orthonormal columns that carry a vector into the space of the codes."""
    bits = -(-max(BITS, dimensions) // 64) * 64
    q, _ = np.linalg.qr(np.random.default_rng(seed).standard_normal((bits, dimensions)))
    return q.astype(np.float32)


def usable(vector: Column) -> Column:
    """Whether a vector takes part: not null, not all zero, all components present and finite."""
    bad = F.exists(vector, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    return F.coalesce(~bad & F.exists(vector, lambda x: x != 0), F.lit(False))


def encode(rest: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of residuals (vectors less their list's centre): packed sign bits after the rotation, the factor that turns a
    bit product into an inner product, and the error bound for a query of length 1 (infinite where the arithmetic fails)."""
    turned = rest @ rotation(rest.shape[1]).T
    norm = np.linalg.norm(rest, axis=1)
    bits = turned.shape[1]
    with np.errstate(all="ignore"):
        aligned = np.abs(turned).sum(1) / (np.maximum(norm, 1e-30) * np.sqrt(bits))  # cosine of residual and code
        aligned = np.maximum(aligned, 1e-6)
        factor = norm / (aligned * np.sqrt(bits))
        error = norm * np.sqrt(np.maximum(0.0, 1 - aligned**2)) / aligned * CONFIDENCE / np.sqrt(bits - 1)
    sound = np.isfinite(factor) & np.isfinite(error) & np.isfinite(turned).all(axis=1)
    return np.packbits(turned > 0, axis=1), np.where(sound, factor, 0).astype(np.float32), np.where(sound, error, np.inf).astype(np.float32)


def bit_products(words: np.ndarray, turned: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Inner products of rotated queries with the codes' signs (a row for each query), from common bits alone, and the deviation that rounding a query adds.

    ``words`` holds the codes, one row for every 64 bits. A rounded component is
    low + step * u; the bits of all u at one place make a plane, and the sum of u
    over a code's set bits is the planes' common bits with it, weighed by place.
    """
    low, high = turned.min(axis=1, keepdims=True), turned.max(axis=1, keepdims=True)
    step = (high - low) / (2**QUERY_BITS - 1)
    step[step == 0] = 1.0
    u = np.rint((turned - low) / step).astype(np.uint8)
    common = np.zeros((len(turned), words.shape[1]), np.int32)
    for place in range(QUERY_BITS):
        planes = np.packbits((u >> place) & 1, axis=1).view(np.uint64)
        held = np.zeros(common.shape, np.uint16)
        for w, codes in enumerate(words):
            held += np.bitwise_count(codes[None, :] & planes[:, w, None])
        common += held.astype(np.int32) << place
    set_bits = np.bitwise_count(words).sum(axis=0, dtype=np.float32)
    total = turned.shape[1] * low + step * u.sum(axis=1, keepdims=True, dtype=np.float32)
    return 2 * (low * set_bits + step * common) - total, step[:, 0] * np.sqrt(turned.shape[1] / 12)


def search_block(ids: np.ndarray, vectors: np.ndarray, codes: tuple, centre: np.ndarray, query_ids: np.ndarray, queries: np.ndarray, beat: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Query ids, ids and scores of each query's ``k`` nearest of the block, nearest first, ties to the smaller id.

    The estimates' best ``k`` give a score to beat, if they better the one known
    (``beat``); all vectors whose upper bound reaches it are reranked exactly.
    """
    packed, factor, error = codes
    words = np.ascontiguousarray(np.ascontiguousarray(packed).view(np.uint64).T)
    exact, found = vectors.astype(np.float64), []
    at_once = max(1, PAIRS_AT_ONCE // len(ids))
    for a in range(0, len(queries), at_once):
        q, known, own = queries[a : a + at_once].astype(np.float64), beat[a : a + at_once], query_ids[a : a + at_once]
        with np.errstate(all="ignore"):
            product, rounding = bit_products(words, q.astype(np.float32) @ rotation(vectors.shape[1]).T)
            slack = error * np.linalg.norm(q, axis=1)[:, None] + factor * (rounding * CONFIDENCE)[:, None]
            guess = factor * product + (q @ centre)[:, None]
        unsound = ~(np.isfinite(guess) & np.isfinite(slack))
        guess[unsound], slack[unsound] = 0.0, np.inf
        free = ids[None, :] != own[:, None]
        guess[~free] = -np.inf
        most = min(k, len(ids))
        top = np.argpartition(-guess, most - 1, axis=1)[:, :most]
        least = np.where(free.sum(axis=1) >= k, np.einsum("qkd,qd->qk", exact[top], q).min(axis=1), -np.inf)
        least = np.maximum(least, known)[:, None]
        row, col = np.nonzero(free & (guess + slack + 1e-5 * np.abs(least) >= least))
        score = np.einsum("ij,ij->i", exact[col], q[row])
        order = np.lexsort((ids[col], -score, row))
        row, col, score = row[order], col[order], score[order]
        rank = np.arange(len(row)) - np.searchsorted(row, np.arange(len(q)))[row]
        keep = (rank < k) & (score >= known[row])
        found.append((own[row[keep]], ids[col[keep]], score[keep]))
    return tuple(np.concatenate(x) for x in zip(*found, strict=True))


def _matrix(column) -> np.ndarray:
    flat = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    return flat.flatten().to_numpy(zero_copy_only=False).reshape(len(flat), -1)


def nearest_centre(vectors: np.ndarray, centres: np.ndarray) -> np.ndarray:
    return np.argmax(vectors @ centres.T - (centres * centres).sum(axis=1) / 2, axis=1)


def fit_centres(sample: np.ndarray, n: int, rounds: int = 8, seed: int = 3) -> np.ndarray:
    """Centres of at most ``n`` lists by Lloyd's rounds over a sample; a centre that attracts nothing stays where it is."""
    sample = sample.astype(np.float32)
    centres = sample[np.random.default_rng(seed).permutation(len(sample))[:n]].copy()
    for _ in range(rounds):
        at = nearest_centre(sample, centres)
        count = np.bincount(at, minlength=len(centres))
        sums = np.zeros_like(centres, np.float64)
        np.add.at(sums, at, sample)
        centres[count > 0] = (sums[count > 0] / count[count > 0, None]).astype(np.float32)
    return centres


def first_lists(queries: np.ndarray, centres: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """Which lists each query searches first: those of the largest product with the centre, until they hold enough vectors."""
    order = np.argsort(-(queries @ centres.T), axis=1, kind="stable")
    held = counts[order]
    wanted = np.cumsum(held, axis=1) - held < FIRST_VECTORS
    out = np.zeros_like(wanted)
    np.put_along_axis(out, order, wanted, axis=1)
    return out


def reachable_lists(queries: np.ndarray, centres: np.ndarray, radius: np.ndarray, beat: np.ndarray) -> np.ndarray:
    """Which lists may hold a vector that reaches each query's score to beat: product with the centre plus length times radius bounds all of a list."""
    product, length = queries.astype(np.float64) @ centres.T, np.linalg.norm(queries.astype(np.float64), axis=1)[:, None]
    bound = product + length * radius
    return ~(bound + 1e-5 * (np.abs(bound) + length * radius) < beat[:, None])


def nearest(vectors: DataFrame, queries: DataFrame, k: int = 20) -> DataFrame:
    """query_id, rank (from 1), vec_id, score: each query's ``k`` vectors of largest inner product, found through the codes.

    Both tables have vec_id and embedding. Vectors that are null, zero, of
    another length than most, or hold null or non-finite components take no
    part; rows with a null id neither. A query never finds rows of its own id;
    repeated query ids are searched once, repeated candidate rows each count.
    Scores are double-precision sums over the original vectors, ties go to the
    smaller id. Other columns are not read; without usable rows there is no result.

    Every vector is put in the list of its nearest centre (fitted on a bounded
    sample); its code is that of the residual. A query first searches the lists
    of the likeliest centres and then those whose bound reaches its k-th score,
    so lists that cannot better it are never met. Lists are cut into blocks, and
    a block's queries into groups, of bounded size; each meeting is one task,
    which returns at most k rows for each query.
    """
    spark = vectors.sparkSession
    schema = "query_id long, rank int, vec_id long, score double"
    kind = T.ArrayType(T.FloatType()) if vectors.schema["embedding"].dataType == T.ArrayType(T.FloatType()) else T.ArrayType(T.DoubleType())
    clean = lambda df: df.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast(kind).alias("v")).filter(F.col("vec_id").isNotNull() & usable(F.col("v")))
    base = clean(vectors)
    sizes = base.groupBy(F.size("v").alias("d")).agg(F.count("*").alias("n")).orderBy(F.desc("n"), "d").limit(1).collect()
    if not sizes:
        return spark.createDataFrame([], schema)
    dimensions, n = sizes[0]["d"], sizes[0]["n"]
    base = base.filter(F.size("v") == dimensions)
    rate = int(1_000_000 * min(1.0, CENTRE_SAMPLE / n))
    sample = base.filter(F.pmod(F.xxhash64("vec_id"), F.lit(1_000_000)) < rate).select("v").limit(2 * CENTRE_SAMPLE).collect()
    lists = max(1, min(MOST_LISTS, n // LIST_VECTORS, len(sample) // 16))
    centres = fit_centres(np.array([r["v"] for r in sample]), lists) if lists > 1 else np.zeros((1, dimensions), np.float32)

    def index(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in batches:
            if part.num_rows:
                v = _matrix(part.column("v")).astype(np.float32)
                at = nearest_centre(v, centres)
                rest = v - centres[at]
                packed, factor, error = encode(rest)
                code = pa.array([c.tobytes() for c in packed], pa.binary())
                radius = np.nan_to_num(np.linalg.norm(rest.astype(np.float64), axis=1), nan=np.inf)
                yield pa.record_batch([*part.columns, pa.array(at.astype(np.int32)), code, pa.array(factor), pa.array(error), pa.array(radius)], ["vec_id", "v", "list", "code", "factor", "error", "radius"])

    fields = [T.StructField("vec_id", T.LongType()), T.StructField("v", kind)]
    more = [("list", T.IntegerType()), ("code", T.BinaryType()), ("factor", T.FloatType()), ("error", T.FloatType()), ("radius", T.DoubleType())]
    coded = materialize(base.mapInArrow(index, T.StructType([*fields, *(T.StructField(*m) for m in more)])), "codes")
    counts, radius = np.zeros(len(centres), np.int64), np.zeros(len(centres))
    for r in coded.groupBy("list").agg(F.count("*").alias("n"), F.max("radius").alias("radius")).collect():
        counts[r["list"]], radius[r["list"]] = r["n"], r["radius"]
    asked = clean(queries).filter(F.size("v") == dimensions).groupBy("vec_id").agg(F.min("v").alias("v"))
    asked = materialize(asked.withColumn("beat", F.lit(float("-inf"))), "queries")

    def probes(asked: DataFrame, choose) -> DataFrame:
        """query_id, v, beat, list for every list that a query is to search."""

        def pick(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for part in batches:
                if part.num_rows:
                    row, at = np.nonzero(choose(_matrix(part.column("v")), part.column("beat").to_numpy()) & (counts > 0))
                    yield pa.record_batch([*(part.column(c).take(pa.array(row)) for c in ("vec_id", "v", "beat")), pa.array(at.astype(np.int32))], ["vec_id", "v", "beat", "list"])

        return asked.mapInArrow(pick, T.StructType([*fields, T.StructField("beat", T.DoubleType()), T.StructField("list", T.IntegerType())]))

    def search(left: pa.Table, right: pa.Table) -> pa.Table:
        out = np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)
        if left.num_rows and right.num_rows:
            codes = np.frombuffer(b"".join(left.column("code").to_pylist()), np.uint8).reshape(left.num_rows, -1)
            own = (left.column(c).to_numpy() for c in ("factor", "error"))
            ids, q = left.column("vec_id").to_numpy(), right.column("vec_id").to_numpy()
            centre = centres[left.column("list")[0].as_py()].astype(np.float64)
            out = search_block(ids, _matrix(left.column("v")), (codes, *own), centre, q, _matrix(right.column("v")), right.column("beat").to_numpy(), k)
        return pa.table([pa.array(x) for x in out], ["query_id", "vec_id", "score"])

    def searched(wanted: DataFrame) -> DataFrame:
        """The best of every list for the queries that ask it; lists without queries are not moved."""
        wanted = materialize(wanted, "probes")
        asks = {r["list"]: r["n"] for r in wanted.groupBy("list").agg(F.count("*").alias("n")).collect()}
        blocks, groups = (F.array(*(F.lit(int(x)) for x in some)) for some in (-(-counts // BLOCK_VECTORS), [-(-asks.get(i, 0) // BLOCK_QUERIES) for i in range(len(counts))]))
        deal = lambda n: F.pmod(F.xxhash64("vec_id", F.lit(3)), n).cast("int")
        every = lambda n: F.explode(F.sequence(F.lit(0), n - 1))
        n_blocks, n_groups = F.element_at(blocks, F.col("list") + 1), F.element_at(groups, F.col("list") + 1)
        held = coded.filter(n_groups > 0).select("list", "vec_id", "v", "code", "factor", "error", deal(n_blocks).alias("block"), every(n_groups).alias("grp"))
        asking = wanted.select("list", "vec_id", "v", "beat", every(n_blocks).alias("block"), deal(n_groups).alias("grp"))
        keys = ("list", "block", "grp")
        return held.groupBy(*keys).cogroup(asking.groupBy(*keys)).applyInArrow(search, "query_id long, vec_id long, score double")

    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    best = lambda found: found.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k)
    if counts.sum() <= FIRST_VECTORS or lists == 1:
        found = searched(probes(asked, lambda q, beat: np.ones((len(q), len(counts)), bool)))
        return best(found).select("query_id", "rank", "vec_id", "score")
    early = materialize(best(searched(probes(asked, lambda q, beat: first_lists(q, centres, counts)))).drop("rank"), "found-first")
    kth = early.groupBy(F.col("query_id").alias("vec_id")).agg(F.when(F.count("*") == k, F.min("score")).alias("kth"))
    known = asked.drop("beat").join(kth, "vec_id", "left").select("vec_id", "v", F.coalesce("kth", F.lit(float("-inf"))).alias("beat"))
    late = searched(probes(known, lambda q, beat: reachable_lists(q, centres, radius, beat) & ~first_lists(q, centres, counts)))
    return best(early.unionByName(late)).select("query_id", "rank", "vec_id", "score")
