"""Tables, scratch folders and vectorised text helpers shared by the corpus operators."""

from __future__ import annotations

import ctypes
import hashlib
import uuid
from collections.abc import Callable, Iterator
from functools import wraps

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Word separators: space and the ASCII controls 9 to 13.
WORD = r"[^\x20\x09-\x0D]+"
CHUNK_BYTES = 1 << 20
#: Longer words are hashed by a real digest: different long strings with equal polynomial hashes are easily made.
LONG_WORD = 64
#: A key is hot if it holds more rows than these and more than one part of so many of all rows.
HOT_ROWS, HOT_KEYS = 256, 1000


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share, from spark.checkpoint.dir; a local session may do without, a cluster may not."""
    at = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if not at and spark.sparkContext.master != "local" and not spark.sparkContext.master.startswith("local["):
        raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
    return at or "file:///tmp/checkpoints/sensegroup"


def materialize(df: DataFrame, name: str) -> DataFrame:
    """Writes a table in the shared folder and reads it again: cuts lineage, survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    jpath = spark._jvm.org.apache.hadoop.fs.Path(path)
    jpath.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(jpath)
    return spark.read.schema(df.schema).parquet(path)


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def spread(df: DataFrame, *keys: str) -> DataFrame:
    """Deals rows out by keys to as many partitions as a shuffle has."""
    return df.repartition(partitions(df.sparkSession), *keys)


def join_counted(rows: DataFrame, values: DataFrame, keys: list[str], n: str, total: int) -> DataFrame:
    """``rows`` with the columns of ``values``, which has one row for each key and in ``n`` how many rows share it.

    Keys that hold more than a thousandth of ``total`` rows go by broadcast, so
    that none gathers in one task; there are fewer than a thousand of them
    (times the rows' multiple of ``total``). The others go by a shuffle.
    """
    hot = F.col(n) > max(HOT_ROWS, total // HOT_KEYS)
    often, rarely = F.broadcast(values.filter(hot)), values.filter(~hot)
    return rows.join(often, keys).unionByName(rows.join(often.select(*keys), keys, "left_anti").join(rarely.hint("merge"), keys))


def text_chunks(batches: Iterator[pa.RecordBatch], column: str, limit: int = CHUNK_BYTES) -> Iterator[pa.RecordBatch]:
    """Slices of the batches with about ``limit`` bytes of text each; a longer text comes alone."""
    for batch in batches:
        sizes = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False)
        ends, start = np.cumsum(sizes), 0
        while start < batch.num_rows:
            before = ends[start - 1] if start else 0
            stop = max(start + 1, int(np.searchsorted(ends, before + limit, "right")))
            yield batch.slice(start, stop - start)
            start = stop


def tidy(f: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """``f`` for mapInArrow, giving what it has freed back to the system when a task ends: workers wait for other tasks, and would hold it meanwhile."""

    @wraps(f)
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from f(batches)
        finally:
            pa.default_memory_pool().release_unused()
            if trim := getattr(ctypes.CDLL(None), "malloc_trim", None):  # glibc's alone
                trim(0)

    return run


def utf8(array: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes of all texts, one after the other, and where each begins; null is empty."""
    if array.null_count:
        array = pc.fill_null(array, "")
    offsets = np.zeros(len(array) + 1, np.int64)
    if len(array):
        kind = np.int64 if pa.types.is_large_string(array.type) else np.int32
        offsets = np.frombuffer(array.buffers()[1], kind)[array.offset : array.offset + len(array) + 1].astype(np.int64)
    if offsets[-1] == offsets[0]:
        return np.zeros(0, np.uint8), offsets - offsets[0]
    return np.frombuffer(array.buffers()[2], np.uint8)[offsets[0] : offsets[-1]], offsets - offsets[0]


def word_spans(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Begin and end of every word in the bytes, and the number of words before each text (one more at the end)."""
    if not len(data):
        none = np.zeros(0, np.int64)
        return none, none, np.zeros(len(offsets), np.int64)
    inside = ~((data == 32) | ((data >= 9) & (data <= 13)))
    cut = np.zeros(len(data) + 1, bool)
    cut[offsets] = True
    begin, end = inside.copy(), inside.copy()
    begin[1:] &= ~inside[:-1] | cut[1:-1]
    end[:-1] &= ~inside[1:] | cut[1:-1]
    starts = np.flatnonzero(begin)
    return starts, np.flatnonzero(end) + 1, np.searchsorted(starts, offsets)


def mix(x: np.ndarray) -> np.ndarray:
    """Finalizer that spreads 64-bit values."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


_POWERS: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def _powers(base: int, size: int) -> tuple[np.ndarray, np.ndarray]:
    """At least ``size + 1`` powers of the base and of its inverse (mod 2^64); one table for each base is kept."""
    if base not in _POWERS or len(_POWERS[base][0]) <= size:
        one = np.ones(1, np.uint64)
        _POWERS[base] = tuple(np.concatenate([one, np.multiply.accumulate(np.full(size, b, np.uint64))]) for b in (base, pow(base, -1, 1 << 64)))
    return _POWERS[base]


def spread_symbols(symbols: np.ndarray, shift: int) -> np.ndarray:
    """64-bit values of the symbols; bytes through a table."""
    if symbols.dtype == np.uint8:
        return mix(np.arange(256, dtype=np.uint64) + np.uint64(shift))[symbols]
    return mix(symbols.astype(np.uint64) + np.uint64(shift))


def span_hashes(symbols: np.ndarray, starts: np.ndarray, ends: np.ndarray, base: int = 0x9E3779B97F4A7C15) -> np.ndarray:
    """64-bit hash of symbols[start:end] for each span; equal contents have equal hashes wherever they stand."""
    up, down = _powers(base, len(symbols))
    sums = np.zeros(len(symbols) + 1, np.uint64)
    np.cumsum(spread_symbols(symbols, base & 0xFFFF) * up[: len(symbols)], out=sums[1:])
    h = (sums[ends] - sums[starts]) * down[starts]
    return mix(h + (ends - starts).astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))


def word_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit hash of every word of the bytes."""
    h = span_hashes(data, starts, ends)
    for i in np.flatnonzero(ends - starts > LONG_WORD):
        h[i] = int.from_bytes(hashlib.blake2b(data[starts[i] : ends[i]].tobytes(), digest_size=8).digest(), "little")
    return h


def ragged(starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """Indices start, start+1, ... of every span, one after the other."""
    total = int(lengths.sum())
    if not total:
        return np.zeros(0, np.int64)
    before = np.cumsum(lengths) - lengths
    return np.arange(total) + np.repeat(starts - before, lengths)
