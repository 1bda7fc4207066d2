"""Packing token sequences: exact complements of lengths first, best fit for the rest."""

from __future__ import annotations

import os
import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import materialize, ragged, text_chunks, tidy

CAPACITY = 4096
END_ID = 1
#: A special token of the vocabulary that parts words while they are learnt, how special tokens begin, and words learnt at once.
SEPARATOR, MARK, WORDS_IN_LINE = "<|endoftext|>", "<|", 50
#: Words whose ids a Python worker remembers before it forgets those that came in one call alone. A million take about 170 MB, and every core has a worker.
REMEMBERED = 600_000
#: Ranges that the pieces of one length are dealt to when they are numbered.
RANGES = 1024


class WordEncoder:
    """Ids of texts by a lower-casing tokenizer whose pieces never reach across ASCII white space, word by word with a memory."""

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.separator = self.tokenizer.token_to_id(SEPARATOR)
        self.forget()

    def forget(self) -> None:
        self.known: dict[str | None, int] = {None: 0, "": 1}  # None stands for the end of a text, and between separators is nothing
        self.ids, self.used = np.full(1 << 16, END_ID, np.uint32), 1
        self.starts, self.lengths = np.zeros(1 << 16, np.int64), np.zeros(1 << 16, np.int64)
        self.lengths[0] = 1
        self.calls = np.zeros(1 << 16, np.uint8)

    def forget_rare(self) -> None:
        """Keeps the words of two calls or more, which are counted anew; all go if those are too many themselves."""
        n = len(self.known)
        often = self.calls[:n] > 1
        often[:2] = True  # the end of a text, and nothing
        if often.sum() > REMEMBERED // 2:
            self.forget()
            return
        keep = np.flatnonzero(often)
        words, sizes = list(self.known), self.lengths[keep]
        self.known = {words[i]: k for k, i in enumerate(keep.tolist())}
        self.ids = self.ids[ragged(self.starts[keep], sizes)]
        self.starts, self.lengths, self.used = np.cumsum(sizes) - sizes, sizes, int(sizes.sum())
        self.calls = np.zeros(len(keep), np.uint8)

    def learn(self, words: list[str]) -> None:
        words.sort(key=lambda w: MARK in w)
        odd = sum(MARK in w for w in words)
        plain = words[: len(words) - odd]
        lines = [SEPARATOR.join(plain[i : i + WORDS_IN_LINE]) + SEPARATOR for i in range(0, len(plain), WORDS_IN_LINE)]
        found = [e.ids for e in self.tokenizer.encode_batch_fast(lines, add_special_tokens=False)]
        flat = np.concatenate([np.array(f, np.uint32) for f in found]) if found else np.zeros(0, np.uint32)
        ends = np.flatnonzero(flat == self.separator)
        sizes, flat = np.diff(ends, prepend=-1) - 1, np.delete(flat, ends)
        if odd:
            rest = [e.ids for e in self.tokenizer.encode_batch_fast(words[len(plain) :], add_special_tokens=False)]
            sizes, flat = np.concatenate([sizes, [len(r) for r in rest]]).astype(np.int64), np.concatenate([flat, *(np.array(r, np.uint32) for r in rest)])
        n, total = len(self.known), int(sizes.sum())
        while self.used + total > len(self.ids):
            self.ids = np.concatenate([self.ids, np.empty_like(self.ids)])
        while n + len(words) > len(self.starts):
            self.starts, self.lengths, self.calls = (np.concatenate([x, np.zeros_like(x)]) for x in (self.starts, self.lengths, self.calls))
        self.ids[self.used : self.used + total] = flat
        self.starts[n : n + len(words)] = self.used + np.cumsum(sizes) - sizes
        self.lengths[n : n + len(words)] = sizes
        self.known.update(zip(words, range(n, n + len(words)), strict=True))
        self.used += total

    def encode(self, texts: pa.Array | list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts (null: empty), each ended by the end id, and where each begins (one more at the end)."""
        if len(self.known) > REMEMBERED:
            self.forget_rare()
        texts = pc.fill_null(texts if isinstance(texts, pa.Array) else pa.array(texts, pa.string()), "")
        lists = pc.ascii_split_whitespace(pc.if_else(pc.match_substring(texts, MARK), texts, pc.ascii_lower(texts)))
        words = lists.flatten().dictionary_encode()
        distinct = words.dictionary.to_pylist()
        if new := [w for w in distinct if w not in self.known]:
            self.learn(new)
        numbers = np.fromiter(map(self.known.__getitem__, distinct), np.int64, len(distinct))
        self.calls[numbers] = np.minimum(self.calls[numbers], 254) + 1
        ends = np.cumsum(lists.value_lengths().to_numpy(zero_copy_only=False).astype(np.int64))
        at = np.insert(numbers[words.indices.to_numpy()], ends, 0)
        sizes = self.lengths[at]
        before = np.concatenate([[0], np.cumsum(sizes)])
        return self.ids[ragged(self.starts[at], sizes)], before[np.concatenate([[0], ends + np.arange(1, len(ends) + 1)]).astype(np.int64)]


@lru_cache(2)
def _encoder(path: str) -> WordEncoder:
    return WordEncoder(path)


def cut_pieces(docs: DataFrame, tokenizer: str, capacity: int = CAPACITY) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32 of every whole text's ids (null: empty), cut where longer than ``capacity``.

    ``tokenizer`` is the path of a tokenizer file that every worker can read; it
    must treat words between ASCII white space each for itself, lower-case them and know :data:`SEPARATOR`.
    """

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = _encoder(tokenizer)
        for part in text_chunks(batches, "text"):
            ids, cuts = encoder.encode(part.column("text"))
            n = np.diff(cuts)
            pieces = -(-n // capacity)
            doc = np.repeat(np.arange(len(n)), pieces)
            piece = np.arange(len(doc)) - np.repeat(np.cumsum(pieces) - pieces, pieces)
            start = piece * capacity
            length = np.minimum(capacity, n[doc] - start)
            begin = cuts[doc] + start
            ids = np.ascontiguousarray(ids, "<u4")
            crc = [zlib.crc32(ids[a : a + m]) for a, m in zip(begin, length, strict=True)]
            columns = [part.column("doc_id").take(pa.array(doc)), pa.array(piece.astype(np.int32)), pa.array(start), pa.array(length), pa.array(crc, pa.int64())]
            yield pa.record_batch(columns, ["doc_id", "piece", "start", "length", "ids_crc32"])

    return docs.select("doc_id", "text").mapInArrow(tidy(cut), "doc_id long, piece int, start long, length long, ids_crc32 long")


class _Bins:
    """Groups of like bins, and the runs of pieces that went into them."""

    def __init__(self, counts: np.ndarray, capacity: int):
        self.left, self.capacity = counts.astype(np.int64).copy(), capacity
        self.taken, self.opened = np.zeros_like(self.left), 0
        self.runs: list[tuple[int, int, int, int, int]] = []  # length, first rank, number, first bin, offset

    def put(self, length: int, n: int, first_bin: int, offset: int) -> None:
        self.runs.append((length, int(self.taken[length]), n, first_bin, offset))
        self.taken[length] += n
        self.left[length] -= n

    def open(self, lengths: list[int], n: int) -> int:
        first, offset = self.opened, 0
        self.opened += n
        for x in lengths:
            self.put(x, n, first, offset)
            offset += x
        return first


def _times(left: np.ndarray, lengths: list[int]) -> int:
    return min(int(left[x]) // lengths.count(x) for x in lengths)


def _complement(left: np.ndarray, sums: tuple[np.ndarray, np.ndarray], anchor: int, gap: int) -> list[int] | None:
    """Lengths, at most three, that fill the gap beside the anchor exactly and are all available together.

    The indexes of sums say at once whether two or three lengths can fill it; only then are they looked for.
    """
    pair_sums, triple_sums = sums
    free = left.copy()
    free[anchor] -= 1
    if free[gap] > 0:
        return [gap]
    have = free > 0
    pairs = np.flatnonzero(have[1 : gap // 2 + 1] & have[gap - 1 : gap - gap // 2 - 1 : -1]) + 1 if pair_sums[gap] else []
    for x in pairs[::-1]:
        if _times(free, [int(x), gap - int(x)]) > 0:
            return [gap - int(x), int(x)]
    if not triple_sums[gap]:
        return None
    firsts = np.flatnonzero(have[1 : gap - 1] & pair_sums[gap - 1 : 1 : -1]) + 1
    for x in firsts[::-1]:
        rest = gap - int(x)
        inner = np.flatnonzero(have[1 : rest // 2 + 1] & have[rest - 1 : rest - rest // 2 - 1 : -1]) + 1
        for y in inner[::-1]:
            if _times(free, [int(x), int(y), rest - int(y)]) > 0:
                return [int(x), rest - int(y), int(y)]
    return None


def _sums(left: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Indexes by sum: whether two, and whether three, of the available lengths add up to it."""
    have = (left > 0).astype(np.float64)
    size = 4 * len(have)
    spectrum = np.fft.rfft(have, size)
    return tuple(np.fft.irfft(spectrum**k, size)[: len(have)] > 0.5 for k in (2, 3))


def plan_bins(counts: np.ndarray, capacity: int = CAPACITY) -> tuple[np.ndarray, int]:
    """Runs (length, first rank, number, first bin, offset) that place every piece, and the number of bins.

    ``counts[x]`` is the number of pieces of length x. From the longest length
    down, a piece's gap is looked up among the available single lengths, sums of
    two and sums of three; a combination is consumed as often as its
    availability allows. What has no exact complement is placed by best fit,
    longest first. Work and memory depend on the capacity alone.
    """
    bins = _Bins(counts, capacity)
    if bins.left[capacity]:
        bins.open([capacity], int(bins.left[capacity]))
    for anchor in range(capacity - 1, 0, -1):
        gap, sums = capacity - anchor, None
        while bins.left[anchor] > 0:
            if sums is None:
                sums = _sums(bins.left)
            found = _complement(bins.left, sums, anchor, gap)
            if not found:
                break
            group = [anchor, *found]
            bins.open(group, _times(bins.left, group))
    gaps: list[list[tuple[int, int]]] = [[] for _ in range(capacity + 1)]  # by gap: first bin, number
    filled = np.zeros(capacity + 1, bool)
    for length in range(capacity, 0, -1):
        while (n := int(bins.left[length])) > 0:
            fit = np.flatnonzero(filled[length:])
            if len(fit):
                gap = length + int(fit[0])
                first, many = gaps[gap].pop()
                filled[gap] = bool(gaps[gap])
                used = min(n, many)
                bins.put(length, used, first, capacity - gap)
                if used < many:
                    gaps[gap].append((first + used, many - used))
                    filled[gap] = True
                gap -= length
            else:
                each = min(capacity // length, n)
                used = n // each
                first = bins.open([length] * each, used)
                gap = capacity - each * length
            if gap:
                gaps[gap].append((first, used))
                filled[gap] = True
    return np.array(bins.runs, np.int64).reshape(-1, 5), bins.opened


def pack(docs: DataFrame, tokenizer: str, capacity: int = CAPACITY) -> DataFrame:
    """Every piece with sequence_id and offset: sequences of at most ``capacity`` tokens, gapless from 0.

    Null and empty texts are one piece holding the end id; repeated rows are
    packed each; an empty table gives no rows; other columns are not read. The
    driver sees the number of pieces of each length, and the plan it makes of
    them is bounded by the capacity. Pieces are numbered within their length by
    ranges of a hash, so no length is gathered in one task.
    """
    nth = F.pmod(F.xxhash64("doc_id", "piece"), F.lit(RANGES)).cast("int")
    pieces = materialize(cut_pieces(docs, tokenizer, capacity).withColumn("range", nth), "pieces")
    ranges = pieces.groupBy("length", "range").agg(F.count("*").alias("n"))
    counts = np.zeros(capacity + 1, np.int64)
    for r in ranges.groupBy("length").agg(F.sum("n").alias("n")).collect():
        counts[r["length"]] = r["n"]
    runs, _ = plan_bins(counts, capacity)
    runs = runs[np.lexsort((runs[:, 1], runs[:, 0]))]
    width = int(counts.max(initial=0)) + 1
    keys = runs[:, 0] * width + runs[:, 1]
    before = Window.partitionBy("length").orderBy("range").rowsBetween(Window.unboundedPreceding, -1)
    starts = ranges.select("length", "range", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("ahead"))
    within = Window.partitionBy("length", "range").orderBy("doc_id", "piece", "ids_crc32", "start")
    numbered = pieces.join(starts, ["length", "range"]).withColumn("rank", F.col("ahead") + F.row_number().over(within) - 1)
    names = ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"]

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in batches:
            length, rank = (part.column(c).to_numpy() for c in ("length", "rank"))
            at = np.searchsorted(keys, length * width + rank, "right") - 1
            placed = [pa.array(runs[at, 3] + rank - runs[at, 1]), pa.array(runs[at, 4])]
            yield pa.record_batch([*(part.column(c) for c in names[:5]), *placed], names)

    return numbered.mapInArrow(place, "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")
