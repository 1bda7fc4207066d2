"""Removal of repeated byte strings, found in suffix arrays by bounded backward extension on the Burrows-Wheeler transform."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import ragged, text_chunks, utf8
from .repeats import Symbols, covered, earlier_windows

WINDOW, GRAM = 100, 32
#: A byte that UTF-8 never has.
BETWEEN = 0xFF


def suffix_array(text: np.ndarray, depth: int) -> np.ndarray:
    """Rotations of the text in the order of their first ``depth`` bytes or more, by doubling ranks."""
    n = len(text)
    around = np.concatenate([text, np.resize(text, 8)]).astype(np.uint64)
    key = np.zeros(n, np.uint64)
    for i in range(8):
        key = key << np.uint64(8) | around[i : n + i]
    order, known = np.argsort(key, kind="stable"), 8
    s = key[order]
    rank = np.empty(n, np.int64)
    rank[order] = np.cumsum(np.concatenate([[0], s[1:] != s[:-1]]))
    while known < depth and rank[order[-1]] < n - 1:
        # only rotations that share their rank are put in order anew
        r = rank[order]
        tied = np.zeros(n, bool)
        tied[1:] = r[1:] == r[:-1]
        tied[:-1] |= tied[1:]
        slots = np.flatnonzero(tied)
        at = order[slots]
        pair = (r[slots] << 32) | rank[(at + known) % n]
        resort = np.argsort(pair, kind="stable")
        order[slots] = at[resort]
        pair = pair[resort]
        new = np.ones(n, bool)
        new[1:] = r[1:] != r[:-1]
        fresh = np.concatenate([[True], pair[1:] != pair[:-1]])
        new[slots] |= fresh
        rank[order] = np.cumsum(new) - 1
        known *= 2
    return order


def short_prefixes(order: np.ndarray, text: np.ndarray, bound: int) -> np.ndarray:
    """Lengths of common prefixes of neighbours in the suffix array where they are below ``bound``; ``bound`` elsewhere.

    Breadth first from the empty string: extending a string to the left by each
    byte that precedes it gives the intervals of the strings one longer, all of
    them disjoint. The place behind an interval that has no value yet gets the
    string's length; intervals that set nothing are not extended. So values
    appear in increasing order and the search ends at the bound.
    """
    n = len(order)
    before = text[order - 1]
    by_byte = np.argsort(before, kind="stable")
    back = np.empty(n, np.int64)  # where the rotation that starts one byte earlier stands
    back[by_byte] = np.arange(n)
    edge = before[by_byte]
    follows, leads = np.full(n, n), np.full(n, -1)  # next and previous row with the same preceding byte
    same = edge[1:] == edge[:-1]
    follows[by_byte[:-1][same]] = by_byte[1:][same]
    leads[by_byte[1:][same]] = by_byte[:-1][same]
    prefix = np.full(n + 1, bound)
    prefix[0] = prefix[n] = 0
    low, high = np.zeros(1, np.int64), np.full(1, n - 1)
    for length in range(bound):
        single = low == high
        lows, highs = [back[low[single]]], [back[low[single]]]
        wide_low, wide_high = low[~single], high[~single]
        if len(wide_low):
            size = wide_high - wide_low + 1
            row = ragged(wide_low, size)
            lows.append(back[row[leads[row] < np.repeat(wide_low, size)]])
            highs.append(back[row[follows[row] > np.repeat(wide_high, size)]])
        low, high = np.sort(np.concatenate(lows)), np.sort(np.concatenate(highs))
        open_ = prefix[high + 1] == bound
        low, high = low[open_], high[open_]
        if not len(low):
            break
        prefix[high + 1] = length
    return prefix[:n]


def suffix_windows(symbols: np.ndarray, cuts: np.ndarray, window: int) -> np.ndarray:
    """Which windows (by their first byte) occur further ahead in ``symbols``; none crosses a cut."""
    n, pieces = len(symbols), len(cuts) - 1
    shift = np.repeat(np.arange(pieces), np.diff(cuts))
    text = np.full(n + pieces, BETWEEN, np.uint8)
    text[np.arange(n) + shift] = symbols
    end = np.repeat(cuts[1:] + np.arange(pieces), np.diff(cuts) + 1)
    order = suffix_array(text, window)
    group = np.cumsum(short_prefixes(order, text, window) < window) - 1
    whole = order + window <= end[order]
    at, group = order[whole], group[whole]
    first = np.full(int(group.max(initial=0)) + 1, len(text))
    np.minimum.at(first, group, at)
    again = at[at > first[group]]
    out = np.zeros(len(text), bool)
    out[again] = True
    return out[np.arange(n) + shift]


def remove_repeats(docs: DataFrame, window: int = WINDOW, texts: bool = False) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans and kept_sha256 for every row; with ``texts`` also the kept bytes.

    A byte of a text's UTF-8 form goes if a string of ``window`` bytes that
    covers it also starts earlier (smaller id, or further ahead in the
    document), judged on the input. Null texts are empty; for null ids and
    repeated rows see :func:`repeats.earlier_windows`; other columns are not read.
    """
    kind = Symbols(False, window, max(1, window // 3 - 1))

    def finish(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in text_chunks(batches, "text"):
            data, offsets = utf8(part.column("text"))
            gone, spans, kept = [], [], []
            for a, b, runs in zip(offsets, offsets[1:], part.column("runs").to_pylist(), strict=False):
                own = data[a:b]
                if runs:
                    mask = covered(runs, len(own), window)
                    gone.append(int(mask.sum()))
                    spans.append(int(mask[:1].sum() + (mask[1:] & ~mask[:-1]).sum()))
                    own = own[~mask]
                else:
                    gone.append(0)
                    spans.append(0)
                kept.append(own.tobytes())
            columns = [part.column("doc_id"), pa.array(np.diff(offsets)), pa.array(gone, pa.int64()), pa.array(spans, pa.int64()), pa.array([hashlib.sha256(k).hexdigest() for k in kept])]
            names = ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"]
            yield pa.record_batch([*columns, *([pa.array(kept, pa.binary())] if texts else [])], [*names, *(["kept_bytes"] if texts else [])])

    schema = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + ", kept_bytes binary" * texts
    return earlier_windows(docs, kind, suffix_windows).mapInArrow(finish, schema)
