"""Removal of repeated word sequences, found by doubling the length of repeated windows."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from itertools import compress

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import text_chunks
from .repeats import Symbols, covered, earlier_windows

WINDOW, GRAM = 20, 8


def _names(keys: np.ndarray) -> np.ndarray:
    """A number from 1 for every value that occurs twice at least, 0 for the others."""
    order = np.argsort(keys, kind="stable")
    s = keys[order]
    new = np.concatenate([[True], s[1:] != s[:-1]]) if len(s) else np.zeros(0, bool)
    group = np.cumsum(new) - 1
    often = np.bincount(group, minlength=1) > 1
    number = np.cumsum(often) * often
    out = np.zeros(len(keys), np.uint64)
    out[order] = number[group] if len(s) else 0
    return out


def double_windows(symbols: np.ndarray, cuts: np.ndarray, window: int) -> np.ndarray:
    """Which windows (by their first symbol) occur further ahead in ``symbols``; none crosses a cut.

    Windows that repeat at one length get a name; only where two named windows
    adjoin can a window of twice the length repeat, and its name is that of the
    pair. The last step overlaps its halves to reach the length asked for.
    """
    n = len(symbols)
    end = np.repeat(cuts[1:], np.diff(cuts))
    name, length = _names(symbols.astype(np.uint64)), 1
    while length < window and name.any():
        step = min(length, window - length)
        at = np.flatnonzero(name[: n - step] > 0)
        at = at[(at + length + step <= end[at]) & (name[at + step] > 0)]
        longer = np.zeros(n, np.uint64)
        longer[at] = _names(name[at] << np.uint64(32) | name[at + step])
        name, length = longer, length + step
    at = np.flatnonzero(name)
    at = at[at + window <= end[at]]
    first = np.full(int(name.max(initial=0)) + 1, n)
    np.minimum.at(first, name[at].astype(np.int64), at)
    out = np.zeros(n, bool)
    out[at] = at > first[name[at].astype(np.int64)]
    return out


def remove_repeats(docs: DataFrame, window: int = WINDOW, texts: bool = False) -> DataFrame:
    """doc_id, n_words, n_removed and kept_sha256 (of the kept words, joined by a space) for every row; with ``texts`` also the kept text.

    A word goes if a window of ``window`` words that covers it also starts
    earlier (smaller id, or further ahead in the document), judged on the input.
    Null and empty texts have no words; for null ids and repeated rows see
    :func:`repeats.earlier_windows`; other columns are not read.
    """
    kind = Symbols(True, window, max(1, 2 * window // 5))

    def finish(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in text_chunks(batches, "text"):
            n, gone, kept = [], [], []
            for text, runs in zip(part.column("text").cast(pa.binary()).to_pylist(), part.column("runs").to_pylist(), strict=True):
                words = (text or b"").split()
                mask = covered(runs, len(words), window)
                n.append(len(words))
                gone.append(int(mask.sum()))
                kept.append(b" ".join(compress(words, ~mask) if gone[-1] else words))
            columns = [part.column("doc_id"), pa.array(n, pa.int64()), pa.array(gone, pa.int64()), pa.array([hashlib.sha256(k).hexdigest() for k in kept])]
            names = ["doc_id", "n_words", "n_removed", "kept_sha256"]
            yield pa.record_batch([*columns, *([pa.array([k.decode() for k in kept])] if texts else [])], [*names, *(["kept_text"] if texts else [])])

    schema = "doc_id long, n_words long, n_removed long, kept_sha256 string" + ", kept_text string" * texts
    return earlier_windows(docs, kind, double_windows).mapInArrow(finish, schema)
