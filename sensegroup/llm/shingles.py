"""Word shingles of many texts at once, as sets of 64-bit hashes."""

from __future__ import annotations

import numpy as np
import pyarrow as pa

from .common import span_hashes, utf8, word_hashes, word_spans


def shingle_hashes(texts: pa.Array, size: int, lower: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all shingles of ``size`` consecutive words, and where each text's begin (one more at the end).

    A text with fewer words is one shingle, without words none. Words are
    separated by the white space of :data:`common.WORD`, however much of it.
    With ``lower``, A-Z count as a-z. Shingles may repeat within a text.
    """
    data, offsets = utf8(texts)
    if lower:
        data = data + ((data >= 65) & (data <= 90)) * np.uint8(32)
    starts, ends, words = word_spans(data, offsets)
    hashes = word_hashes(data, starts, ends)
    counts = np.diff(words)
    shingles = np.where(counts >= size, counts - size + 1, np.minimum(counts, 1))
    cuts = np.concatenate([[0], np.cumsum(shingles)])
    first = np.repeat(words[:-1] - cuts[:-1], shingles) + np.arange(cuts[-1])
    last = first + np.minimum(np.repeat(counts, shingles), size)
    return span_hashes(hashes, first, last, 0xC2B2AE3D27D4EB4F), cuts


def distinct(hashes: np.ndarray, cuts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The same, sorted and without repeats within each text."""
    owner = np.repeat(np.arange(len(cuts) - 1), np.diff(cuts))
    order = np.lexsort((hashes, owner))
    h, o = hashes[order], owner[order]
    new = np.ones(len(h), bool)
    new[1:] = (h[1:] != h[:-1]) | (o[1:] != o[:-1])
    return h[new], np.concatenate([[0], np.cumsum(np.bincount(o[new], minlength=len(cuts) - 1))])
