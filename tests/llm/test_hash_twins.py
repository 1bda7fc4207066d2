"""Texts with equal polynomial hashes (mod 2^64, whatever the base) that share nothing: nothing of them may go."""

import numpy as np
import pytest

from sensegroup.llm import byte_repeats, near_dups, word_repeats
from sensegroup.llm.common import span_hashes, utf8

SIZE = 2048


def twins(symbols):
    """Two lists that differ at every second place, by a sign that the bits of the place's number decide; the rest is the same."""
    sign = np.array([bin(i).count("1") % 2 for i in range(SIZE)])
    first, second = [], []
    for i, s in enumerate(sign):
        first += [symbols[s], f"m{i:05d}"]
        second += [symbols[1 - s], f"m{i:05d}"]
    return first, second


def test_bytes(spark):
    rng = np.random.default_rng(1)
    sign = np.array([bin(i).count("1") % 2 for i in range(SIZE)])
    texts = np.empty((2, 2 * SIZE), np.uint8)
    texts[:, 1::2] = rng.integers(97, 123, SIZE)
    texts[:, ::2] = np.stack([48 + sign, 49 - sign])
    a, b = (t.tobytes().decode() for t in texts)
    docs = spark.createDataFrame([(1, a), (2, b), (3, a)], "doc_id long, text string")
    import pyarrow as pa

    data, cuts = utf8(pa.array([a, b]))
    h = span_hashes(data, cuts[:-1], cuts[1:])
    assert h[0] == h[1]  # the hash that brings candidates together does not tell them apart
    got = {r.doc_id: (r.n_removed, r.n_spans) for r in byte_repeats.remove_repeats(docs).collect()}
    assert got == {1: (0, 0), 2: (0, 0), 3: (2 * SIZE, 1)}


def test_words(spark):
    a, b = (" ".join(t) for t in twins(["yes", "no"]))
    docs = spark.createDataFrame([(1, a), (2, b), (3, a)], "doc_id long, text string")
    got = {r.doc_id: r.n_removed for r in word_repeats.remove_repeats(docs).collect()}
    assert got == {1: 0, 2: 0, 3: 2 * SIZE}


@pytest.mark.parametrize("length", [SIZE])
def test_long_words(spark, length):
    """Words that are twins: windows of other words around them are no repeats, nor are the documents near."""
    sign = "".join(str(bin(i).count("1") % 2) for i in range(length))
    other = sign.translate(str.maketrans("01", "10"))
    rest = [f"w{i}" for i in range(19)]
    docs = spark.createDataFrame([(1, " ".join([sign, *rest])), (2, " ".join([other, *rest])), (3, sign), (4, other)], "doc_id long, text string")
    assert {r.n_removed for r in word_repeats.remove_repeats(docs).collect()} == {0}
    got = {r.doc_id: r.component_id for r in near_dups.near_duplicates(docs, words=3, percent=95).collect()}
    assert got == {1: 1, 2: 2, 3: 3, 4: 4}
