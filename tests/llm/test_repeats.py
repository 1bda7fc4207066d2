import hashlib

import numpy as np
import pytest

from sensegroup.llm import byte_repeats, repeats, word_repeats


def brute(rows, split, window):
    """For each document what is kept and which symbols are removed."""
    seen, out = {}, {}
    for d, t in sorted(rows):
        s = split(t)
        mask = np.zeros(len(s), bool)
        for i in range(len(s) - window + 1):
            if seen.setdefault(tuple(s[i : i + window]) if isinstance(s, list) else s[i : i + window], (d, i)) != (d, i):
                mask[i : i + window] = True
        out[d] = (s, mask)
    return out


def words(t):
    return (t or "").encode().split()


def octets(t):
    return (t or "").encode()


def check_words(docs, rows, window=20):
    got = {r.doc_id: (r.n_words, r.n_removed, r.kept_sha256) for r in word_repeats.remove_repeats(docs, window).collect()}
    want = {}
    for d, (s, mask) in brute(rows, words, window).items():
        want[d] = (len(s), int(mask.sum()), hashlib.sha256(b" ".join(w for w, m in zip(s, mask) if not m)).hexdigest())
    assert got == want
    return got


def check_bytes(docs, rows, window=100):
    got = {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in byte_repeats.remove_repeats(docs, window).collect()}
    want = {}
    for d, (s, mask) in brute(rows, octets, window).items():
        spans = int((np.diff(np.concatenate([[0], mask.astype(int)])) == 1).sum())
        want[d] = (len(s), int(mask.sum()), spans, hashlib.sha256(bytes(np.frombuffer(s, np.uint8)[~mask])).hexdigest())
    assert got == want
    return got


def made():
    rng = np.random.default_rng(4)
    vocabulary = [f"é{i}w" for i in range(300)]
    passage = " ".join(vocabulary[i] for i in rng.integers(0, 300, 60))
    rows = [(0, None), (1, ""), (2, "a " * 70), (3, "a" * 400), (4, " ".join(vocabulary[:19])), (5, " ".join(vocabulary[:19])), (6, " ".join(vocabulary[:20])), (7, "  ".join(vocabulary[:20]))]
    for d in range(10, 60):
        own = " ".join(vocabulary[i] for i in rng.integers(0, 300, int(rng.integers(1, 120))))
        rows.append((d, f"{own} {passage}\n{own[: rng.integers(1, 400)]}" if d % 3 else own))
    rows += [(d + 100, t) for d, t in rows[10:30]]
    return rows


@pytest.mark.parametrize("check", [check_words, check_bytes])
def test_made_texts(spark, check):
    rows = made()
    docs = spark.createDataFrame([(*r, "x", 1) for r in rows], "doc_id long, text string, places string, share int").repartition(7)
    got = check(docs, rows)
    assert sum(g[1] for g in got.values()) > 1000
    check(docs.limit(0), [])


@pytest.mark.parametrize("check", [check_words, check_bytes])
def test_given_documents(spark, check):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    check(docs, [(r.doc_id, r.text) for r in docs.collect()])


def test_repeated_rows_are_one_occurrence_and_null_ids_stay(spark):
    text = " ".join(f"w{i}" for i in range(60))
    docs = spark.createDataFrame([(3, text), (3, text), (None, text), (9, text)], "doc_id long, text string")
    got = sorted((r.doc_id or 0, r.n_removed) for r in word_repeats.remove_repeats(docs).collect())
    assert got == [(0, 0), (3, 0), (3, 0), (9, 60)]
    got = sorted((r.doc_id or 0, r.n_removed, r.n_spans) for r in byte_repeats.remove_repeats(docs).collect())
    assert got == [(0, 0, 0), (3, 0, 0), (3, 0, 0), (9, len(text), 1)]


def test_suffix_array_and_prefix_lengths():
    rng = np.random.default_rng(0)
    for _ in range(30):
        text = rng.integers(97, 100, int(rng.integers(2, 200))).astype(np.uint8)
        around = np.concatenate([text, np.resize(text, 400)]).tobytes()
        order = byte_repeats.suffix_array(text, 40)
        turns = [around[i : i + 40] for i in order]
        assert turns == sorted(turns) and sorted(order) == list(range(len(text)))
        got = byte_repeats.short_prefixes(order, text, 12)
        for i in range(1, len(text)):
            n = next((k for k in range(12) if turns[i][k] != turns[i - 1][k]), 12)
            assert got[i] == n


def test_anchors_serve_every_window_once():
    kind = repeats.Symbols(False, 30, 9)
    symbols = np.random.default_rng(3).integers(0, 4, 5000).astype(np.uint8)
    cuts = np.array([0, 10, 10, 2000, 5000])
    h, doc, at, first, last = repeats.anchors(symbols, cuts, kind)
    starts = np.concatenate([np.arange(a, b + 1) for a, b in zip(first, last)])
    assert starts.tolist() == [s for a, b in zip(cuts, cuts[1:]) for s in range(a, b - 29)]
    assert (at >= first).all() and (at >= last).all() and (at + 9 <= first + 30).all()
