import re
from collections import defaultdict

import numpy as np
import pytest

from sensegroup.llm import near_dups
from sensegroup.llm.components import connected

SPLIT = re.compile(r"[^\x20\x09-\x0D]+")


def brute(rows, words, percent):
    sets = {}
    for d, t in rows:
        w = SPLIT.findall(re.sub("[A-Z]+", lambda m: m[0].lower(), t or ""))
        sets[d] = {tuple(w[i : i + words]) for i in range(len(w) - words + 1)} or ({tuple(w)} if w else set())
    where = defaultdict(set)
    for d, s in sets.items():
        for x in s:
            where[x].add(d)
    root = {d: d for d in sets}

    def top(d):
        while root[d] != d:
            d = root[d]
        return d

    for d, s in sets.items():
        shared = defaultdict(int)
        for x in s:
            for e in where[x]:
                if e < d:
                    shared[e] += 1
        for e, n in shared.items():
            if 100 * n >= percent * (len(s) + len(sets[e]) - n):
                a, b = sorted((top(d), top(e)))
                root[b] = a
    return {d: (len(s), top(d)) for d, s in sets.items()}


def test_every_component_against_brute_force(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    for words, percent in ((3, 85), (5, 80)):
        got = {r.doc_id: (r.n_shingles, r.component_id) for r in near_dups.near_duplicates(docs, words, percent).collect()}
        assert got == brute(rows, words, percent)


@pytest.mark.parametrize("chunk", [4096, 16, 5])
def test_hard_groups(spark, monkeypatch, chunk):
    monkeypatch.setattr(near_dups, "CHUNK_MEMBERS", chunk)
    rng = np.random.default_rng(2)
    base = [f"w{i}" for i in rng.integers(0, 5000, 200)]
    rows = []
    for i in range(120):  # copies of copies: a long chain besides a star
        words = list(base)
        for at in rng.integers(0, 200, int(rng.integers(0, 9))):
            words[at] = f"x{rng.integers(1 << 30)}"
        rows.append((i, " ".join(words)))
        if i % 10 == 9:
            base = words
    rows += [(500, None), (501, ""), (502, " \n"), (503, "A b"), (504, "a  B"), (505, "a"), (506, rows[3][1]), (507, "z " * 40)]
    docs = spark.createDataFrame([(*r, 1) for r in rows], "doc_id long, text string, component long").repartition(5)
    got = {r.doc_id: (r.n_shingles, r.component_id, r.kept) for r in near_dups.near_duplicates(docs, 3, 85).collect()}
    assert got == {d: (n, c, c == d) for d, (n, c) in brute(rows, 3, 85).items()}


def test_repeated_null_and_no_rows(spark):
    docs = spark.createDataFrame([(1, "a b c d"), (1, "a b c d"), (None, "a b c d"), (2, "a b c d")], "doc_id long, text string")
    got = sorted(tuple(r) for r in near_dups.near_duplicates(docs, 3).fillna(-1).collect())
    assert got == [(-1, 2, -1, True), (1, 2, 1, True), (1, 2, 1, True), (2, 2, 1, False)]
    assert near_dups.near_duplicates(docs.limit(0)).count() == 0


def test_signatures_estimate_jaccard():
    rng = np.random.default_rng(1)
    for n in (2, 30, 400, 3000):
        a = rng.integers(0, 1 << 63, n, np.uint64)
        b = np.concatenate([a[: n // 2], rng.integers(0, 1 << 63, n - n // 2, np.uint64)])
        s = near_dups.superminhash(np.concatenate([a, b]), np.array([0, n, 2 * n]), 128)
        assert not (s == near_dups.NOT_SET).any()
        assert abs((s[0] == s[1]).mean() - 1 / 3) < 0.15


def test_components_of_chains(spark):
    links = [(i, i + 1) for i in range(100, 160)] + [(7, 3), (3, 9), (900, 901)]
    got = {r.node: r.component for r in connected(spark.createDataFrame(links, "a long, b long")).collect()}
    assert got == {**{i: 100 for i in range(100, 161)}, 3: 3, 7: 3, 9: 3, 900: 900, 901: 900}
