import hashlib
import random

from sensegroup.llm import fingerprints

TEXTS = {5: "one two three four five six seven eight nine ten", 4: None, 3: "", 9: "é𝄞" * 10, 7: "x", 12: "one two three four five six seven eight nine ten", 30: "b" * 300}


def test_edits_follow_descending_ids_whatever_the_partitions(spark):
    ids = sorted(TEXTS, reverse=True)
    docs = spark.createDataFrame([(d, t, 3) for d, t in TEXTS.items()], "doc_id long, text string, part int")
    for n in ("1", "3", "50"):
        spark.conf.set("spark.sql.shuffle.partitions", n)
        rows = {r.doc_id: r for r in fingerprints.fingerprint_edits(docs).collect()}
        assert sorted(rows) == sorted(TEXTS)
        for d, after in zip(ids, [*ids[1:], ids[0]], strict=True):
            t, u = TEXTS[d] or "", TEXTS[after] or ""
            k = len(t) // 3
            assert rows[d].n_chars == len(t)
            assert rows[d].edited_sha256 == hashlib.sha256((t[: len(t) - k] + u[:k]).encode()).hexdigest()
        assert rows[5].fingerprint == rows[12].fingerprint and rows[4].near_next == 1.0 and rows[7].near_edited == 1.0
    spark.conf.set("spark.sql.shuffle.partitions", "4")


def test_repeated_null_and_no_rows(spark):
    docs = spark.createDataFrame([(1, "a b"), (1, "a b"), (None, "c d"), (2, "e")], "doc_id long, text string")
    assert sorted(r.doc_id or 0 for r in fingerprints.fingerprint_edits(docs).collect()) == [0, 1, 1, 2]
    assert fingerprints.fingerprint_edits(docs.limit(0)).count() == 0
    assert fingerprints.fingerprint_edits(docs.filter("doc_id = 2")).first().near_next == 1.0


def test_likeness_and_verified_pairs(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    rows = fingerprints.fingerprint_edits(docs).collect()
    long = [r for r in rows if r.n_chars > 500]
    assert sum(abs(r.near_edited - 0.5) < 0.25 for r in long) / len(long) > 0.9
    pairs = {(r.doc_id, r.near_id): r.jaccard for r in fingerprints.near_pairs(docs).collect()}
    sets = {}
    for r in docs.collect():
        w = (r.text or "").split()
        sets[r.doc_id] = {tuple(w[i : i + 5]) for i in range(len(w) - 4)} or ({tuple(w)} if w else set())
    for (a, b), j in pairs.items():
        assert abs(len(sets[a] & sets[b]) / len(sets[a] | sets[b]) - j) < 1e-9
    assert len({a for a, _ in pairs}) > 30


def test_pairs_behind_unlike_leaders_are_found(spark):
    base = [f"c{i}" for i in range(1000)]
    rng = random.Random(3)
    words = {d: rng.sample(base, 780) + [f"d{d}x{i}" for i in range(20)] for d in range(60)}
    words |= {100: base[50:], 101: base[:-50]}  # alike, but some smaller id unlike both is in each bucket they share
    docs = spark.createDataFrame([(d, " ".join(w)) for d, w in words.items()], "doc_id long, text string")
    sets = {d: set(w) for d, w in words.items()}
    want = {(b, a) for a in sets for b in sets if a < b and len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b])}
    assert want == {(101, 100)}
    got = {(r.doc_id, r.near_id): r.jaccard for r in fingerprints.near_pairs(docs, words=1).collect()}
    assert got == {(101, 100): 0.9}
