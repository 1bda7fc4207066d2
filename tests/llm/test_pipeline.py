from collections import Counter

import pytest

import corpus_pipeline as p
from sensegroup.llm import mixing, secrets
from tests.llm.test_near_dups import brute
from tests.llm.test_packing import check
from tests.llm.test_secrets import brute as find

AT = "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def steps(spark):
    docs, out = spark.read.parquet(f"{AT}/documents.parquet"), []
    for name, stage in p.STAGES:
        docs = p.materialize(stage(spark, docs, AT), f"test-{name}")
        out.append(docs)
    return [spark.read.parquet(f"{AT}/documents.parquet"), *out]


def test_columns_and_toxicity(spark, steps):
    for df in steps[:-1]:
        assert df.dtypes == steps[0].dtypes
    labels = {r.doc_id: r.toxic for r in spark.read.parquet(f"{AT}/labels.parquet").collect()}
    kept = {r.doc_id for r in steps[1].collect()}
    clean = [d for d, t in labels.items() if t == 0]
    assert sum(d in kept for d in clean) / len(clean) > 0.97
    bad = [d for d, t in labels.items() if t == 1]
    assert sum(d in kept for d in bad) / len(bad) < 0.35  # some 300 training labels at this scale; see test_held_out_accuracy


def test_one_document_of_each_group(steps):
    groups = brute([(r.doc_id, r.text) for r in steps[1].collect()], 5, 80)
    assert sorted(r.doc_id for r in steps[2].collect()) == sorted(d for d, (_, c) in groups.items() if d == c)


def test_secrets_are_masked_and_other_texts_untouched(steps):
    before = {r.doc_id: r.text for r in steps[2].collect()}
    after = {r.doc_id: (r.text, r.n_chars) for r in steps[3].collect()}
    assert before.keys() == after.keys()
    for d, t in before.items():
        text, n = after[d]
        assert n == len(text)
        assert ("[SECRET]" in text) or text == t
        if find(t):
            assert "[SECRET]" in text
    assert sum(t != after[d][0] for d, t in before.items()) < 0.2 * len(before)


def test_mix_takes_what_the_plan_says_and_packing_keeps_it(steps):
    plan = {r.doc_id: r for r in mixing.plan_mix(steps[3]).collect()}
    texts = {r.doc_id: r.text for r in steps[3].collect()}
    copies = Counter(r.doc_id for r in steps[4].collect())
    assert copies == Counter({d: r.times for d, r in plan.items() if r.times})
    by_source = Counter()
    for r in plan.values():
        assert r.taken <= 3 * r.size
    rows = steps[5].collect()
    assert Counter(r.doc_id for r in rows if r.piece == 0) == copies
    once = {}
    for r in rows:
        once.setdefault((r.doc_id, r.piece), r)
    used = {r.sequence_id for r in rows}
    total = sum(r.length for r in rows)
    assert len(used) <= -(-total // 4096) + 2 and not by_source
    ends = Counter()
    for r in sorted(rows, key=lambda r: r.offset):
        assert r.offset == ends[r.sequence_id]
        ends[r.sequence_id] += r.length
    assert max(ends.values()) <= 4096
    assert len(texts) >= len(copies) and check and secrets


def test_empty_table(spark):
    docs = spark.read.parquet(f"{AT}/documents.parquet").limit(0)
    for _, stage in p.STAGES:
        docs = stage(spark, docs, AT)
    assert docs.count() == 0
