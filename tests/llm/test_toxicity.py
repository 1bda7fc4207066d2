import zlib

import numpy as np
import pyarrow as pa

from sensegroup.llm import toxicity


def test_held_out_accuracy(spark):
    at = "/root/testdata/sf0.1"
    docs, labels = (spark.read.parquet(f"{at}/{t}.parquet") for t in ("documents", "labels"))
    model = toxicity.train(docs.select("doc_id", "text"), labels)
    scored = toxicity.score_documents(docs.select("doc_id", "text"), model).join(labels, "doc_id").collect()
    out = [(r.toxicity, r.toxic) for r in scored if zlib.crc32(str(r.doc_id).encode()) % 4 == 2]
    said, truth = np.array([s >= 0.3 for s, _ in out]), np.array([t for _, t in out]) == 1
    precision, recall = (said & truth).sum() / said.sum(), (said & truth).sum() / truth.sum()
    print("held-out precision and recall", precision, recall, len(out))
    assert precision > 0.85 and recall > 0.85
    places = toxicity.offending_sentences(docs, model, 0.5).limit(50).join(docs, "doc_id").collect()
    assert places and all(0 <= r.start < r.end <= len(r.text) for r in places)


def test_odd_rows_and_few_labels(spark):
    docs = spark.createDataFrame([(1, None, 3), (2, "", 3), (2, "", 3), (3, "fine. words!", 3)], "doc_id long, text string, toxicity int")
    labels = spark.createDataFrame([(1, None), (None, 1)], "doc_id long, toxic int")
    model = toxicity.train(docs, labels)
    rows = toxicity.score_documents(docs, model).collect()
    assert len(rows) == 4 and all(r["toxicity_"] == 0.0 and r["toxicity"] == 3 for r in rows)
    assert toxicity.score_documents(docs.limit(0), model).count() == 0
    learnt = toxicity.Model(np.sort(np.array([5], np.uint64)), np.array([1.0]), -3.0, 0.1)
    s = toxicity.document_scores(learnt, pa.array([None, "", "no such words", "a. b. c."]))
    assert (s[:2] == s[0]).all() and s[3] > s[2]


def test_sentences_and_words_match_a_plain_split():
    words, sentence, firsts, begin, end = toxicity.sentence_words(pa.array(["One two. Two!", None, "éa b\nc", "."]))
    assert len(words) == 6 and sentence.tolist() == [0, 0, 1, 2, 2, 3] and firsts.tolist() == [0, 2, 2, 4, 5]
    assert words[1] == words[2] and begin.tolist()[:2] == [0, 8]
