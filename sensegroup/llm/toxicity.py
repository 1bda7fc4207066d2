"""Toxicity by multiple-instance learning: sentence scores, combined by noisy-or, learnt from document labels."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import materialize, span_hashes, text_chunks, tidy, utf8

#: Labelled documents that a model is fitted on, at most about this many.
MAX_TRAIN = 12_000
MAX_FEATURES = 2_000
#: Least log-likelihood-ratio statistic of a word between the classes (only words of the toxic class are kept), and least number of documents with it.
LEAST_G, LEAST_DOCS = 10.0, 3
THRESHOLD = 0.3
#: Lengths in bytes of the word beginnings that count as features besides whole words.
PREFIX_BYTES = (4, 5, 6, 7, 8)
#: Pull of the weights towards three quarters of their log-odds, so that a word explained by its neighbours keeps its own.
PENALTY = 0.2


@dataclass
class Model:
    """Sorted word hashes, their weights, and the score of a sentence without any of them; ``prior`` serves where nothing could be learnt."""

    words: np.ndarray
    weights: np.ndarray
    bias: float
    prior: float


def held_out(doc_id: Column) -> Column:
    """Whether the remainder of crc32(doc_id as text) by 4 is 2; false for a null id."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2, F.lit(False))


def sentence_words(texts: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Of all texts: hashes of the lower-cased words and of their beginnings, the sentence of each (numbered through), each text's first
    sentence (one more at the end), and begin and end of every sentence in the bytes. Sentences end at ``. ! ?`` and line ends."""
    data, offsets = utf8(texts)
    lower = data + ((data >= 65) & (data <= 90)) * np.uint8(32)
    stop = np.isin(data, np.frombuffer(b".!?\n", np.uint8))
    inside = ((lower >= 97) & (lower <= 122)) | ((data >= 48) & (data <= 57)) | (data >= 128)
    cut = np.zeros(len(data) + 1, bool)
    cut[offsets] = True
    begin, end = inside.copy(), inside.copy()
    if len(data):
        begin[1:] &= ~inside[:-1] | cut[1:-1]
        end[:-1] &= ~inside[1:] | cut[1:-1]
    starts, ends = np.flatnonzero(begin), np.flatnonzero(end) + 1
    bounds = np.unique(np.concatenate([offsets[:-1], np.flatnonzero(stop) + 1]))
    bounds = bounds[bounds < len(data)]
    firsts = np.searchsorted(bounds, offsets)
    place = np.searchsorted(bounds, starts, "right") - 1
    hashes, places = [span_hashes(lower, starts, ends)], [place]
    for n in PREFIX_BYTES:  # stems of words that are rarely repeated whole
        longer = np.flatnonzero(ends - starts > n)
        hashes.append(span_hashes(lower, starts[longer], starts[longer] + n) ^ np.uint64(n))
        places.append(place[longer])
    return np.concatenate(hashes), np.concatenate(places), firsts, bounds, np.append(bounds[1:], len(data))


def _class_counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for part in text_chunks(batches, "text"):
        words, sentence, firsts, _, _ = sentence_words(part.column("text"))
        doc = np.searchsorted(firsts, sentence, "right") - 1
        label = part.column("toxic").to_numpy(zero_copy_only=False).astype(np.int64)
        pair = np.unique(np.stack([words, doc.astype(np.uint64)]), axis=1) if len(words) else np.zeros((2, 0), np.uint64)
        seen, at = np.unique(pair[0], return_inverse=True)
        bad = np.bincount(at, label[pair[1].astype(np.int64)], len(seen)).astype(np.int64)
        both = np.bincount(at, minlength=len(seen)).astype(np.int64)
        yield pa.record_batch([pa.array(seen.view(np.int64)), pa.array(bad), pa.array(both - bad)], ["word", "bad", "good"])


def _bags(batches: Iterator[pa.RecordBatch], vocabulary: np.ndarray) -> Iterator[pa.RecordBatch]:
    for part in text_chunks(batches, "text"):
        words, sentence, firsts, _, _ = sentence_words(part.column("text"))
        at = np.minimum(np.searchsorted(vocabulary, words), len(vocabulary) - 1)
        hit = np.flatnonzero(vocabulary[at] == words)
        key = np.sort(sentence[hit] * len(vocabulary) + at[hit])
        sent, feature = key // len(vocabulary), key % len(vocabulary)
        cuts = np.searchsorted(sent, firsts)
        rows = [(feature[a:b].astype(np.int32).tobytes(), (sent[a:b] - f).astype(np.int32).tobytes()) for a, b, f in zip(cuts, cuts[1:], firsts, strict=False)]
        columns = [part.column("toxic").cast(pa.int32()), pa.array(np.diff(firsts)), pa.array([r[0] for r in rows], pa.binary()), pa.array([r[1] for r in rows], pa.binary())]
        yield pa.record_batch(columns, ["toxic", "sentences", "features", "places"])


def _softplus(z: np.ndarray) -> np.ndarray:
    return np.logaddexp(0.0, z)


def fit(label: np.ndarray, sentences: np.ndarray, doc: np.ndarray, place: np.ndarray, feature: np.ndarray, centre: np.ndarray, rounds: int = 400) -> tuple[np.ndarray, float]:
    """Weights and bias that make the noisy-or of sentence scores fit the document labels (Adam on the penalised log-likelihood).

    With A = sum of log(1 + exp(z)) over sentences, a document is clean with probability exp(-A).
    """
    if not len(doc):
        return centre, -20.0
    key, at = np.unique(doc * (int(place.max(initial=0)) + 1) + place, return_inverse=True)
    owner = key // (int(place.max(initial=0)) + 1)
    plain = sentences - np.bincount(owner, minlength=len(label))
    n_features = len(centre)
    x = np.append(centre, 0.0)
    rate = np.clip(label.mean(), 1e-3, 0.999)
    x[-1] = np.log(rate / max(1.0, sentences.mean()))
    m, v = np.zeros_like(x), np.zeros_like(x)
    for step in range(1, rounds + 1):
        z = x[-1] + np.bincount(at, x[feature], len(key))
        total = np.bincount(owner, _softplus(z), len(label)) + plain * _softplus(x[-1])
        slope = np.where(label == 1, -1 / np.expm1(np.clip(total, 1e-9, 50.0)), 1.0)
        lean = slope[owner] / (1 + np.exp(-z))
        g = np.append(np.bincount(feature, lean[at], n_features), lean.sum() + (slope * plain).sum() / (1 + np.exp(-x[-1])))
        g[:-1] += PENALTY * (x[:-1] - centre)
        m, v = 0.9 * m + 0.1 * g, 0.99 * v + 0.01 * g * g
        x -= 0.08 * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.99**step)) + 1e-8)
        x[:-1] = np.maximum(x[:-1], 0.0)  # a harmless word in a sentence excuses nothing
    return x[:-1], float(x[-1])


def train(docs: DataFrame, labels: DataFrame, max_train: int = MAX_TRAIN) -> Model:
    """Fits on labelled documents that are not held out.

    About ``max_train`` label rows are chosen by a hash of the id; their number
    bounds what is broadcast and what reaches the driver (one small bag of
    selected words for each document). A document with several labels counts
    as toxic if one says so, repeated rows of an id count once (the least
    text); null labels and ids are left out. With no labels, or one class
    alone, the model is that class's share.
    """
    usable = labels.select("doc_id", "toxic").dropna().filter(~held_out(F.col("doc_id")))
    rate = min(1.0, max_train / max(1, usable.count()))
    chosen = usable.filter(F.pmod(F.xxhash64("doc_id"), F.lit(1_000_000)) < int(rate * 1_000_000)).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    rows = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id")
    rows = materialize(rows.groupBy("doc_id", "toxic").agg(F.min("text").alias("text")).select("text", "toxic"), "labelled")
    n = {r[0]: r[1] for r in rows.groupBy("toxic").count().collect()}
    bad, good = n.get(1, 0), n.get(0, 0)
    nothing = np.zeros(0, np.uint64)
    if not bad or not good:
        return Model(nothing, np.zeros(0), -50.0, bad / (bad + good) if bad + good else 0.0)
    counts = rows.mapInArrow(tidy(_class_counts), "word long, bad long, good long").groupBy("word").agg(F.sum("bad").alias("bad"), F.sum("good").alias("good"))
    part = lambda k, of: F.when(F.col(k) > 0, F.col(k) * F.log(F.col(k) * (bad + good) / ((F.col("bad") + F.col("good")) * of))).otherwise(0.0)
    g = 2 * (part("bad", bad) + part("good", good))
    kept = counts.filter(F.col("bad") + F.col("good") >= LEAST_DOCS).withColumn("g", g).filter((F.col("g") >= LEAST_G) & (F.col("bad") * good > F.col("good") * bad))
    top = kept.orderBy(F.desc("g"), "word").limit(MAX_FEATURES).collect()
    words = np.array([r["word"] for r in top], np.int64).view(np.uint64)
    order = np.argsort(words)
    words = words[order]
    if not len(words):
        return Model(nothing, np.zeros(0), -50.0, bad / (bad + good))
    bags = rows.mapInArrow(tidy(lambda it: _bags(it, words)), "toxic int, sentences long, features binary, places binary").collect()
    features = [np.frombuffer(r.features, np.int32) for r in bags]
    places = [np.frombuffer(r.places, np.int32) for r in bags]
    doc = np.repeat(np.arange(len(bags)), [len(f) for f in features])
    label, sentences = np.array([r.toxic for r in bags]), np.maximum(1, np.array([r.sentences for r in bags]))
    odds = [np.log((r["bad"] + 0.5) / (bad + 1) / ((r["good"] + 0.5) / (good + 1))) for r in top]
    centre = np.clip(odds, 0, None)[order] * 0.75
    weights, bias = fit(label, sentences, doc, np.concatenate(places).astype(np.int64), np.concatenate(features).astype(np.int64), centre)
    return Model(words, weights, bias, bad / (bad + good))


def sentence_scores(model: Model, words: np.ndarray, sentence: np.ndarray, n: int) -> np.ndarray:
    """Log-odds of every sentence: the weights of its words and beginnings, and the bias."""
    if not len(model.words):
        return np.full(n, model.bias)
    likely = np.zeros(1 << 16, bool)
    likely[model.words >> np.uint64(48)] = True
    near = np.flatnonzero(likely[words >> np.uint64(48)])
    at = np.minimum(np.searchsorted(model.words, words[near]), len(model.words) - 1)
    hit = model.words[at] == words[near]
    return model.bias + np.bincount(sentence[near[hit]], model.weights[at[hit]], n)


def document_scores(model: Model, texts: pa.Array) -> np.ndarray:
    """Noisy-or over the sentences of each text; the bias alone for an empty one."""
    if not len(model.words):
        return np.full(len(texts), model.prior)
    words, sentence, firsts, bounds, _ = sentence_words(texts)
    total = np.concatenate([[0.0], np.cumsum(_softplus(sentence_scores(model, words, sentence, len(bounds))))])
    a = total[firsts[1:]] - total[firsts[:-1]]
    return -np.expm1(-np.where(firsts[1:] > firsts[:-1], a, _softplus(model.bias)))


def score_documents(docs: DataFrame, model: Model) -> DataFrame:
    """``docs`` with the column toxicity (0 to 1) of every whole text.

    Null and empty texts get the score of one sentence without known words;
    repeated rows are scored each; other columns, whatever their names, pass through.
    """
    column, fields = _fresh("toxicity", docs.columns), [*docs.columns]

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in text_chunks(batches, "text"):
            yield pa.record_batch([*part.columns, pa.array(document_scores(model, part.column("text")))], [*fields, column])

    return docs.mapInArrow(tidy(score), T.StructType([*docs.schema.fields, T.StructField(column, T.DoubleType())]))


def _fresh(name: str, taken: list[str]) -> str:
    while name in taken:
        name += "_"
    return name


def offending_sentences(docs: DataFrame, model: Model, least: float = THRESHOLD) -> DataFrame:
    """doc_id, sentence (from 0), start, end (code points) and score of every sentence that scores ``least`` or more."""

    def locate(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in text_chunks(batches, "text"):
            words, sentence, firsts, begin, end = sentence_words(part.column("text"))
            p = 1 / (1 + np.exp(-sentence_scores(model, words, sentence, len(begin))))
            hit = np.flatnonzero(p >= least)
            data, offsets = utf8(part.column("text"))
            points = np.concatenate([[0], np.cumsum((data & 0xC0) != 0x80)])
            doc = np.searchsorted(firsts, hit, "right") - 1
            columns = [part.column("doc_id").take(pa.array(doc)), hit - firsts[doc], points[begin[hit]] - points[offsets[doc]], points[end[hit]] - points[offsets[doc]], p[hit]]
            yield pa.record_batch([columns[0], *map(pa.array, columns[1:])], ["doc_id", "sentence", "start", "end", "score"])

    return docs.select("doc_id", "text").mapInArrow(locate, "doc_id long, sentence long, start long, end long, score double")
