import zlib
from collections import defaultdict

import numpy as np
from tokenizers import Tokenizer

from sensegroup.llm import packing
from sensegroup.llm.registry import word_tokenizer

TEXTS = [
    None, "", "   \n\t ", "Hello, World! it's 42 çà", "a" * 9000, "word " * 9000, "x\x1cy\x85z\xa0q NEL", "<|endoftext|> tail <|startoftext|>x",
    "é combining İ ß ΑΣ Σ ﬁ 中文字 \U0001d11e 👍🏽", "same", "same", "tab\tvertical\x0bfeed\x0creturn\rnew\nline",
]


def test_ids_equal_the_tokenizer_on_whole_texts():
    encoder, whole = packing.WordEncoder(word_tokenizer()), Tokenizer.from_file(word_tokenizer())
    for texts in (TEXTS, TEXTS[::-1]):
        ids, cuts = encoder.encode([(t or "").encode() for t in texts])
        for i, t in enumerate(texts):
            assert ids[cuts[i] : cuts[i + 1]].tolist() == [*whole.encode(t or "", add_special_tokens=False).ids, 1]


def test_a_full_memory_keeps_the_words_of_several_calls(monkeypatch):
    monkeypatch.setattr(packing, "REMEMBERED", 100)
    encoder, fresh = packing.WordEncoder(word_tokenizer()), packing.WordEncoder(word_tokenizer())
    often = "word hello tail same"
    for i in range(4):
        text = (often if i < 3 else "") + " " + " ".join(f"rare{i}x{j}" for j in range(40))
        ids, cuts = encoder.encode([text.encode(), b""])
        fresh.forget()
        want, ends = fresh.encode([text.encode(), b""])
        assert ids.tolist() == want.tolist() and cuts.tolist() == ends.tolist()
    assert set(often.split()) <= set(encoder.known) and len(encoder.known) == 46


def check(rows, texts, capacity=4096):
    whole = Tokenizer.from_file(word_tokenizer())
    bins, pieces = defaultdict(list), defaultdict(list)
    for r in rows:
        bins[r.sequence_id].append((r.offset, r.length))
        pieces[r.doc_id].append((r.piece, r.start, r.length, r.ids_crc32))
    for got in bins.values():
        end = 0
        for offset, length in sorted(got):
            assert offset == end
            end += length
        assert end <= capacity
    for d, t in texts:
        ids = np.array([*whole.encode(t or "", add_special_tokens=False).ids, 1], "<u4")
        want = [(i, a, len(ids[a : a + capacity]), zlib.crc32(ids[a : a + capacity].tobytes())) for i, a in enumerate(range(0, len(ids), capacity))]
        assert sorted(pieces[d]) == want
    return len(bins), -(-sum(r.length for r in rows) // capacity)


def test_pack_small_tables(spark):
    texts = [*enumerate(TEXTS)]
    docs = spark.createDataFrame([(d, t, 1, 2) for d, t in texts], "doc_id long, text string, length int, offset int")
    used, least = check(packing.pack(docs, word_tokenizer()).collect(), texts)
    assert used == least
    assert packing.pack(docs.limit(0), word_tokenizer()).count() == 0
    twice = packing.pack(docs.filter("doc_id = 9").union(docs.filter("doc_id = 9")), word_tokenizer()).collect()
    assert len(twice) == 2 and {r.offset for r in twice} == {0, 2}


def test_plan_uses_exact_complements_and_is_bounded():
    rng = np.random.default_rng(0)
    counts = np.bincount(np.minimum(rng.lognormal(6, 1.2, 200_000).astype(int) + 1, 4096), minlength=4097)
    runs, used = packing.plan_bins(counts)
    total = int((counts * np.arange(4097)).sum())
    assert used <= -(-total // 4096) + 2 and len(runs) < 60_000
    fill, placed = np.zeros(used, np.int64), np.zeros(4097, np.int64)
    for length, first, n, bin_, offset in runs[np.argsort(runs[:, 4], kind="stable")]:
        assert (fill[bin_ : bin_ + n] == offset).all()
        fill[bin_ : bin_ + n] += length
        placed[length] += n
    assert (placed == counts).all() and fill.max() <= 4096
    big, bins = packing.plan_bins(counts * 1_000_000)
    assert len(big) < 60_000 and bins <= -(-total * 1_000_000 // 4096) * 1.001
