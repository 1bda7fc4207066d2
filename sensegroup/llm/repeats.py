"""Windows of symbols that occur earlier in the corpus: how candidates meet, whatever decides among them.

Both repeat removers work alike. Every window is assigned the least of the gram
hashes inside it, its anchor, so equal windows have equal anchors. Anchors that
occur once end there. For the others the stretch of text whose windows they
serve goes to a task by the anchor's hash; there a resolver (doubling of names,
or a suffix array) says which windows occur earlier. Rows that would gather in
one task because a passage is frequent are settled before they are sent: of
equal things in one batch only the first is sent, the others are known to be
repeats. Hashes only bring candidates together: what decides is the text itself
or, for copies of whole documents, a SHA-256 of their bytes.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import _powers, mix, partitions, span_hashes, spread_symbols, text_chunks, utf8, word_spans

LOW = np.uint64(0xFFFFFFFF)
#: Shares of anchors to a task, which resolves one after the other.
SHARES = 4
#: Bytes that one call of a resolver gets, about: its arrays then stay in the processor's cache.
RESOLVED_AT_ONCE = 1 << 16
#: Places that a task holds before it passes them on.
PLACES_AT_ONCE = 1 << 22


@dataclass(frozen=True)
class Symbols:
    """What a corpus is made of: ``words`` or bytes, the window that may not repeat, and the grams that anchor it."""

    words: bool
    window: int
    gram: int

    def read(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Symbols, where each text's begin (one more at the end), bytes, and begin and end of every symbol in them."""
        data, offsets = utf8(texts)
        if not self.words:
            at = np.arange(len(data) + 1)
            return data, offsets, data, at[:-1], at[1:]
        starts, ends, cuts = word_spans(data, offsets)
        return span_hashes(data, starts, ends), cuts, data, starts, ends

    def exact(self, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Symbols that are equal only where the bytes or words are, and where each text's begin (one more at the end)."""
        data, offsets = utf8(pa.array(texts, pa.binary()))
        if not self.words:
            return data, offsets
        words = [t.split() for t in texts]
        flat = pa.array([w for some in words for w in some], pa.binary())
        return flat.dictionary_encode().indices.to_numpy().astype(np.int64), np.concatenate([[0], np.cumsum([len(w) for w in words])])


def gram_hashes(symbols: np.ndarray, n: int, base: int = 0x8B8B8B8B3C6EF373) -> np.ndarray:
    up, down = _powers(base, len(symbols))
    sums = np.zeros(len(symbols) + 1, np.uint64)
    np.cumsum(spread_symbols(symbols, 77) * up[: len(symbols)], out=sums[1:])
    return mix((sums[n:] - sums[:-n]) * down[: len(symbols) - n + 1])


def window_minima(key: np.ndarray, width: int) -> np.ndarray:
    """Least value of every ``width`` consecutive ones."""
    blocks = np.concatenate([key, np.full(-len(key) % width, np.iinfo(key.dtype).max, key.dtype)]).reshape(-1, width)
    left = np.minimum.accumulate(blocks, axis=1).ravel()
    right = np.minimum.accumulate(blocks[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(right[: len(key) - width + 1], left[width - 1 : len(key)])


def anchors(symbols: np.ndarray, cuts: np.ndarray, kind: Symbols) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Of every run of windows with one anchor: the anchor's hash, its text, the anchor, and the run's first and last window (positions in ``symbols``)."""
    none = np.zeros(0, np.int64)
    if len(symbols) < kind.window:
        return none.astype(np.uint64), none, none, none, none
    h = gram_hashes(symbols, kind.gram)
    low = window_minima((h & ~LOW) | np.arange(len(h), dtype=np.uint64), kind.window - kind.gram + 1)
    doc = np.repeat(np.arange(len(cuts) - 1), np.diff(cuts))
    start = np.flatnonzero(doc[: len(low)] == doc[kind.window - 1 :])
    at = (low[start] & LOW).astype(np.int64)
    new = np.flatnonzero(np.concatenate([[True], at[1:] != at[:-1]])) if len(at) else none
    last = np.append(new[1:], len(at)) - 1 if len(at) else none
    return h[at[new]], doc[at[new]], at[new], start[new], start[last]


# ---- packs: many small rows of one share as one row -------------------------------------------------------------

ANCHOR = np.dtype([("hash", "<u8"), ("doc", "<i8"), ("at", "<i4"), ("again", "u1")])
PLACE = np.dtype([("doc", "<i8"), ("at", "<i4"), ("n", "<i4")])
PIECE = np.dtype([("hash", "<u8"), ("doc", "<i8"), ("at", "<i4"), ("size", "<i4")])
DIGEST = ("d0", "d1", "d2", "d3")
WHOLE = np.dtype([*((d, "<u8") for d in DIGEST), ("doc", "<i8")])
ANCHORS, PLACES, WHOLES = 0, 1, 2  # kinds of packs; pieces of text are of the first kind
WHOLE_TEXT = -1  # as a place: the text is a copy of an earlier document's
PACK = "share int, kind int, rows binary, content binary"


def share_of_doc(doc: np.ndarray, shares: int) -> np.ndarray:
    return (mix(doc.astype(np.int64).view(np.uint64)) % np.uint64(shares)).astype(np.int32)


def share_of_hash(h: np.ndarray, shares: int) -> np.ndarray:
    return ((h >> np.uint64(24)) % np.uint64(shares)).astype(np.int32)


def packed(share: np.ndarray, rows: np.ndarray, kind: int, contents: list[bytes] | None = None) -> Iterator[tuple[int, int, bytes, bytes]]:
    order = np.argsort(share, kind="stable")
    cuts = np.flatnonzero(np.concatenate([[True], np.diff(share[order]) != 0, [True]])) if len(order) else np.zeros(1, int)
    for a, b in zip(cuts, cuts[1:], strict=False):
        body = zstandard.compress(b"".join(contents[i] for i in order[a:b]), 1) if contents is not None else b""
        yield int(share[order[a]]), kind, rows[order[a:b]].tobytes(), body


def batch(packs: list[tuple[int, int, bytes, bytes]]) -> pa.RecordBatch:
    cols = list(zip(*packs, strict=True)) or [[], [], [], []]
    kinds = (pa.int32(), pa.int32(), pa.binary(), pa.binary())
    return pa.record_batch([pa.array(c, t) for c, t in zip(cols, kinds, strict=True)], ["share", "kind", "rows", "content"])


def shares_of(packs: DataFrame) -> DataFrame:
    """Every share in one task, tasks alike in their number of shares, and a task's packs in the order of shares."""
    n = partitions(packs.sparkSession)
    return packs.repartitionById(n, F.pmod("share", F.lit(n)).cast("int")).sortWithinPartitions("share")


def one_by_one(batches: Iterator[pa.RecordBatch]) -> Iterator[list[tuple]]:
    """The packs (kind, rows, content) of one share at a time, so only one share is held."""
    held: list[tuple] = []
    now = None
    for part in batches:
        for share, *pack in zip(*(part.column(c).to_pylist() for c in ("share", "kind", "rows", "content")), strict=True):
            if share != now and held:
                yield held
                held = []
            now = share
            held.append(tuple(pack))
    if held:
        yield held


def places_by_share(packs: DataFrame, work: Callable[[list[tuple]], np.ndarray], shares: int) -> DataFrame:
    """What ``work`` finds in each share, and the places that were known before, dealt to the shares of their documents.

    A task packs its finds together, so there are no more packs than tasks times shares.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found = [np.zeros(0, PLACE)]
        for held in one_by_one(batches):
            found += [np.frombuffer(rows, PLACE) for kind, rows, _ in held if kind == PLACES]
            found.append(work([pack for pack in held if pack[0] != PLACES]))
            if sum(map(len, found)) > PLACES_AT_ONCE:
                out, found = np.concatenate(found), [np.zeros(0, PLACE)]
                yield batch([*packed(share_of_doc(out["doc"], shares), out, PLACES)])
        out = np.concatenate(found)
        yield batch([*packed(share_of_doc(out["doc"], shares), out, PLACES)])

    return shares_of(packs).mapInArrow(run, PACK)


def unrepeated(ids: np.ndarray, rows: np.ndarray) -> np.ndarray:
    """The rows without repeats that come from repeated ids."""
    return np.unique(rows) if len(np.unique(ids)) < len(ids) else rows


def least_of(*columns: np.ndarray, by: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Which rows are the first (least ``columns``) of those with equal ``by``, and how many rows each group has, row by row."""
    n = len(by[0])
    order = np.lexsort((*columns[::-1], *by[::-1]))
    new = np.zeros(n, bool)
    new[:1] = True
    for key in by:
        new[1:] |= key[order][1:] != key[order][:-1]
    group = np.cumsum(new) - 1
    first, size = np.zeros(n, bool), np.zeros(n, np.int64)
    first[order] = new
    size[order] = np.bincount(group, minlength=1)[group] if n else 0
    return first, size


# ---- the stages --------------------------------------------------------------------------------------------------


def _find_anchors(docs: DataFrame, kind: Symbols, shares: int, tasks: int) -> DataFrame:
    def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in text_chunks(batches, "text"):
            ids = part.column("doc_id").to_numpy(zero_copy_only=False).astype(np.int64)
            symbols, cuts, data, begin, end = kind.read(part.column("text"))
            h, doc, at, _, _ = anchors(symbols, cuts, kind)
            rows = np.zeros(len(h), ANCHOR)
            rows["hash"], rows["doc"], rows["at"] = h, ids[doc], at - cuts[doc]
            texts, long = part.column("text").cast(pa.binary()), np.flatnonzero(np.diff(cuts) >= kind.window)
            whole = np.zeros(len(long), WHOLE)
            digests = np.frombuffer(b"".join(hashlib.sha256(texts[int(i)].as_buffer()).digest() for i in long), "<u8").reshape(-1, 4)
            for k, d in enumerate(DIGEST):
                whole[d] = digests[:, k]
            whole["doc"] = ids[long]
            rows, whole = unrepeated(ids, rows), unrepeated(ids, whole)
            first, size = least_of(rows["doc"], rows["at"], by=[rows["hash"]])
            rows["again"] = size > 1
            packs = [*packed(share_of_hash(rows["hash"][first], shares), rows[first], ANCHORS)]
            known = np.zeros(int((~first).sum()), PLACE)
            known["doc"], known["at"] = rows["doc"][~first], rows["at"][~first]
            first, _ = least_of(whole["doc"], by=[whole[d] for d in DIGEST])
            packs += packed(share_of_hash(whole["d0"][first], shares), whole[first], WHOLES)
            copies = np.zeros(int((~first).sum()), PLACE)
            copies["doc"], copies["at"] = whole["doc"][~first], WHOLE_TEXT
            known = np.concatenate([known, copies])
            yield batch([*packs, *packed(share_of_doc(known["doc"], tasks), known, PLACES)])

    return docs.mapInArrow(find, PACK)


def _settle_anchors(packs: DataFrame, tasks: int) -> DataFrame:
    """Places of anchors that occur twice at least, by document; and the documents that copy an earlier one whole."""

    def settle(held: list[tuple]) -> np.ndarray:
        r = np.frombuffer(b"".join(rows for kind, rows, _ in held if kind == ANCHORS), ANCHOR)
        r = r[np.argsort(r["hash"], kind="stable")]
        group = np.cumsum(np.concatenate([[True], r["hash"][1:] != r["hash"][:-1]])) - 1 if len(r) else np.zeros(0, np.int64)
        r = r[(np.bincount(group)[group] > 1) | np.bincount(group, r["again"])[group].astype(bool)] if len(r) else r
        whole = np.unique(np.frombuffer(b"".join(rows for kind, rows, _ in held if kind == WHOLES), WHOLE))
        first, _ = least_of(whole["doc"], by=[whole[d] for d in DIGEST])
        out = np.zeros(len(r) + int((~first).sum()), PLACE)
        out["doc"] = np.concatenate([r["doc"], whole["doc"][~first]])
        out["at"] = np.concatenate([r["at"], np.full(int((~first).sum()), WHOLE_TEXT)])
        return out

    return places_by_share(packs, settle, tasks)


def _by_document(packs: DataFrame, name: str) -> DataFrame:
    """One row for each document, its places together."""

    def gather(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for held in one_by_one(batches):
            rows = np.frombuffer(b"".join(rows for _, rows, _ in held), PLACE)
            rows = rows[np.lexsort((rows["at"], rows["doc"]))]
            cuts = np.flatnonzero(np.concatenate([[True], np.diff(rows["doc"]) != 0, [True]])) if len(rows) else np.zeros(1, int)
            for i in range(0, len(cuts) - 1, 10_000):
                some = cuts[i : i + 10_001]
                blobs = [rows[a:b].tobytes() for a, b in zip(some, some[1:], strict=False)]
                yield pa.record_batch([pa.array(rows["doc"][some[:-1]]), pa.array(blobs, pa.binary())], ["doc_id", name])

    return shares_of(packs).mapInArrow(gather, f"doc_id long, {name} binary")


def _cut_pieces(docs: DataFrame, kind: Symbols, shares: int, tasks: int) -> DataFrame:
    """The stretches that repeated anchors serve, by the anchor's hash; windows already known to be repeats, by document."""

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in text_chunks(batches, "text"):
            part = part.filter(part.column("places").is_valid())
            if not part.num_rows:
                continue
            ids = part.column("doc_id").to_numpy()
            places = [np.frombuffer(p, PLACE)["at"] for p in part.column("places").to_pylist()]
            symbols, cuts, data, begin, end = kind.read(part.column("text"))
            copy = np.array([len(p) > 0 and p[0] == WHOLE_TEXT for p in places])
            known = np.zeros(int(copy.sum()), PLACE)
            known["doc"], known["n"] = ids[copy], np.diff(cuts)[copy] - kind.window + 1
            wanted = np.unique(np.concatenate([p[p >= 0] + c for p, c, skip in zip(places, cuts, copy, strict=False) if not skip] or [np.zeros(0, np.int64)]))
            h, doc, at, first, last = anchors(symbols, cuts, kind)
            keep = np.isin(at, wanted)
            h, doc, first, last = h[keep], doc[keep], first[keep], last[keep]
            content = [data[begin[a] : end[b + kind.window - 1]].tobytes() for a, b in zip(first, last, strict=True)]
            rows = np.zeros(len(h), PIECE)
            rows["hash"], rows["doc"], rows["at"], rows["size"] = h, ids[doc], first - cuts[doc], [len(c) for c in content]
            seen: dict[bytes, int] = {}
            same = np.array([seen.setdefault(c, len(seen)) for c in content], np.int64)
            sent, _ = least_of(rows["doc"], rows["at"], by=[same])
            least = np.full((int(same.max(initial=-1)) + 1, 2), -1, np.int64)
            least[same[sent]] = np.stack([rows["doc"][sent], rows["at"][sent]], axis=1)
            later = ~sent & ((rows["doc"] != least[same, 0]) | (rows["at"] != least[same, 1]))
            again = np.zeros(int(later.sum()), PLACE)
            again["doc"], again["at"], again["n"] = rows["doc"][later], rows["at"][later], (last - first + 1)[later]
            packs = [*packed(share_of_hash(h[sent], shares), rows[sent], ANCHORS, [c for c, s in zip(content, sent, strict=True) if s])]
            known = np.concatenate([known, again])
            yield batch([*packs, *packed(share_of_doc(known["doc"], tasks), known, PLACES)])

    return docs.mapInArrow(cut, PACK)


def _resolve(packs: DataFrame, kind: Symbols, resolver: Callable, tasks: int) -> DataFrame:
    """Runs of windows that occur earlier, by document."""

    def resolve(held: list[tuple]) -> np.ndarray:
        packs = [(np.frombuffer(rows, PIECE), body) for _, rows, body in held]
        every = np.concatenate([r for r, _ in packs]) if packs else np.zeros(0, PIECE)
        pieces: list[bytes] = []
        for r, body in packs:
            text, ends = zstandard.decompress(body) if body else b"", np.cumsum(r["size"])
            pieces += [text[b - n : b] for b, n in zip(ends.tolist(), r["size"].tolist(), strict=True)]
        turns = max(1, int(every["size"].sum()) // RESOLVED_AT_ONCE)
        turn = (every["hash"] >> np.uint64(8)) % np.uint64(turns)
        order, found = np.argsort(turn, kind="stable"), [np.zeros(0, PLACE)]
        for some in np.split(order, np.flatnonzero(np.diff(turn[order])) + 1):
            if not len(some):
                continue
            rows, content = every[some], [pieces[i] for i in some]
            _, keep = np.unique(np.stack([rows["doc"], rows["at"]]), axis=1, return_index=True)  # also sorts by place
            rows = rows[keep]
            symbols, cuts = kind.exact([content[i] for i in keep])
            again = resolver(symbols, cuts, kind.window)
            edge = np.diff(np.concatenate([[0], again.astype(np.int8), [0]]))
            begin, end = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
            owner = np.searchsorted(cuts, begin, "right") - 1
            out = np.zeros(len(begin), PLACE)
            out["doc"], out["at"], out["n"] = rows["doc"][owner], rows["at"][owner] + begin - cuts[owner], end - begin
            found.append(out)
        return np.concatenate(found)

    return places_by_share(packs, resolve, tasks)


def earlier_windows(docs: DataFrame, kind: Symbols, resolver: Callable) -> DataFrame:
    """``docs`` (doc_id, text) with ``runs``: places and numbers of the windows that occur earlier, null where none do.

    Earlier is in a document of smaller id, or in the same one further ahead.
    Rows with a null id neither lose windows nor count as earlier; rows of one
    id and equal text are one occurrence. Both joins use one shuffle of the texts.
    """
    tasks = partitions(docs.sparkSession)
    shares = SHARES * tasks
    plain = docs.select("doc_id", "text")
    places = _by_document(_settle_anchors(_find_anchors(plain.filter("doc_id IS NOT NULL"), kind, shares, tasks), tasks), "places")
    pieces = _cut_pieces(plain.join(places, "doc_id", "left"), kind, shares, tasks)
    runs = _by_document(_resolve(pieces, kind, resolver, tasks), "runs")
    return plain.join(runs, "doc_id", "left")


def covered(runs: bytes | None, n: int, window: int) -> np.ndarray:
    """Which of a text's ``n`` symbols stand in a window that occurs earlier."""
    step = np.zeros(n + 1, np.int32)
    if runs:
        rows = np.frombuffer(runs, PLACE)
        begin, end = np.clip(rows["at"], 0, n), np.clip(rows["at"].astype(np.int64) + rows["n"] - 1 + window, 0, n)
        np.add.at(step, begin, 1)
        np.add.at(step, end, -1)
    return np.cumsum(step[:n]) > 0
