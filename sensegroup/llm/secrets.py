"""Secret scanning: fixed patterns, and a character Markov model that adds random-looking strings."""

from __future__ import annotations

import json
import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# Kinds in their order, the pattern of each, the group that is measured and its least length.
PATTERNS = {
    "assign": (r"""(?i)(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 12),
    "access": (r"AKIA[A-Z0-9]+", 0, 18),
    "hex": (r"[0-9a-f]+", 0, 16),
}
#: Cheap tests that hold for every text with a match of the kind.
HINTS = {"assign": r"(?i)(?:password|passwd|secret|token|api_?key)", "access": r"AKIA[A-Z0-9]{14}", "hex": r"[0-9a-f]{16}"}
KINDS = [*PATTERNS, "markov"]
#: What the model judges: long runs of the characters that keys are written in, with a digit and a letter.
CANDIDATE, CANDIDATE_LENGTH = r"[A-Za-z0-9+/_=-]+", 20
CANDIDATE_HINT = r"[A-Za-z0-9+/_=-]{20}"
CODES = 128
#: Weight of single characters' frequencies where a pair is rare.
BACK_OFF = 10.0
SPAN = "struct<start:bigint,kind:int,end:bigint>"
SPANS = f"array<{SPAN}>"
#: Elements that one fold appends to a list before the list is put aside; a list grows by copies, so folds stay short.
FOLD = 256
FAR = 1 << 62


def let(value: Column, body) -> Column:
    """``body`` of a value that is computed once, however often the body names it."""
    return F.transform(F.array(value), body)[0]


def running(items: Column, start: Column, step, emit, element: str) -> Column:
    """The elements that ``emit(state, item)`` (a list of none or some) gives along the items, while ``step`` carries the state on.

    ``items`` must be a bound name (:func:`let`). Folds of :data:`FOLD` items each keep the work in proportion to their number.
    """
    blocks = F.transform(F.sequence(F.lit(0), F.floor((F.size(items) - 1) / FOLD).cast("int")), lambda b: F.slice(items, b * FOLD + 1, F.lit(FOLD)))

    def block(acc: Column, some: Column) -> Column:
        begin = F.struct(acc["state"].alias("state"), F.array().cast(f"array<{element}>").alias("out"))
        one = lambda a, x: F.struct(step(a["state"], x).alias("state"), F.concat(a["out"], emit(a["state"], x)).alias("out"))
        return F.aggregate(some, begin, one, lambda a: F.struct(a["state"].alias("state"), F.array_append(acc["out"], a["out"]).alias("out")))

    begin = F.struct(start.alias("state"), F.array().cast(f"array<array<{element}>>").alias("out"))
    return F.when(F.size(items) > 0, F.aggregate(blocks, begin, block, lambda acc: F.flatten(acc["out"]))).otherwise(F.array().cast(f"array<{element}>"))


def find_spans(text: Column, pattern: str, group: int, accept, kind: int) -> Column:
    """Spans (code points) of the leftmost non-overlapping matches whose group (as a string) is accepted.

    One pass of the pattern sets the matches off by a control character (others of its kind count as another one, of
    the same length); positions are running sums of the lengths between.
    """
    safe = F.when(text.contains("\x01") | text.contains("\x02"), F.translate(text, "\x01\x02", "\x03\x03")).otherwise(text)
    marked = F.regexp_replace(safe, pattern, f"\x01$0\x02${group}\x01" if group else "\x01$0\x01")

    def spans(pieces: Column) -> Column:
        whole = lambda i: F.substring_index(pieces[2 * i + 1], "\x02", 1) if group else pieces[2 * i + 1]
        part = lambda i: F.substring_index(pieces[2 * i + 1], "\x02", -1) if group else pieces[2 * i + 1]
        begin = lambda at, i: at + F.length(pieces[2 * i])
        end = lambda at, i: (begin(at, i) + F.length(whole(i))).cast("bigint")
        span = lambda at, i: F.struct(begin(at, i).cast("bigint").alias("start"), F.lit(kind).alias("kind"), end(at, i).alias("end"))
        emit = lambda at, i: F.when(accept(part(i)), F.array(span(at, i))).otherwise(F.array().cast(SPANS))
        found = let(F.sequence(F.lit(0), F.floor((F.size(pieces) - 3) / 2).cast("int")), lambda turns: running(turns, F.lit(0).cast("bigint"), end, emit, SPAN))
        return F.when(F.size(pieces) > 1, found).otherwise(F.array().cast(SPANS))

    return let(F.split(marked, "\x01", -1), spans)


def base_spans(text: Column) -> Column:
    """All spans of the fixed patterns, by start, then by kind."""
    none = F.array().cast(SPANS)
    found = [
        F.when(text.rlike(HINTS[k]), find_spans(text, pattern, group, lambda part, n=least: F.length(part) >= n, i)).otherwise(none)
        for i, (k, (pattern, group, least)) in enumerate(PATTERNS.items())
    ]
    return F.array_sort(F.concat(*found))


def _pairs(samples: DataFrame) -> DataFrame:
    """How often one character follows another in the samples: random, code, n."""
    codes = samples.filter(F.length("sample") > 1).select("random", F.explode(pair_codes(F.col("sample"))).alias("code"))
    return codes.groupBy("random", "code").agg(F.count("*").alias("n"))


def pair_codes(token: Column) -> Column:
    """A number for every two neighbouring characters."""
    pairs = lambda c: F.zip_with(F.slice(c, 1, F.size(c) - 1), F.slice(c, 2, F.size(c) - 1), lambda a, b: a * CODES + b)
    return let(F.transform(F.split(token, ""), lambda c: F.ascii(c)), pairs)


def labelled_samples(docs: DataFrame, sample_docs: int, n_random: int) -> DataFrame:
    """random, sample: strings drawn at random (label 1), and identifiers made of neighbouring words (label 0).

    Identifiers come from about ``sample_docs`` documents chosen by a hash of the id; base matches are cut out first.
    """
    spark = docs.sparkSession
    digest = F.unhex(F.sha2(F.concat(F.lit("sample:"), F.col("id").cast("string")), 512))
    made = F.when(F.col("id") % 4 == 0, F.lower(F.hex(digest))).when(F.col("id") % 4 == 1, F.upper(F.conv(F.hex(F.substring(digest, 1, 8)), 16, 36)))
    randoms = spark.range(n_random).select(F.lit(1).alias("random"), F.substring(made.otherwise(F.base64(digest)), 1, 40).alias("sample"))
    rate = min(1.0, sample_docs / max(1, docs.count()))
    chosen = docs.filter(F.pmod(F.xxhash64("doc_id"), F.lit(1_000_000)) < int(rate * 1_000_000))
    text = F.col("text")
    for pattern, _, _ in PATTERNS.values():
        text = F.regexp_replace(text, HINTS["hex"] + "+" if pattern == PATTERNS["hex"][0] else pattern, " ")
    words = F.regexp_extract_all(text, F.lit(r"[A-Za-z]{3,}"), F.lit(0))
    joined = F.transform(F.sequence(F.lit(1), F.greatest(F.size("words") - 1, F.lit(1))), lambda i: F.array_join(F.slice(F.col("words"), i, 2), "_"))
    names = chosen.select(words.alias("words")).filter(F.size("words") > 1).select(F.lit(0).alias("random"), F.explode(joined).alias("sample"))
    return randoms.unionByName(names)


def train_markov(samples: DataFrame) -> list[float]:
    """Log-likelihood ratio (random over ordinary) of each pair of characters, by code.

    Counts are smoothed towards the second character's own frequency; the table has 128 x 128 entries whatever the samples.
    """
    counts = {(r.random, r.code): r.n for r in _pairs(samples).filter(F.col("code").between(0, CODES * CODES - 1)).collect()}
    alphabet = [c for c in range(CODES) if chr(c).isalnum() or chr(c) in "+/_=-"]
    logs = []
    for k in (0, 1):
        count = [[counts.get((k, a * CODES + b), 0) for b in alphabet] for a in alphabet]
        total = sum(map(sum, count)) + len(alphabet)
        single = [(sum(row[j] for row in count) + 1) / total for j in range(len(alphabet))]
        logs.append([[math.log((n + BACK_OFF * p) / (sum(row) + BACK_OFF)) for n, p in zip(row, single, strict=True)] for row in count])
    table = [0.0] * (CODES * CODES)
    for i, a in enumerate(alphabet):
        for j, b in enumerate(alphabet):
            table[a * CODES + b] = round(logs[1][i][j] - logs[0][i][j], 6)
    return table


def markov_score(token: Column, model: Column) -> Column:
    return F.aggregate(pair_codes(token), F.lit(0.0), lambda acc, code: acc + F.element_at(model, code + 1))


def markov_spans(text: Column, model: list[float], least_score: float) -> Column:
    """Spans of candidate strings that the model takes for random ones."""
    table = F.from_json(F.lit(json.dumps(model)), "array<double>")
    accept = lambda t: F.when((F.length(t) >= CANDIDATE_LENGTH) & t.rlike("[0-9]") & t.rlike("[A-Za-z]"), markov_score(t, table) >= least_score).otherwise(False)
    return F.when(text.rlike(CANDIDATE_HINT), find_spans(text, CANDIDATE, 0, accept, len(PATTERNS))).otherwise(F.array().cast(SPANS))


def merged(spans: Column, touching: bool) -> Column:
    """Spans in order of their starts, joined where they overlap (or, with ``touching``, adjoin)."""
    last = F.array(F.struct(F.lit(FAR).alias("start"), F.lit(-1).alias("kind"), F.lit(FAR).alias("end")).cast(SPAN))
    apart = lambda at, x: (x["start"] > at["end"]) if touching else (x["start"] >= at["end"])
    joined = lambda at, x: F.struct(at["start"].alias("start"), at["kind"].alias("kind"), F.greatest(at["end"], x["end"]).alias("end"))
    step = lambda at, x: F.when(apart(at, x), F.struct(x["start"].alias("start"), F.lit(-1).alias("kind"), x["end"].alias("end"))).otherwise(joined(at, x))
    emit = lambda at, x: F.when(apart(at, x) & (at["start"] >= 0), F.array(at)).otherwise(F.array().cast(SPANS))
    begin = F.struct(F.lit(-1).cast("bigint").alias("start"), F.lit(-1).alias("kind"), F.lit(-1).cast("bigint").alias("end"))
    return let(F.concat(spans, last), lambda items: running(items, begin, step, emit, SPAN))


def uncovered(spans: Column, base: Column) -> Column:
    """The spans that ``base`` (bound, in order) does not cover wholly: along both lists, each against the last joined base span that begins at or before it."""
    both = F.array_sort(F.concat(merged(base, True), spans))
    step = lambda reach, x: F.when(x["kind"] < 0, x["end"]).otherwise(reach)
    emit = lambda reach, x: F.when((x["kind"] >= 0) & (x["end"] > reach), F.array(x)).otherwise(F.array().cast(SPANS))
    return let(both, lambda items: running(items, F.lit(-1).cast("bigint"), step, emit, SPAN))


def spare(name: str, taken: list[str]) -> str:
    """The name, or a longer one that none of the columns has."""
    while name.lower() in {c.lower() for c in taken}:
        name += "_"
    return name


def _found(text: Column, model: list[float], least_score: float) -> Column:
    """base and all spans as one struct; the base ones are searched once."""
    more = markov_spans(text, model, least_score)
    both = lambda base: F.struct(base.alias("base"), F.array_sort(F.concat(base, uncovered(more, base))).alias("all"))
    return let(base_spans(text), both)


def scan_secrets(docs: DataFrame, sample_docs: int = 2000, n_random: int = 4000, least_score: float = 12.0, model: list[float] | None = None) -> DataFrame:
    """``docs`` with the columns base_spans and all_spans (arrays of start, kind, end in code points).

    Base spans are the leftmost non-overlapping matches of each fixed pattern
    whose measured part is long enough; the model adds candidate strings with a
    log-likelihood ratio of ``least_score`` or more that base spans do not cover
    wholly, so its spans may overlap base spans. Spans stand by start, then
    kind, then end; spans of different kinds may tie in start.
    The model is fitted on about ``sample_docs`` documents and ``n_random``
    drawn strings; every whole text is scanned, in time proportional to its
    length and its matches. Null and empty texts have no spans, repeated rows
    are scanned each, an empty table gives an empty result. Columns of ``docs``
    that are named like the two results are replaced by them.
    """
    model = model or train_markov(labelled_samples(docs.select("doc_id", "text"), sample_docs, n_random))
    others = [c for c in docs.columns if c not in ("base_spans", "all_spans")]
    name = spare("found", docs.columns)
    found = docs.withColumn(name, _found(F.coalesce(F.col("text"), F.lit("")), model, least_score))
    return found.select(*others, F.col(f"{name}.base").alias("base_spans"), F.col(f"{name}.all").alias("all_spans"))


def written(spans: Column) -> Column:
    """kind:start:end of every span, comma-joined."""
    names = F.array(*map(F.lit, KINDS))
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.element_at(names, s["kind"] + 1), s["start"], s["end"])), ",")


def without(text: Column, spans: Column, mark: str) -> Column:
    """The text with ``mark`` in the place of every span; overlapping spans count as one."""
    # four bytes for each code point, so that every piece is cut out directly; a byte order mark of our own keeps one of the text
    piece = lambda wide, a, b: F.decode(F.concat(F.unhex(F.lit("0000FEFF")), F.substring(wide, (4 * a + 1).cast("int"), (4 * (b - a)).cast("int"))), "UTF-32")
    first, last = F.array(F.lit(0).cast("bigint")), F.array(F.length(text).cast("bigint"))

    def pieces(wide: Column) -> Column:
        kept = lambda m: F.zip_with(F.concat(first, m["end"]), F.concat(m["start"], last), lambda a, b: piece(wide, a, b))
        return F.array_join(let(merged(spans, False), kept), mark)

    return let(F.encode(text, "UTF-32"), pieces)


def redact(docs: DataFrame, mark: str = "[SECRET]", sample_docs: int = 2000, n_random: int = 4000, least_score: float = 12.0, model: list[float] | None = None) -> DataFrame:
    """``docs`` with every span found in text replaced by ``mark``; overlapping spans by one; n_chars, if there, follows.

    Null texts stay null; all other columns, whatever their names, pass through.
    """
    model = model or train_markov(labelled_samples(docs.select("doc_id", "text"), sample_docs, n_random))
    name = spare("found", docs.columns)
    spans = _found(F.coalesce(F.col("text"), F.lit("")), model, least_score)["all"]
    hit = F.size(name) > 0
    changed = {"text": F.when(hit, without(F.col("text"), F.col(name), mark)).otherwise(F.col("text"))}
    out = docs.withColumn(name, spans).withColumns(changed)
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.when(hit, F.length("text").cast(docs.schema["n_chars"].dataType)).otherwise(F.col("n_chars")))
    return out.select(*docs.columns)
