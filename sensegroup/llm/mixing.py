"""Mixing sources to target weights by weighted sampling without replacement, whole epochs first."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD, materialize

#: Ranges of the sampling key to each doubling of it. Keys are exponential, so whatever the qualities are, a range holds
#: about one part in 16,000 of a source at most, and a key is one of some 250,000 ranges.
RANGES_PER_DOUBLING = 4096
#: Ranges that are first looked at together, so that sums are never put in order over all ranges of a source.
RANGES_IN_PART = 128
#: Sources whose targets are broadcast; with more they are joined by a shuffle.
MOST_SOURCES = 100_000


def word_count(text: Column) -> Column:
    marked = F.regexp_replace(text, WORD, "x")
    return F.coalesce(F.length(marked) - F.length(F.replace(marked, F.lit("x"), F.lit(""))), F.lit(0)).cast("long")


def quality(text: Column) -> Column:
    """Share of letters among the characters that are no white space, 0.05 at least: noise is drawn less."""
    solid = F.length(F.regexp_replace(text, r"[\x20\x09-\x0D]+", ""))
    letters = F.length(F.regexp_replace(text, r"[^\p{L}]+", ""))
    return F.greatest(F.lit(0.05), F.coalesce(letters / F.when(solid > 0, solid), F.lit(0.05)))


def draw(doc_id: Column, seed: int) -> Column:
    """A number in (0, 1) that depends on the id and the seed alone."""
    digits = F.substring(F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(doc_id.cast("string"), F.lit("null")))), 1, 12)
    return (F.conv(digits, 16, 10).cast("double") + 0.5) / float(1 << 48)


def source_targets(sizes: DataFrame, weights: tuple[float, ...], max_epochs: int) -> DataFrame:
    """source, source_size, target: shares by weight, held at ``max_epochs`` times the source's size.

    With sources in order of cap over weight, the level at which all words are
    handed out is the largest of the levels that arise when the first k sources are held.
    """
    by_name = Window.orderBy(F.col("source").isNull(), "source")
    turn = F.pmod(F.row_number().over(by_name) - 1, F.lit(len(weights)))
    weighed = sizes.withColumn("weight", F.element_at(F.array(*map(F.lit, weights)), (turn + 1).cast("int")))
    weighed = weighed.withColumn("cap", (max_epochs * F.col("source_size")).cast("double"))
    rows = Window.orderBy(F.col("cap") / F.col("weight"), F.col("source").isNull(), "source").rowsBetween(Window.unboundedPreceding, -1)
    every = Window.partitionBy()
    left = F.sum("source_size").over(every) - F.coalesce(F.sum("cap").over(rows), F.lit(0.0))
    open_weight = F.sum("weight").over(every) - F.coalesce(F.sum("weight").over(rows), F.lit(0.0))
    levels = weighed.withColumn("level", left / open_weight)
    held = F.least(F.max("level").over(every) * F.col("weight"), F.col("cap"))
    return levels.select("source", "source_size", F.round(held, 6).alias("target"))


def _planned(docs: DataFrame, weights: tuple[float, ...], max_epochs: int, seed: int, carried: list[str]) -> DataFrame:
    """row (a struct of the carried columns), size, source_size, target, epochs, times for every row of ``docs``.

    Key ranges wholly before a source's budget are taken, those wholly behind
    it are not; only the rows of the one range in which it ends are put in
    order, so nothing else is shuffled.
    """
    key = -F.ln(draw(F.col("doc_id"), seed)) / quality(F.col("text"))
    nth = F.floor(F.log2("key") * RANGES_PER_DOUBLING)
    sized = docs.select(F.struct(*carried).alias("row"), F.col("doc_id").alias("id"), "source", word_count(F.col("text")).alias("size"), key.alias("key"), F.xxhash64("text").alias("tie"))
    sized = materialize(sized.withColumn("key_range", nth), "mix-sizes")
    ranges = sized.groupBy("source", "key_range").agg(F.sum("size").alias("range_size"))
    totals = source_targets(ranges.groupBy("source").agg(F.sum("range_size").alias("source_size")), weights, max_epochs)
    epochs = F.coalesce(F.floor(F.col("target") / F.when(F.col("source_size") > 0, F.col("source_size"))), F.lit(0))
    totals = totals.withColumn("epochs", F.least(epochs, F.lit(max_epochs)))
    totals = totals.withColumn("rest", F.col("target") - F.col("epochs") * F.col("source_size"))
    bounds = totals.select(F.col("source").alias("s"), "rest")

    def reaching(sums: DataFrame, unit: str) -> DataFrame:
        """Of every source the first unit (source, unit, n, ahead) that does not end within the budget, and the words before it."""
        before = Window.partitionBy("source").orderBy(unit).rowsBetween(Window.unboundedPreceding, -1)
        upto = sums.withColumn("words_before", F.col("ahead") + F.coalesce(F.sum("n").over(before), F.lit(0)))
        rows = upto.join(bounds, F.col("source").eqNullSafe(F.col("s"))).filter(F.col("words_before") + F.col("n") >= F.col("rest"))
        return rows.groupBy(F.col("source").alias("total_source")).agg(F.min(F.struct(unit, "words_before")).alias("end"))

    part = F.floor(F.col("key_range") / RANGES_IN_PART)
    parts = ranges.groupBy("source", part.alias("part")).agg(F.sum("range_size").alias("n"), F.lit(0).alias("ahead"))
    inside = ranges.join(reaching(parts, "part"), F.col("source").eqNullSafe(F.col("total_source")) & (part == F.col("end.part")))
    ends = reaching(inside.select("source", "key_range", F.col("range_size").alias("n"), F.col("end.words_before").alias("ahead")), "key_range")
    # a source without such a range is taken once more as a whole
    limits = totals.withColumnRenamed("source", "s").join(ends, F.col("s").eqNullSafe(F.col("total_source")), "left").drop("total_source").withColumnRenamed("s", "total_source")
    limits = materialize(limits, "mix-limits")
    limits = F.broadcast(limits) if limits.count() <= MOST_SOURCES else limits
    placed = sized.join(limits, F.col("source").eqNullSafe(F.col("total_source")))
    inside = F.coalesce(F.col("key_range") == F.col("end.key_range"), F.lit(False))
    whole = placed.filter(~inside).withColumn("more", F.coalesce(F.col("key_range") < F.col("end.key_range"), F.lit(True)))
    within = Window.partitionBy("source").orderBy("key", "id", "size", "tie").rowsBetween(Window.unboundedPreceding, 0)
    upto = F.col("end.words_before") + F.sum("size").over(within)
    split = placed.filter(inside).withColumn("more", 2 * upto - F.col("size") < 2 * F.col("rest"))
    every = whole.unionByName(split)
    return every.select("row", "size", "source_size", "target", "epochs", (F.col("epochs") + F.col("more").cast("int")).cast("long").alias("times"))


def plan_mix(docs: DataFrame, weights: tuple[float, ...] = (1.0, 2.0, 3.0), max_epochs: int = 3, seed: int = 17) -> DataFrame:
    """doc_id, source, size, source_size, target, epochs, taken and times for every row of ``docs``.

    Size is the number of words of the whole text (null: 0). Sources stand by
    code point, null last; weights repeat along them. A source's target is
    reached by complete epochs (target over source size, rounded down) and by a
    fraction: documents in the order of their exponential key, -ln(u) over
    quality, until the next one would leave the budget's nearest prefix. So a
    document is taken ``epochs`` or ``epochs + 1`` times and never more than
    ``max_epochs``; u depends on id and seed, so reruns agree.

    Repeated rows count each for itself, ties go by id, then size, then a hash
    of the text. Empty texts are taken with 0 words; an empty table gives an
    empty plan. Other columns are not read.
    """
    planned = _planned(docs, weights, max_epochs, seed, ["doc_id", "source"])
    return planned.select("row.doc_id", "row.source", "size", "source_size", "target", "epochs", (F.col("times") * F.col("size")).alias("taken"), "times")


def mix(docs: DataFrame, weights: tuple[float, ...] = (1.0, 2.0, 3.0), max_epochs: int = 3, seed: int = 17) -> DataFrame:
    """The rows of ``docs``, all columns whatever their names, each as many times as the plan (:func:`plan_mix`) takes it."""
    planned = _planned(docs, weights, max_epochs, seed, docs.columns).filter("times > 0")
    return planned.select("row", F.explode(F.sequence(F.lit(1).cast("long"), "times"))).select("row.*")


ORACLE = r"""
WITH sized AS (
  SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^ 	-
]+')) AS BIGINT) AS size,
    -ln((CAST('0x' || substr(md5('17:' || coalesce(CAST(doc_id AS VARCHAR), 'null')), 1, 12) AS BIGINT) + 0.5::DOUBLE) / 281474976710656.0::DOUBLE)
      / greatest(0.05::DOUBLE, coalesce(length(regexp_replace(text, '[^\p{L}]+', '', 'g'))::DOUBLE
        / nullif(length(regexp_replace(text, '[ 	-
]+', '', 'g')), 0), 0.05::DOUBLE)) AS key
  FROM documents),
sources AS (
  SELECT source, CAST(sum(size) AS BIGINT) AS source_size, (3 * sum(size))::DOUBLE AS cap,
    [1.0::DOUBLE, 2.0::DOUBLE, 3.0::DOUBLE][((row_number() OVER (ORDER BY source IS NULL, source) - 1) % 3 + 1)::INT] AS weight
  FROM sized GROUP BY source),
levels AS (
  SELECT *, (sum(source_size) OVER () - coalesce(sum(cap) OVER before, 0))
      / (sum(weight) OVER () - coalesce(sum(weight) OVER before, 0)) AS level
  FROM sources WINDOW before AS (ORDER BY cap / weight, source IS NULL, source ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
targets AS (SELECT source, source_size, round(least((max(level) OVER ()) * weight, cap), 6) AS target FROM levels),
budgets AS (
  SELECT *, least(coalesce(floor(target / nullif(source_size, 0)), 0), 3) AS epochs FROM targets),
placed AS (
  SELECT s.doc_id, s.size, b.source_size, b.target, b.epochs,
    sum(s.size) OVER (PARTITION BY s.source ORDER BY s.key, s.doc_id, s.size ROWS UNBOUNDED PRECEDING) AS upto
  FROM sized s JOIN budgets b ON s.source IS NOT DISTINCT FROM b.source)
SELECT doc_id, size, source_size, target,
  CAST(size * (epochs + CASE WHEN 2 * upto - size < 2 * (target - epochs * source_size) THEN 1 ELSE 0 END) AS BIGINT) AS taken
FROM placed
"""
