"""From texts to weighted concepts: mentions, senses, frequencies, weights, ranking."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.text import clip_window, ngrams, tokens
from .knowledge import concept_df, concept_idf, link_prior

KEYS = ("query_id", "item_id")
#: Cells of the tables that a task counts in at once.
CELLS = 1 << 22


def detect_mentions(items: DataFrame, kb: DataFrame, max_words: int = 1, window: int | None = None, keys: tuple[str, ...] = KEYS) -> DataFrame:
    """keys, pos, len, surface: the longest titles in the text, from the left, without overlap.

    For single-word titles that is one join of tokens with titles; for longer
    ones all n-grams are joined and a match goes if a longer or earlier one covers its start.
    """
    words = tokens(F.col("text"))
    words = clip_window(words, window) if window else words
    titles = kb.select("surface").distinct()
    grams = None
    for n in range(1, max_words + 1):
        some = items.select(*keys, F.posexplode(ngrams(words, n) if n > 1 else words).alias("pos", "surface")).withColumn("len", F.lit(n))
        grams = some if grams is None else grams.unionByName(some)
    found = grams.join(titles, "surface").select(*keys, "pos", "len", "surface")
    if max_words == 1:
        return found
    longest = found.groupBy(*keys, "pos").agg(F.max(F.struct("len", "surface")).alias("m")).select(*keys, "pos", "m.len", "m.surface")
    # greedy from the left within each item: carry the end of the last match along the positions
    rows = F.array_sort(F.collect_list(F.struct("pos", "len", "surface")))
    step = lambda acc, x: F.when(x["pos"] >= acc["end"], F.struct((x["pos"] + x["len"]).alias("end"), F.array_append(acc["kept"], x).alias("kept"))).otherwise(acc)
    begin = F.struct(F.lit(0).alias("end"), F.array().cast("array<struct<pos:int,len:int,surface:string>>").alias("kept"))
    grouped = longest.groupBy(*keys).agg(F.aggregate(rows, begin, step, lambda acc: acc["kept"]).alias("kept"))
    return grouped.select(*keys, F.explode("kept").alias("m")).select(*keys, "m.*")


def link_mentions(mentions: DataFrame, kb: DataFrame, links: DataFrame, method: str = "prior", alpha: float = 1.0, beta: float = 1.0, keys: tuple[str, ...] = KEYS) -> DataFrame:
    """One concept for each mention: the sense of largest prior, the first sense, or the one that suits the context.

    ``context`` multiplies the prior by one more than the sense's relatedness to
    the item's unambiguous mentions, both to a power. Ties go to the smaller concept.
    """
    senses = kb.select("surface", "concept_id").distinct()
    if method == "first":
        return mentions.join(senses.groupBy("surface").agg(F.min("concept_id").alias("concept_id")), "surface")
    priors = senses.join(link_prior(links), ["surface", "concept_id"], "left").fillna(0.0, ["prior"])
    if method == "prior":
        best = priors.groupBy("surface").agg(F.max_by("concept_id", F.struct("prior", -F.col("concept_id"))).alias("concept_id"))
        return mentions.join(best, "surface")
    if beta < 0:
        raise ValueError("a context cannot count against a sense: beta is negative")
    single = priors.groupBy("surface").agg(F.count("*").alias("senses"), F.min("concept_id").alias("concept_id")).filter("senses = 1").drop("senses")
    # a mention with one sense needs no choice, so only the senses of the others are compared with the anchors
    best = _suited(mentions, priors, single, links, alpha, beta, keys)
    return mentions.join(single, "surface").unionByName(mentions.join(best, [*keys, "surface"]))


def _suited(mentions: DataFrame, priors: DataFrame, single: DataFrame, links: DataFrame, alpha: float, beta: float, keys: tuple[str, ...]) -> DataFrame:
    """keys, surface, concept_id: for each surface of several senses that an item mentions, the sense that suits the item's anchors.

    No table of pairs of concepts is made. Surfaces are dealt out in blocks; an item goes once to each block that holds a surface of
    it, with its anchors, and so does an article that links to a sense there. A task takes one surface after the other: it counts the
    articles that link to a sense and an anchor, and adds the relatedness up for the items that ask.
    """
    blocks = max(links.sparkSession.sparkContext.defaultParallelism, int(links.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    block = F.pmod(F.xxhash64("surface"), F.lit(blocks)).alias("block")
    surfaces = mentions.select(*keys, "surface").distinct()
    anchors = surfaces.join(single, "surface").select(*keys, F.col("concept_id").alias("anchor")).distinct()
    asked = surfaces.join(single, "surface", "left_anti")
    senses = priors.join(asked.select("surface").distinct(), "surface", "left_semi")
    linked = links.select("article_id", "concept_id").distinct()
    df = linked.groupBy("concept_id").agg(F.count("*").alias("df"))
    lists = anchors.join(df, anchors["anchor"] == df["concept_id"]).groupBy(*keys).agg(F.collect_list("anchor").alias("anchors"), F.collect_list("df").alias("df"))
    wanted = asked.groupBy(block, *keys).agg(F.collect_list("surface").alias("wanted")).join(lists, [*keys], "left").select("block", *keys, "wanted", "anchors", "df")
    beside = linked.join(anchors.select(F.col("anchor").alias("concept_id")).distinct(), "concept_id", "left_semi").groupBy("article_id").agg(F.collect_list("concept_id").alias("anchors"))
    held = linked.join(senses.select(block, "concept_id").distinct(), "concept_id").groupBy("block", "article_id").agg(F.collect_list("concept_id").alias("held")).join(beside, "article_id")
    none, no_list = F.lit(None), F.lit(None).cast("array<long>")
    given = senses.join(df, "concept_id", "left").select(block, "surface", "concept_id", F.col("prior").cast("double").alias("prior"), F.coalesce("df", F.lit(0)).cast("long").alias("df"), no_list.alias("held"), no_list.alias("anchors"))
    given = given.unionByName(held.select("block", none.cast("string").alias("surface"), none.cast("long").alias("concept_id"), none.cast("double").alias("prior"), none.cast("long").alias("df"), "held", "anchors"))

    def choose(items: pa.Table, base: pa.Table) -> pa.Table:
        sense = base.filter(pc.is_valid(base.column("surface")))
        articles = base.filter(pc.is_valid(base.column("held")))
        names = pc.unique(items.column("wanted").combine_chunks().flatten())
        number = lambda column: pc.fill_null(pc.index_in(column, names), -1).to_numpy(zero_copy_only=False)
        of, concept = number(sense.column("surface").combine_chunks()), sense.column("concept_id").to_numpy()
        order = np.lexsort((concept, of))
        of, concept = of[order], concept[order]
        prior, df = (sense.column(c).to_numpy()[order] for c in ("prior", "df"))
        owner, mention = _flat(items.column("wanted"))[0], number(items.column("wanted").combine_chunks().flatten())
        by_mention = np.argsort(mention, kind="stable")
        near, value = _flat(items.column("anchors"))
        axes, first = np.unique(value, return_index=True)
        times = _flat(items.column("df"))[1][first]
        anchor, start = np.searchsorted(axes, value), np.searchsorted(near, np.arange(len(items) + 1))
        row, holds = _flat(articles.column("held"))
        by_held = np.argsort(holds, kind="stable")
        row, holds = row[by_held], holds[by_held]
        beside, value = _flat(articles.column("anchors"))
        known = np.isin(value, axes)
        beside, value = beside[known], np.searchsorted(axes, value[known])
        begin = np.searchsorted(beside, np.arange(len(articles) + 1))
        ids = np.arange(len(names) + 1)
        sense_at, mention_at = np.searchsorted(of, ids), np.searchsorted(mention[by_mention], ids)
        out = [(np.zeros(0, np.int64),) * 3]
        for s in range(len(names)):
            mine, some = by_mention[mention_at[s] : mention_at[s + 1]], slice(sense_at[s], sense_at[s + 1])
            own, n = concept[some], sense_at[s + 1] - sense_at[s]
            if not n:
                continue
            low, high = (np.searchsorted(holds, own, side) for side in ("left", "right"))
            which, at = _runs(low, high)
            pair, at = _runs(begin[row[at]], begin[row[at] + 1])
            which, other = which[pair], value[at]
            apart = axes[other] != own[which] if len(axes) else np.zeros(0, bool)
            key, both = _counted(other[apart] * n + which[apart], len(axes) * n)  # by anchor, then by sense
            other, which = np.divmod(key, n)
            rel = both / (times[other] + df[some][which] - both)
            share = np.searchsorted(other, np.arange(len(axes) + 1))
            step = max(1, CELLS // n)
            for part in (mine[i : i + step] for i in range(0, len(mine), step)):
                pair, at = _runs(start[owner[part]], start[owner[part] + 1])
                again, at = _runs(share[anchor[at]], share[anchor[at] + 1])
                sums = np.bincount(pair[again] * n + which[at], rel[at], len(part) * n).reshape(len(part), n)
                worth = np.round((prior[some] + 1e-6) ** alpha * (1 + sums) ** beta, 12)
                out.append((owner[part], np.full(len(part), s), own[worth.argmax(axis=1)]))  # ties stay with the smaller concept
        rows, surface, chosen = (np.concatenate(c) for c in zip(*out, strict=True))
        taken = items.select(list(keys)).take(pa.array(rows))
        return pa.table([*taken.columns, names.take(pa.array(surface)), pa.array(chosen)], [*keys, "surface", "concept_id"])

    kinds = ", ".join(f"{c} {kind}" for c, kind in mentions.select(*keys, "surface").dtypes)
    return wanted.groupBy("block").cogroup(given.groupBy("block")).applyInArrow(choose, f"{kinds}, concept_id long")


def _flat(lists: pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """Row and value of every member of the lists; a null list has none."""
    lists = lists.combine_chunks()
    sizes = pc.fill_null(pc.list_value_length(lists), 0).to_numpy(zero_copy_only=False)
    values = lists.flatten()
    return np.repeat(np.arange(len(lists)), sizes), values.to_numpy(zero_copy_only=False) if not pa.types.is_string(values.type) else values


def _runs(low: np.ndarray, high: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Number of the run and place of everything in the runs from ``low`` to ``high``."""
    n = high - low
    return np.repeat(np.arange(len(n)), n), np.repeat(low - np.concatenate([[0], np.cumsum(n)])[:-1], n) + np.arange(n.sum())


def _counted(keys: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """The keys (0 to n - 1) in order, each once, and how often they occur."""
    if n > CELLS or n > 32 * len(keys):
        return np.unique(keys, return_counts=True)
    counts = np.bincount(keys, minlength=n)
    found = np.flatnonzero(counts)
    return found, counts[found]


def bag_of_concepts(mentions: DataFrame, kb: DataFrame, spread: str = "surface") -> DataFrame:
    """Mentions without a choice of sense: one axis for the surface (named by its smallest concept), or all senses alike."""
    senses = kb.select("surface", "concept_id").distinct()
    if spread == "surface":
        return mentions.join(senses.groupBy("surface").agg(F.min("concept_id").alias("concept_id")), "surface").withColumn("part", F.lit(1.0))
    counted = senses.withColumn("part", 1.0 / F.count("*").over(Window.partitionBy("surface")))
    return mentions.join(counted, "surface")


def concept_frequency(linked: DataFrame, mode: str = "raw", keys: tuple[str, ...] = KEYS) -> DataFrame:
    """keys, concept_id, cf: raw counts, shares of the item's, or 1 + ln(count)."""
    part = F.sum("part") if "part" in linked.columns else F.count("*").cast("double")
    counts = linked.groupBy(*keys, "concept_id").agg(part.alias("cf"))
    if mode == "relative":
        return counts.withColumn("cf", F.col("cf") / F.sum("cf").over(Window.partitionBy(*keys)))
    return counts.withColumn("cf", 1 + F.log("cf")) if mode == "log" else counts


def frequency_of_all_senses(mentions: DataFrame, kb: DataFrame, keys: tuple[str, ...] = KEYS) -> DataFrame:
    """keys, concept_id, cf: the frequencies of :func:`bag_of_concepts` with ``spread='all'``. Mentions are counted before they meet the senses,
    so the rows of the result, of which there are as many as items times senses, are not dealt out again; only concepts of several surfaces are added up."""
    senses = kb.select("surface", "concept_id").distinct().withColumn("part", 1.0 / F.count("*").over(Window.partitionBy("surface")))
    senses = senses.withColumn("shared", F.count("*").over(Window.partitionBy("concept_id")) > 1)
    counts = mentions.groupBy(*keys, "surface").agg(F.count("*").alias("n"))
    added = F.aggregate(F.sequence(F.lit(1).cast("long"), F.col("n")), F.lit(0.0), lambda acc, _: acc + F.col("part"))  # as a sum adds them: a product may be rounded otherwise
    lists = senses.filter("NOT shared").groupBy("surface", "part").agg(F.collect_list("concept_id").alias("concepts"))
    own = counts.join(lists, "surface").select(*keys, "concepts", added.alias("cf")).select(*keys, F.explode("concepts").alias("concept_id"), "cf")
    several = counts.join(senses.filter("shared"), "surface").groupBy(*keys, "concept_id").agg(F.sum(added).alias("cf"))
    return own.unionByName(several)


def cf_idf(cf: DataFrame, idf: DataFrame, keys: tuple[str, ...] = KEYS) -> DataFrame:
    """keys, concept_id, cf, weight; rows of weight 0 are not stored."""
    weight = F.col("cf") * F.col("idf")
    return cf.join(idf.select("concept_id", "idf"), "concept_id").select(*keys, "concept_id", "cf", weight.alias("weight")).filter("weight > 0")


def idf_of(links: DataFrame, n_articles: int) -> DataFrame:
    return concept_idf(concept_df(links), n_articles)


def conceptualize(items: DataFrame, kb: DataFrame, links: DataFrame, n_articles: int, method: str = "prior", window: int | None = None, keys: tuple[str, ...] = KEYS) -> DataFrame:
    """keys, concept_id, cf, weight of every item (keys, text)."""
    linked = link_mentions(detect_mentions(items, kb, window=window, keys=keys), kb, links, method, keys=keys)
    return cf_idf(concept_frequency(linked, keys=keys), idf_of(links, n_articles), keys)


def rank_concepts(vectors: DataFrame, k: int = 10, by: str = "weight", keys: tuple[str, ...] = KEYS) -> DataFrame:
    """The k concepts of most weight of every item, rank from 1, ties to the smaller concept."""
    order = Window.partitionBy(*keys).orderBy(F.desc(F.round(by, 12)), "concept_id")
    return vectors.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k)
