"""Iterative link completion: as many unlinked mentions as possible get a link, using the links there are."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..sources.tables import settle
from .knowledge import word_counts

THETA, MAX_ROUNDS = 0.2, 5
#: Links for each block of concepts that one task counts.
BLOCK_LINKS = 4096
#: Mentions and links for each block of surfaces.
BLOCK_ROWS = 200_000


def mentions(articles: DataFrame, kb: DataFrame, words: DataFrame | None = None) -> DataFrame:
    """article_id, surface, n: how often an article holds a title; ``words`` are the articles' counted words, where they are known."""
    counts = words if words is not None else word_counts(articles)
    return counts.join(kb.select("surface").distinct(), "surface", "left_semi").select("article_id", "surface", "n")


def near_counts(candidates: DataFrame, links: DataFrame) -> DataFrame:
    """article_id, concept_id, near: of the article's linked concepts, how many some article links together with the candidate.

    Concepts are dealt out in blocks, as many as the links need; an article goes once to each
    block that holds a candidate or a link of it, with all its linked concepts.
    """
    blocks = max(links.sparkSession.sparkContext.defaultParallelism, 1 + links.count() // BLOCK_LINKS)
    linked = links.select("article_id", "concept_id").distinct()
    asked = candidates.select("article_id", "concept_id").distinct().withColumn("asked", F.lit(True)).unionByName(linked.withColumn("asked", F.lit(False)))
    asked = asked.withColumn("block", F.pmod(F.xxhash64("concept_id"), F.lit(blocks))).groupBy("block", "article_id").agg(F.collect_list(F.when(F.col("asked"), F.col("concept_id"))).alias("wanted"), F.collect_list(F.when(~F.col("asked"), F.col("concept_id"))).alias("held"))
    rows = asked.join(linked.groupBy("article_id").agg(F.collect_list("concept_id").alias("linked")), "article_id")

    def count(table: pa.Table) -> pa.Table:
        article = table.column("article_id").to_numpy()
        lists = {c: table.column(c).combine_chunks() for c in ("wanted", "held", "linked")}
        flat = {c: v.flatten().to_numpy(zero_copy_only=False).astype(np.int64) for c, v in lists.items()}
        sizes = {c: v.value_lengths().to_numpy(zero_copy_only=False).astype(np.int64) for c, v in lists.items()}
        at = np.concatenate([[0], np.cumsum(sizes["linked"])])
        names, other = np.unique(flat["linked"], return_inverse=True)
        row = {c: np.repeat(np.arange(len(article)), sizes[c]) for c in ("wanted", "held")}
        order = {c: np.argsort(flat[c], kind="stable") for c in row}
        known, place = {c: flat[c][order[c]] for c in row}, {c: row[c][order[c]] for c in row}
        out = [(np.zeros(0, np.int64),) * 3]
        for concept in np.unique(known["wanted"]):
            begin, end = (np.searchsorted(known["held"], concept, side) for side in ("left", "right"))
            if begin == end:  # linked by no article
                continue
            together = np.zeros(len(names), bool)
            for r in place["held"][begin:end]:
                together[other[at[r] : at[r + 1]]] = True
            together[np.searchsorted(names, concept)] = False
            mine = place["wanted"][slice(*(np.searchsorted(known["wanted"], concept, side) for side in ("left", "right")))]
            near = np.array([np.count_nonzero(together[other[at[r] : at[r + 1]]]) for r in mine], np.int64)
            out.append((article[mine[near > 0]], np.full((near > 0).sum(), concept), near[near > 0]))
        return pa.table([np.concatenate(c) for c in zip(*out, strict=True)], ["article_id", "concept_id", "near"])

    return rows.groupBy("block").applyInArrow(count, "article_id long, concept_id long, near long")


def scored(unlinked: DataFrame, links: DataFrame, kb: DataFrame) -> DataFrame:
    """article_id, surface, concept_id, n, score, share of every sense an unlinked mention could have.

    The score is the smoothed prior of the sense, times one more than the number
    of the article's concepts that some article links together with the sense;
    the share is the score over the sum of the mention's scores.
    """
    senses = kb.select("surface", "concept_id").distinct()
    used = links.groupBy("surface", "concept_id").agg(F.sum("n").alias("times"))
    priors = senses.join(used, ["surface", "concept_id"], "left").fillna(0, ["times"])
    per = Window.partitionBy("surface")
    priors = priors.withColumn("prior", (F.col("times") + 1) / (F.sum("times").over(per) + F.count("*").over(per))).drop("times")
    candidates = unlinked.join(priors, "surface")
    joined = candidates.join(near_counts(candidates, links), ["article_id", "concept_id"], "left").fillna(0, ["near"])
    joined = joined.withColumn("score", F.col("prior") * (1 + F.col("near")))
    return joined.withColumn("share", F.round(F.col("score") / F.sum("score").over(Window.partitionBy("article_id", "surface")), 9))


def distinct(keys: np.ndarray, n: int) -> np.ndarray:
    """The keys (0 to n - 1) in order, each once: by marks where they are many, else by sorting."""
    if n > 1 << 28 or n > 32 * len(keys):
        return np.unique(keys)
    marks = np.zeros(n, bool)
    marks[keys] = True
    return np.flatnonzero(marks)


def best_senses(unlinked: DataFrame, links: DataFrame, kb: DataFrame, theta: float) -> DataFrame:
    """article_id, surface, n, concept_id: the best sense of each unlinked mention, by :func:`scored`, whose share is ``theta`` or more.

    No table of mentions times senses is made. Surfaces are dealt out in blocks, and an article goes once to each block with a
    mention or a link of it. There a share's denominator is one sum over the article's links, as all senses of a surface
    add their priors to the concepts they are linked with; and only senses are scored that reach ``theta`` if near everything:
    as scores are whole multiples of the priors, these are at most (1 + links) / theta, however many senses there are.
    """
    senses = kb.select("surface", "concept_id").distinct().join(unlinked.select("surface").distinct(), "surface", "left_semi")
    used = links.groupBy("surface", "concept_id").agg(F.sum("n").alias("times"))
    blocks = max(links.sparkSession.sparkContext.defaultParallelism, 1 + (unlinked.count() + links.count()) // BLOCK_ROWS)
    block = F.pmod(F.xxhash64("surface"), F.lit(blocks)).alias("block")
    weights = senses.join(used, ["surface", "concept_id"], "left").select(block, "surface", "concept_id", (F.coalesce("times", F.lit(0)) + 1).alias("times"))
    asked = unlinked.select(block, "article_id", F.struct("surface", "n").alias("wanted"), F.lit(None).cast("long").alias("held"))
    # a link that comes twice does no harm: what is linked together is told apart in the task, and an article's list is a set
    holds = links.select("article_id", "concept_id").join(senses, "concept_id").select(block, "article_id", F.lit(None).cast("struct<surface:string,n:long>").alias("wanted"), F.col("concept_id").alias("held"))
    rows = asked.unionByName(holds).groupBy("block", "article_id").agg(F.collect_list("wanted").alias("wanted"), F.collect_list("held").alias("held"))
    rows = rows.join(links.groupBy("article_id").agg(F.collect_set("concept_id").alias("linked")), "article_id", "left")

    def choose(table: pa.Table, weights: pa.Table) -> pa.Table:
        article = table.column("article_id").to_numpy()
        lists = {c: table.column(c).combine_chunks() for c in ("wanted", "held", "linked")}
        sizes = {c: v.value_lengths().fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64) for c, v in lists.items()}
        owner = {c: np.repeat(np.arange(len(article)), sizes[c]) for c in ("wanted", "held")}
        names, other = np.unique(lists["linked"].flatten().to_numpy(zero_copy_only=False).astype(np.int64), return_inverse=True)
        begin = np.concatenate([[0], np.cumsum(sizes["linked"])])[:-1]

        def spread(at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
            """Place in ``at`` and linked concept (by number) of every link of the articles ``at``."""
            n = sizes["linked"][at]
            first = np.repeat(begin[at] - np.concatenate([[0], np.cumsum(n)])[:-1], n)
            return np.repeat(np.arange(len(at)), n), other[first + np.arange(n.sum())]

        wanted = lists["wanted"].flatten()
        surfaces = weights.column("surface").combine_chunks().dictionary_encode()
        sense_of, concept, times = surfaces.indices.to_numpy(), weights.column("concept_id").to_numpy(), weights.column("times").to_numpy()
        mention_of = pc.index_in(wanted.field("surface"), surfaces.dictionary).fill_null(-1).to_numpy(zero_copy_only=False)
        count = wanted.field("n").to_numpy(zero_copy_only=False)
        held = lists["held"].flatten().to_numpy(zero_copy_only=False).astype(np.int64)
        by_held = np.argsort(held, kind="stable")
        by_sense, by_mention = np.lexsort((concept, sense_of)), np.argsort(mention_of, kind="stable")
        ids = np.arange(len(surfaces.dictionary))
        sense_at, mention_at = (np.searchsorted(v[o], np.append(ids, len(ids))) for v, o in ((sense_of, by_sense), (mention_of, by_mention)))
        out = [(np.zeros(0, np.int64),) * 4]
        for s in ids:
            mine = by_mention[mention_at[s] : mention_at[s + 1]]
            if not len(mine):
                continue
            some = by_sense[sense_at[s] : sense_at[s + 1]]  # by concept
            own, weight = concept[some], times[some]
            # a sense near everything has the largest share if nothing else is near: mentions that miss theta even so are left out
            most, top = sizes["linked"][owner["wanted"][mine]], weight.max(initial=0)
            mine = mine[top * (1 + most) >= (theta - 1e-8) * (weight.sum() + top * most)]
            if not len(mine):
                continue
            low, high = (np.searchsorted(held[by_held], own, side) for side in ("left", "right"))
            n = high - low
            holder = np.repeat(low - np.concatenate([[0], np.cumsum(n)])[:-1], n) + np.arange(n.sum())
            place, near = spread(owner["held"][by_held[holder]])
            sense = np.repeat(np.arange(len(own)), n)[place]
            apart = names[near] != own[sense]
            sense, near = np.divmod(distinct(sense[apart] * len(names) + near[apart], len(own) * len(names)), max(1, len(names)))  # which sense some article links together with which concept
            added = np.bincount(near, weight[sense], len(names)).astype(np.int64)
            rows, beside = spread(owner["wanted"][mine])
            shared = added[beside] > 0
            rows, beside = rows[shared], beside[shared]
            total = weight.sum() + np.bincount(rows, added[beside], len(mine)).astype(np.int64)
            number = np.cumsum(added > 0) - 1  # of the concepts that any sense is linked with
            near, beside = number[near], number[beside]
            most = np.minimum(np.bincount(sense, minlength=len(own)), np.bincount(rows, minlength=len(mine)).max())
            best, chosen = np.zeros(len(mine), np.int64), np.zeros(len(mine), np.int64)
            first = np.searchsorted(sense, np.arange(len(own) + 1))
            for k in np.flatnonzero(weight * (1 + most) >= (theta - 1e-8) * weight.sum()):
                together = np.zeros(number[-1] + 1 if len(number) else 0, bool)
                together[near[first[k] : first[k + 1]]] = True
                score = weight[k] * (1 + np.bincount(rows[together[beside]], minlength=len(mine)))
                better = score > best  # ties stay with the smaller concept
                best[better], chosen[better] = score[better], own[k]
            good = np.floor(best / total * 1e9 + 0.5) / 1e9 >= theta
            out.append((article[owner["wanted"][mine]][good], np.full(good.sum(), s), count[mine][good], chosen[good]))
        articles, surface, n, concepts = (np.concatenate(c) for c in zip(*out, strict=True))
        return pa.table([articles, surfaces.dictionary.take(pa.array(surface)), n, concepts], ["article_id", "surface", "n", "concept_id"])

    return rows.groupBy("block").cogroup(weights.groupBy("block")).applyInArrow(choose, "article_id long, surface string, n long, concept_id long")


def without(found: DataFrame, links: DataFrame) -> DataFrame:
    """The mentions that have none of the links."""
    return found.join(links.select("article_id", "surface").distinct(), ["article_id", "surface"], "left_anti")


def one_round(found: DataFrame, links: DataFrame, kb: DataFrame, theta: float, number: int) -> DataFrame:
    """The links that one round adds: each unlinked mention's best sense, if its share is ``theta`` or more."""
    return _numbered(best_senses(without(found, links), links, kb, theta), number)


def _numbered(good: DataFrame, number: int) -> DataFrame:
    return good.select("article_id", "surface", "concept_id", "n", F.lit(number).alias("round"))


def complete_links(articles: DataFrame, kb: DataFrame, links: DataFrame, theta: float = THETA, max_rounds: int = MAX_ROUNDS, words: DataFrame | None = None) -> DataFrame:
    """Rounds until no mention gets a new link. Links are only added; each round is written to the shared folder, as are the mentions
    still without one, of which a round asks several times; the driver sees one flag."""
    links = settle(links, "links-0")
    left = settle(without(mentions(articles, kb, words), links), "unlinked")
    for number in range(1, max_rounds + 1):
        new = settle(_numbered(best_senses(left, links, kb, theta), number), f"links-{number}")
        if new.isEmpty():
            break
        links = links.unionByName(new)
        if number < max_rounds:
            left = settle(without(left, new), "unlinked")
    return links
