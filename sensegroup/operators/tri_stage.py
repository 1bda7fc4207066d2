"""Three nested stages: tag contexts, text contexts of the clusters, expanded concepts of the clusters."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..config import RunConfig
from ..sources.tables import settle
from .hac import hac
from .linking import rank_concepts
from .metrics import contingency

CLUSTER = ("query_id", "cluster_id")


def profile(assignment: DataFrame, vectors: DataFrame) -> DataFrame:
    """query_id, item_id (the cluster), concept_id, weight: sums of the members' vectors, which is the vector of their joined texts."""
    joined = assignment.join(vectors, ["query_id", "item_id"])
    return joined.groupBy("query_id", F.col("cluster_id").alias("item_id"), "concept_id").agg(F.sum("weight").alias("weight"))


def compose(before: DataFrame, after: DataFrame) -> DataFrame:
    """Items of the first partition with the clusters of the second, whose items are the first one's clusters."""
    next_ = after.select("query_id", F.col("item_id").alias("cluster_id"), F.col("cluster_id").alias("to"))
    return before.join(next_, ["query_id", "cluster_id"], "left").select("query_id", "item_id", F.coalesce("to", "cluster_id").alias("cluster_id"))


def clusters_of(assignment: DataFrame) -> DataFrame:
    return assignment.select("query_id", F.col("cluster_id").alias("item_id")).distinct()


def top_concepts(vectors: DataFrame, k: int) -> DataFrame:
    return rank_concepts(vectors, k).drop("rank")


def expand(vectors: DataFrame, neighbours: DataFrame, idf: DataFrame, weight: str = "share", keep_source: bool = False) -> DataFrame:
    """Each concept replaced by the concepts its articles link to.

    ``share`` splits the weight over the neighbours, ``inherit`` gives each the
    whole of it, ``recompute`` takes the links' number times the neighbour's
    idf. A concept without neighbours stays; with ``keep_source`` all do.
    """
    joined = vectors.join(neighbours, "concept_id", "left")
    if weight == "recompute":
        joined = joined.join(idf.select(F.col("concept_id").alias("neighbour"), "idf"), "neighbour", "left")
        value = F.col("n") * F.coalesce("idf", F.lit(0.0))
    else:
        value = F.col("weight") / F.col("out_degree") if weight == "share" else F.col("weight")
    out = F.when(F.col("neighbour").isNull(), F.col("weight")).otherwise(value)
    rows = joined.select("query_id", "item_id", F.coalesce("neighbour", "concept_id").alias("concept_id"), out.alias("weight"))
    if keep_source:
        linked = joined.filter("neighbour IS NOT NULL").select("query_id", "item_id", "concept_id", "weight").distinct()
        rows = rows.unionByName(linked)
    return rows.groupBy("query_id", "item_id", "concept_id").agg(F.sum("weight").alias("weight")).filter("weight > 0")


def tri_stage(items: DataFrame, tag_vectors: DataFrame | None, text_vectors: DataFrame | None, neighbours: DataFrame | None, idf: DataFrame | None, cfg: RunConfig, engine: str = "grouped", begun: DataFrame | None = None) -> DataFrame:
    """query_id, item_id, stage, cluster_id: three partitions, each coarser than the one before.

    All queries advance together; between the stages lie tables in the shared
    folder, as each is read twice. An item with nothing at a stage is not merged there.
    What no stage of ``cfg`` reads may be None. ``begun`` is the first stage's partition, where it is known; it is not made again.
    """
    items = items.select("query_id", "item_id").distinct()
    now = items.withColumn("cluster_id", F.col("item_id")) if begun is None else begun.select("query_id", "item_id", "cluster_id")
    out = None
    for stage in (1, 2, 3):
        if stage in cfg.stages and not (stage == 1 and begun is not None):
            if stage == 1:
                vectors, threshold, linkage = tag_vectors, cfg.tag_sim, cfg.linkage
            else:
                vectors, threshold, linkage = profile(now, text_vectors), cfg.text_sim, "profile"
            if stage == 3:
                vectors, threshold = expand(top_concepts(vectors, cfg.expand_top_k), neighbours, idf, cfg.expand_weight, cfg.keep_source), cfg.expand_sim
            now = settle(compose(now, hac(vectors, clusters_of(now), threshold, linkage, engine=engine)), f"stage-{stage}")
        rows = now.select("query_id", "item_id", F.lit(stage).cast("byte").alias("stage"), "cluster_id")
        out = rows if out is None else out.unionByName(rows)
    return out


def describe_clusters(assignment: DataFrame, vectors: DataFrame, surfaces: DataFrame, k: int = 10) -> DataFrame:
    """query_id, cluster_id, rank, concept_id, title, score: the concepts of most weight in each cluster."""
    ranked = rank_concepts(profile(assignment, vectors), k)
    titles = surfaces.groupBy("concept_id").agg(F.min("surface").alias("title"))
    named = ranked.join(titles, "concept_id", "left")
    return named.select("query_id", F.col("item_id").alias("cluster_id"), "rank", "concept_id", "title", F.col("weight").alias("score"))


def sections(assignment: DataFrame, results: DataFrame, m: int = 5, top_clusters: int = 2) -> DataFrame:
    """query_id, section, cluster_id, size, place, item_id: the largest clusters, of each the first m items by rank."""
    sizes = assignment.groupBy("query_id", "cluster_id").agg(F.count("*").alias("size"))
    largest = sizes.withColumn("section", F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("size"), "cluster_id"))).filter(F.col("section") <= top_clusters)
    ranked = assignment.join(largest, ["query_id", "cluster_id"]).join(results.select("query_id", F.col("page_id").alias("item_id"), "rank"), ["query_id", "item_id"])
    place = F.row_number().over(Window.partitionBy("query_id", "cluster_id").orderBy("rank", "item_id"))
    return ranked.withColumn("place", place).filter(F.col("place") <= m).select("query_id", "section", "cluster_id", "size", "place", "item_id")


def largest_groups(assignment: DataFrame, gold: DataFrame, top: int = 2) -> DataFrame:
    """query_id, section, cluster_id, size, majority, misplaced: the largest clusters, their most frequent label (ties: the first) and the items without it."""
    sizes = assignment.groupBy("query_id", "cluster_id").agg(F.count("*").alias("size"))
    order = Window.partitionBy("query_id").orderBy(F.desc("size"), "cluster_id")
    largest = sizes.withColumn("section", F.row_number().over(order)).filter(F.col("section") <= top)
    cells = contingency(assignment, gold)
    best = cells.groupBy("query_id", "cluster_id").agg(F.min(F.struct((-F.col("n")).alias("n"), "label")).alias("b"), F.sum("n").alias("labelled"))
    known = best.select("query_id", "cluster_id", F.col("b.label").alias("majority"), (F.col("labelled") + F.col("b.n")).alias("misplaced"))
    return largest.join(known, ["query_id", "cluster_id"]).select("query_id", "section", "cluster_id", "size", "majority", "misplaced")
