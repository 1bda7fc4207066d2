"""Accuracy of a partition against gold labels: purity, inverse purity, F1, information, NMI, and tables of them."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

GROUP = ("query_id",)


def contingency(assignment: DataFrame, gold: DataFrame | None, group: tuple[str, ...] = GROUP) -> DataFrame:
    """group, cluster_id, label, n: items with a label, by cluster and label. One shuffle; all measures are made of it. Without ``gold`` the assignment has the labels."""
    joined = assignment.filter("label IS NOT NULL") if gold is None else assignment.join(gold.filter("label IS NOT NULL"), "item_id")
    return joined.groupBy(*group, "cluster_id", "label").agg(F.count("*").alias("n"))


def _best(cells: DataFrame, side: str, name: str, group) -> DataFrame:
    top = cells.groupBy(*group, side).agg(F.max("n").alias("most"), F.sum("n").alias("all"))
    return top.groupBy(*group).agg((F.sum("most") / F.sum("all")).alias(name))


def purity(cells: DataFrame, group=GROUP) -> DataFrame:
    return _best(cells, "cluster_id", "purity", group)


def inverse_purity(cells: DataFrame, group=GROUP) -> DataFrame:
    return _best(cells, "label", "inv_purity", group)


def f1(cells: DataFrame, group=GROUP) -> DataFrame:
    """The harmonic mean of purity and inverse purity."""
    both = purity(cells, group).join(inverse_purity(cells, group), [*group])
    return both.withColumn("f1", 2 * F.col("purity") * F.col("inv_purity") / (F.col("purity") + F.col("inv_purity")))


def mutual_information(cells: DataFrame, group=GROUP) -> DataFrame:
    over = lambda *c: F.sum("n").over(Window.partitionBy(*group, *c))
    margins = cells.withColumns({"total": over(), "of_c": over("cluster_id"), "of_l": over("label")})
    part = F.col("n") / F.col("total") * F.log(F.col("total") * F.col("n") / (F.col("of_c") * F.col("of_l")))
    return margins.groupBy(*group).agg((F.sum(part) + 0.0).alias("mi"))


def _entropy(cells: DataFrame, side: str, name: str, group) -> DataFrame:
    sizes = cells.groupBy(*group, side).agg(F.sum("n").alias("n"))
    share = F.col("n") / F.sum("n").over(Window.partitionBy(*group))
    return sizes.withColumn("p", share).groupBy(*group).agg(F.abs(F.sum(F.col("p") * F.log("p"))).alias(name))


def entropies(cells: DataFrame, group=GROUP) -> DataFrame:
    return _entropy(cells, "cluster_id", "h_c", group).join(_entropy(cells, "label", "h_l", group), [*group])


def nmi(cells: DataFrame, group=GROUP) -> DataFrame:
    """Information over the mean entropy; 1 where both entropies are 0."""
    both = mutual_information(cells, group).join(entropies(cells, group), [*group])
    mean = (F.col("h_c") + F.col("h_l")) / 2
    return both.withColumn("nmi", F.when(mean > 0, F.col("mi") / F.when(mean > 0, mean)).otherwise(1.0))


def scores(assignment: DataFrame, gold: DataFrame | None, group: tuple[str, ...] = GROUP) -> DataFrame:
    """group, purity, inv_purity, f1, mi, h_c, h_l, nmi."""
    cells = contingency(assignment, gold, group)
    return f1(cells, group).join(nmi(cells, group), [*group])


def score_table(assignment: DataFrame, gold: DataFrame) -> DataFrame:
    """One row a query with f1 and nmi of every method beside each other, and the unweighted means (query null) below.

    ``assignment`` has method, query_id, item_id, cluster_id.
    """
    rows = scores(assignment, gold, ("method", "query_id"))
    means = rows.groupBy("method").agg(F.avg("f1").alias("f1"), F.avg("nmi").alias("nmi")).withColumn("query_id", F.lit(None).cast("long"))
    return rows.select("method", "query_id", "f1", "nmi").unionByName(means)


def score_pivot(table: DataFrame, methods: list[str]) -> DataFrame:
    return table.groupBy("query_id").pivot("method", methods).agg(F.max("f1").alias("f1"), F.max("nmi").alias("nmi"))


def winners(table: DataFrame, by: str = "f1") -> DataFrame:
    """query_id, method, score of the best method; ties to the first by name."""
    one = table.filter("query_id IS NOT NULL")
    best = one.groupBy("query_id").agg(F.min(F.struct((-F.round(by, 9)).alias("s"), "method")).alias("b"))
    return best.select("query_id", "b.method", (-F.col("b.s")).alias("score"))


def gain(table: DataFrame, base: str) -> DataFrame:
    """method, f1_gain, nmi_gain: differences of the means to the baseline's."""
    means = table.filter("query_id IS NULL")
    ref = means.filter(F.col("method") == base).select(F.col("f1").alias("f1_base"), F.col("nmi").alias("nmi_base"))
    return means.crossJoin(F.broadcast(ref)).select("method", (F.col("f1") - F.col("f1_base")).alias("f1_gain"), (F.col("nmi") - F.col("nmi_base")).alias("nmi_gain"))  # one row


def misplaced(assignment: DataFrame, gold: DataFrame) -> DataFrame:
    """query_id, item_id, cluster_id, label, majority of the items outside their cluster's most frequent label (ties: the first label)."""
    cells = contingency(assignment, gold)
    top = cells.groupBy("query_id", "cluster_id").agg(F.min(F.struct((-F.col("n")).alias("n"), "label")).alias("t")).select("query_id", "cluster_id", F.col("t.label").alias("majority"))
    return assignment.join(gold, "item_id").join(top, ["query_id", "cluster_id"]).filter("label <> majority").select("query_id", "item_id", "cluster_id", "label", "majority")


def compare_partitions(a: DataFrame, b: DataFrame) -> DataFrame:
    """Items that one partition lacks or puts elsewhere: query_id, item_id, cluster_a, cluster_b."""
    left = a.select("query_id", "item_id", F.col("cluster_id").alias("cluster_a"))
    right = b.select("query_id", "item_id", F.col("cluster_id").alias("cluster_b"))
    return left.join(right, ["query_id", "item_id"], "full").filter(~F.col("cluster_a").eqNullSafe(F.col("cluster_b")))


def agreement(a: DataFrame, b: DataFrame) -> DataFrame:
    """query_id, nmi between two partitions (query_id, item_id, cluster_id) of the same items."""
    labels = b.select("query_id", "item_id", F.col("cluster_id").alias("label"))
    cells = a.join(labels, ["query_id", "item_id"]).groupBy("query_id", "cluster_id", "label").agg(F.count("*").alias("n"))
    return nmi(cells).select("query_id", "nmi")
