"""General table operators around the methods: ranks, frames, joins of every kind, groupings, sets and samples."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

RANKS = {"row_number": F.row_number, "rank": F.rank, "dense_rank": F.dense_rank, "percent_rank": F.percent_rank, "cume_dist": F.cume_dist, "ntile": lambda: F.ntile(4)}


def rank_within(df: DataFrame, keys: list[str], order: list[Column | str], k: int | None = None, method: str = "row_number") -> DataFrame:
    """``df`` with rank; with ``k`` only ranks up to it, which Spark limits before the shuffle."""
    ranked = df.withColumn("rank", RANKS[method]().over(Window.partitionBy(*keys).orderBy(*order)))
    return ranked.filter(F.col("rank") <= k) if k else ranked


def framed_sum(df: DataFrame, keys: list[str], order: str, value: str, lo: int, hi: int, kind: str = "rows") -> DataFrame:
    window = Window.partitionBy(*keys).orderBy(order)
    window = window.rowsBetween(lo, hi) if kind == "rows" else window.rangeBetween(lo, hi)
    return df.withColumn("framed", F.sum(value).over(window))


def share_within(df: DataFrame, keys: list[str], value: str) -> DataFrame:
    return df.withColumn("share", F.col(value) / F.sum(value).over(Window.partitionBy(*keys)))


def bin_range_join(points: DataFrame, ranges: DataFrame, point: str, low: str, high: str, width: float) -> DataFrame:
    """Points with the ranges they lie in (low <= point < high): an equi-join on bins of the given width, then the exact test."""
    left = points.withColumn("bin", F.floor(F.col(point) / width))
    last = F.greatest(F.floor(F.col(low) / width), F.ceil(F.col(high) / width) - 1)
    right = ranges.withColumn("bin", F.explode(F.sequence(F.floor(F.col(low) / width), last)))
    return left.join(right, "bin").filter((F.col(point) >= F.col(low)) & (F.col(point) < F.col(high))).drop("bin")


def salted_join(left: DataFrame, right: DataFrame, keys: list[str], salt: int = 16, share: int = 1000) -> DataFrame:
    """An equi-join whose frequent keys on the left are spread over ``salt`` tasks; of the right side only their rows are repeated so often.

    Frequent are keys with more than one ``share``-th of the left rows, so there are fewer than ``share``. Both sides are
    dealt out: as a broadcast, the right side would have to fit into the driver.
    """
    least = left.count() // share
    hot = left.groupBy(*keys).agg(F.count("*").alias("held")).filter(F.col("held") > least).select(*keys, F.lit(True).alias("hot"))
    mark = lambda df: df.join(F.broadcast(hot), [*keys], "left")  # noqa: E731  # fewer than ``share`` rows
    spread = mark(left).withColumn("salt", F.when(F.col("hot"), (F.rand(7) * salt).cast("int")).otherwise(0)).drop("hot")
    copies = F.explode(F.when(F.col("hot"), F.sequence(F.lit(0), F.lit(salt - 1))).otherwise(F.array(F.lit(0))))
    return spread.join(mark(right).withColumn("salt", copies).drop("hot").hint("merge"), [*keys, "salt"]).drop("salt")


def as_of(events: DataFrame, states: DataFrame, key: str, at: str, since: str, keep: list[str]) -> DataFrame:
    """Each event with the latest state of its key at or before its time; null where there is none.

    Both go through one window in time order, so no pairs are made.
    """
    left = events.withColumns({"side": F.lit(1), "when": F.col(at), **{f"s_{c}": F.lit(None).cast(states.schema[c].dataType) for c in keep}})
    right = states.select(F.col(key), F.col(since).alias("when"), *(F.col(c).alias(f"s_{c}") for c in keep)).withColumn("side", F.lit(0))
    both = left.unionByName(right, allowMissingColumns=True)
    order = Window.partitionBy(key).orderBy("when", "side", *(f"s_{c}" for c in keep)).rowsBetween(Window.unboundedPreceding, 0)
    state = F.last(F.when(F.col("side") == 0, F.struct(*(F.col(f"s_{c}") for c in keep))), ignorenulls=True).over(order)
    return both.withColumn("state", state).filter("side = 1").select(*events.columns, *(F.col(f"state.s_{c}").alias(f"last_{c}") for c in keep))


def clicks_within(events: DataFrame, minutes: int = 10) -> DataFrame:
    """click_id, view_id: clicks at most so many minutes after a view of the same user, joined on bins of time."""
    views = events.filter("event_type = 'view'").select("user_id", F.col("event_id").alias("view_id"), F.col("ts").alias("seen"))
    clicks = events.filter("event_type = 'click'").select("user_id", F.col("event_id").alias("click_id"), "ts")
    span = minutes * 60
    slot = lambda c: F.floor(F.unix_micros(F.col(c).cast("timestamp")) / (span * 1_000_000))
    left = views.withColumn("slot", F.explode(F.array(slot("seen"), slot("seen") + 1)))
    near = left.join(clicks.withColumn("slot", slot("ts")), ["user_id", "slot"])
    return near.filter((F.col("ts") >= F.col("seen")) & (F.col("ts") <= F.col("seen") + F.expr(f"INTERVAL {minutes} MINUTES"))).select("click_id", "view_id")


def hash_sample(df: DataFrame, key: str, rate: float) -> DataFrame:
    """Rows whose key's digest falls below the rate: the same rows at every run and on every engine."""
    return df.filter(F.conv(F.substring(F.md5(F.col(key).cast("string")), 1, 8), 16, 10).cast("double") < rate * float(1 << 32))


def neighbours_lateral(concepts: DataFrame, neighbours: DataFrame, k: int) -> DataFrame:
    """Each concept with its k most linked neighbours, by a lateral join; the optimizer turns it into a ranked window."""
    mine = neighbours.filter(F.col("concept_id") == F.col("asked").outer()).orderBy(F.desc("n"), "neighbour").limit(k)
    return concepts.select(F.col("concept_id").alias("asked")).lateralJoin(mine.select("neighbour", "n")).withColumnRenamed("asked", "concept_id")


def merges_above(merges: DataFrame, thresholds: list[float]) -> DataFrame:
    """threshold, n_merges: merges of a dendrogram at or above each threshold; a join on an inequality with the few thresholds."""
    few = merges.sparkSession.createDataFrame([(t,) for t in thresholds], "threshold double")
    joined = merges.hint("shuffle_replicate_nl").join(F.broadcast(few), F.col("height") >= F.col("threshold"))  # as many rows as thresholds
    return joined.groupBy("threshold").agg(F.count("*").alias("n_merges"))


def capped_postings(postings: DataFrame, axis: str, most: int) -> tuple[DataFrame, DataFrame]:
    """Rows of axes with at most ``most`` rows, and the rows of the others, which the caller must serve in another exact way."""
    counts = postings.groupBy(axis).agg(F.count("*").alias("held"))
    marked = postings.join(counts, axis)
    return marked.filter(F.col("held") <= most).drop("held"), marked.filter(F.col("held") > most).drop("held")


def shared_rows(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows of both, as often as both have them."""
    return a.intersectAll(b)


def stratified_sample(df: DataFrame, key: str, stratum: str, rates: dict[str, float]) -> DataFrame:
    """Rows whose key's digest falls below the rate of their stratum (strata without one: none)."""
    rate = F.coalesce(*(F.when(F.col(stratum) == k, F.lit(v)) for k, v in rates.items()), F.lit(0.0))
    return df.filter(F.conv(F.substring(F.md5(F.col(key).cast("string")), 1, 8), 16, 10).cast("double") < rate * float(1 << 32))


def page_of(df: DataFrame, order: list[Column | str], offset: int, n: int) -> DataFrame:
    """Rows from ``offset`` on, ``n`` of them, in a global order."""
    return df.orderBy(*order).offset(offset).limit(n)


def unpivoted(table: DataFrame, keys: list[str], measures: list[str]) -> DataFrame:
    """keys, measure, value: one row for every measure column."""
    return table.unpivot(keys, measures, "measure", "value")


def kll_quantiles(rows: DataFrame, keys: list[str], value: str, ranks: list[float]) -> DataFrame:
    """keys, rank, near: quantiles from a mergeable sketch, which needs no sort."""
    made = rows.groupBy(*keys).agg(F.expr(f"kll_sketch_agg_double({value})").alias("sketch"))
    near = F.array(*(F.struct(F.lit(r).alias("rank"), F.expr(f"kll_sketch_get_quantile_double(sketch, {r}D)").alias("near")) for r in ranks))
    return made.select(*keys, F.explode(near).alias("q")).select(*keys, "q.*")


def shared_concepts(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.select("concept_id").intersect(b.select("concept_id"))


def changed_items(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.exceptAll(b)


def median_similarity(pairs: DataFrame, keys: list[str]) -> DataFrame:
    return pairs.groupBy(*keys).agg(F.percentile("sim", 0.5).alias("median_sim"))


def score_rollup(rows: DataFrame, keys: list[str], value: str) -> DataFrame:
    return rows.rollup(*keys).agg(F.avg(value).alias(value), F.grouping_id().cast("int").alias("level"))


def score_cube(rows: DataFrame, keys: list[str], value: str) -> DataFrame:
    return rows.cube(*keys).agg(F.avg(value).alias(value), F.grouping_id().cast("int").alias("level"))


def score_grouping_sets(rows: DataFrame, sets: list[list[str]], keys: list[str], value: str) -> DataFrame:
    columns = [[F.col(c) for c in s] for s in sets]
    return rows.groupingSets(columns, *keys).agg(F.avg(value).alias(value))
