"""Streams: arriving pages, usage windows with late data, stream joins, and online assignment with state."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.text import tokens
from ..operators import html_context

WATERMARK = "10 minutes"
EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"
PAGES = "page_id long, url string, html string"


def stream_events(spark: SparkSession, path: str, files_at_once: int = 1) -> DataFrame:
    """Events as a stream; their times become timestamps, which watermarks need."""
    read = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_at_once).parquet(path)
    return read.withColumn("ts", F.col("ts").cast("timestamp"))


def stream_pages(spark: SparkSession, path: str, files_at_once: int = 1) -> DataFrame:
    return spark.readStream.schema(PAGES).option("maxFilesPerTrigger", files_at_once).parquet(path)


def windowed_usage(events: DataFrame, kind: str = "tumbling", size: str = "6 hours", slide: str = "3 hours", gap: str = "10 minutes") -> DataFrame:
    """Counts and sums of values by event type (for sessions by user) and window; the same for tables and streams."""
    key = "user_id" if kind == "session" else "event_type"
    window = F.session_window("ts", gap) if kind == "session" else F.window("ts", size, slide if kind == "sliding" else size)
    rows = events.withColumn("ts", F.col("ts").cast("timestamp"))
    rows = rows.withWatermark("ts", WATERMARK) if events.isStreaming else rows
    grouped = rows.groupBy(window.alias("w"), key).agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total"))
    return grouped.select(F.unix_micros("w.start").alias("start_us"), F.unix_micros("w.end").alias("end_us"), key, "n", "total")


def dedup_pages(pages: DataFrame, time: str = "fetched") -> DataFrame:
    """Pages whose address has not come before within the watermark (streams), or at all (tables: the smallest id stays)."""
    if pages.isStreaming:
        return pages.withWatermark(time, WATERMARK).dropDuplicatesWithinWatermark(["url"])
    return pages.groupBy("url").agg(F.min("page_id").alias("page_id"))


def view_click_join(events: DataFrame, minutes: int = 10) -> DataFrame:
    """Views with the same user's clicks in the next minutes, as a stream of pairs; both sides' state ends with the watermark."""
    views = events.filter("event_type = 'view'").select(F.col("user_id").alias("viewer"), F.col("event_id").alias("view_id"), F.col("ts").alias("seen")).withWatermark("seen", WATERMARK)
    clicks = events.filter("event_type = 'click'").select("user_id", F.col("event_id").alias("click_id"), "ts").withWatermark("ts", WATERMARK)
    near = F.expr(f"viewer = user_id AND ts >= seen AND ts <= seen + INTERVAL {minutes} MINUTES")
    return views.join(clicks, near).select("click_id", "view_id")


def stream_vectors(pages: DataFrame, queries: DataFrame, kb: DataFrame, idf: DataFrame, priors: DataFrame, titles) -> DataFrame:
    """Arriving pages to weighted concepts, row by row: contexts, mentions, the sense of largest prior, weights.

    ``queries``, ``kb``, ``idf`` and ``priors`` are static. A page's rows are not grouped, so there is no state: a
    mention is a row with the weight one occurrence has, and the sums of a page are those of the batch form. Titles
    come as a set; a table of them would need a join before each page is parsed and is refused.
    """
    if isinstance(titles, DataFrame):
        raise ValueError(f"more than {html_context.MAX_TITLES} titles: the stream form holds them in every worker")
    asked = [(r.query_id, r.query) for r in queries.collect()]

    def extract(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            out = []
            for page_id, html in zip(pdf["page_id"], pdf["html"], strict=True):
                for query_id, no, *_, fragments, _ in html_context.page_contexts(html, asked, "sibling", titles):
                    out.append((query_id, page_id, no, " ".join(f[1] for f in fragments)))
            yield pd.DataFrame(out, columns=["query_id", "item_id", "image_no", "text"])

    texts = pages.mapInPandas(extract, "query_id long, item_id long, image_no int, text string")
    senses = priors.groupBy("surface").agg(F.max_by("concept_id", F.struct("prior", -F.col("concept_id"))).alias("concept_id"))
    words = texts.select("query_id", "item_id", F.explode(tokens(F.col("text"))).alias("surface"))
    return words.join(senses, "surface").join(idf.select("concept_id", "idf"), "concept_id").select("query_id", "item_id", "concept_id", F.col("idf").alias("weight"))


STATE = "clusters array<long>, sizes array<int>, concepts array<array<long>>, weights array<array<double>>"
ASSIGNED = "query_id long, item_id long, cluster_id long, sim double"


def _nearest(profile: list[dict], x: dict, n: list[int]) -> tuple[int, float]:
    size = np.sqrt(sum(w * w for w in x.values()))
    best, most = -1, -1.0
    for i, p in enumerate(profile):
        length = np.sqrt(sum(w * w for w in p.values()))
        sim = round(sum(w * p.get(c, 0.0) for c, w in x.items()) / (size * length), 12) if size and length else 0.0
        if sim > most:
            best, most = i, sim
    return best, most


def _place(query: int, arriving, threshold: float, clusters: list, sizes: list, profile: list) -> list[tuple]:
    """Puts each arriving (item, vector) into the most similar cluster or a new one; the three lists are the state and grow."""
    out = []
    for item, x in arriving:
        at, sim = _nearest(profile, x, sizes)
        if at < 0 or sim < threshold or sim <= 0:
            clusters.append(int(item))
            sizes.append(1)
            profile.append(dict(x))
            out.append((query, int(item), int(item), 1.0))
        else:
            for c, w in x.items():
                profile[at][c] = profile[at].get(c, 0.0) + w
            sizes[at] += 1
            out.append((query, int(item), clusters[at], sim))
    return out


def leader_groups(vectors: DataFrame, threshold: float) -> DataFrame:
    """The table form of :func:`online_assign`: items (query_id, item_id, concept_id, weight) arrive in the order of their ids."""

    def assign(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        arriving = [(item, dict(zip(part["concept_id"], part["weight"], strict=True))) for item, part in rows.groupby("item_id", sort=True)]
        return pd.DataFrame(_place(key[0], arriving, threshold, [], [], []), columns=["query_id", "item_id", "cluster_id", "sim"])

    return vectors.select("query_id", "item_id", "concept_id", "weight").groupBy("query_id").applyInPandas(assign, ASSIGNED)


def online_assign(items: DataFrame, threshold: float, idle: str | None = "1 hour") -> DataFrame:
    """Each arriving item (query_id, item_id, concepts, weights) joins the most similar cluster of its query, or opens one.

    The state of a query is the sum of its clusters' vectors; it is given up
    after an idle time (never with None; with a time, the query keeps starting
    batches to look for idle states). An approximation of the batch clusterings, by design.
    """
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    wait = int(pd.Timedelta(idle).total_seconds() * 1000) if idle else None

    def assign(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        clusters, sizes, names, weights = state.get if state.exists else ([], [], [], [])
        clusters, sizes = list(clusters), list(sizes)
        profile = [dict(zip(c, w, strict=True)) for c, w in zip(names, weights, strict=True)]
        out = []
        for pdf in batches:
            arriving = [(item, dict(zip(map(int, c), map(float, w), strict=True))) for item, c, w in zip(pdf["item_id"], pdf["concepts"], pdf["weights"], strict=True)]
            out += _place(key[0], arriving, threshold, clusters, sizes, profile)
        state.update((clusters, sizes, [[*p] for p in profile], [[*p.values()] for p in profile]))
        if wait:
            state.setTimeoutDuration(wait)
        yield pd.DataFrame(out, columns=["query_id", "item_id", "cluster_id", "sim"])

    return items.groupBy("query_id").applyInPandasWithState(assign, ASSIGNED, STATE, "append", GroupStateTimeout.ProcessingTimeTimeout if wait else GroupStateTimeout.NoTimeout)


def grow_df(links: DataFrame) -> DataFrame:
    """concept_id, n: links seen so far, for streams in update mode."""
    return links.groupBy("concept_id").agg(F.count("*").alias("n"))


def merge_df(links: DataFrame, path: str):
    """A running query that keeps concept_id, n in a folder: every batch's counts are added to the newest table and written as the next one.

    A batch that is run again after a failure finds its number taken and overwrites that table from the one before, so nothing is counted twice.
    """

    def merge(batch: DataFrame, number: int) -> None:
        counts = grow_df(batch)
        before = batch.sparkSession.read.parquet(f"{path}/batch={number - 1}") if number else None
        every = counts if before is None else counts.unionByName(before).groupBy("concept_id").agg(F.sum("n").alias("n"))
        every.write.mode("overwrite").parquet(f"{path}/batch={number}")

    return links.writeStream.foreachBatch(merge).option("checkpointLocation", f"{path}/_checkpoint").trigger(availableNow=True).start()


def merged_df(spark: SparkSession, path: str) -> DataFrame:
    """The newest table of :func:`merge_df`."""
    rows = spark.read.parquet(path)
    return rows.filter(F.col("batch") == rows.agg(F.max("batch")).first()[0]).drop("batch")


def late_report(query) -> dict:
    """Rows behind the watermark that the last batches dropped, and the watermark reached."""
    dropped = sum(int(op.get("numRowsDroppedByWatermark", 0)) for p in query.recentProgress for op in p["stateOperators"])
    return {"dropped": dropped, "watermark": (query.lastProgress or {}).get("eventTime", {}).get("watermark")}


def replay(df: DataFrame, mode: str, name: str) -> DataFrame:
    """Runs a stream to its end into a table in memory; for tests and small inputs."""
    query = df.writeStream.format("memory").queryName(name).outputMode(mode).start()
    query.processAllAvailable()
    query.stop()
    return df.sparkSession.table(name)
