import pytest
from pyspark.sql import functions as F

from sensegroup.operators import relational
from sensegroup.streaming import streams

AT = "/root/testdata/sf0.001"


@pytest.fixture
def split(spark, tmp_path):
    """Events in time order as eight files, read one at a time."""
    events = spark.read.parquet(f"{AT}/events.parquet")
    rows = events.orderBy("ts").collect()
    step = -(-len(rows) // 8)
    for i in range(8):
        spark.createDataFrame(rows[i * step : (i + 1) * step], events.schema).coalesce(1).write.mode("append").parquet(str(tmp_path / "events"))
    return str(tmp_path / "events")


def rows(df):
    return sorted(tuple(r) for r in df.collect())


@pytest.mark.parametrize("kind", ["tumbling", "sliding"])
def test_windows_equal_the_table_form(spark, split, kind):
    made = streams.replay(streams.windowed_usage(streams.stream_events(spark, split), kind), "complete", f"w_{kind}")
    assert rows(made) == rows(streams.windowed_usage(spark.read.parquet(f"{AT}/events.parquet"), kind))


def test_views_and_clicks_equal_the_table_form(spark, split):
    made = streams.replay(streams.view_click_join(streams.stream_events(spark, split)), "append", "pairs")
    assert rows(made) == rows(relational.clicks_within(spark.read.parquet(f"{AT}/events.parquet")))


def test_late_rows_are_dropped_and_counted(spark, tmp_path):
    events = spark.read.parquet(f"{AT}/events.parquet").orderBy("ts").collect()
    schema = spark.read.parquet(f"{AT}/events.parquet").schema
    for i, part in enumerate((events[:100], events[500:600], events[100:110])):
        spark.createDataFrame(part, schema).coalesce(1).write.mode("append").parquet(str(tmp_path / "e"))
        if i == 0:
            usage = streams.windowed_usage(streams.stream_events(spark, str(tmp_path / "e")), size="1 hour")
            query = usage.writeStream.format("memory").queryName("late").outputMode("append").start()
        query.processAllAvailable()
    report = streams.late_report(query)
    query.stop()
    assert report["dropped"] > 0 and report["watermark"]


def test_repeated_pages(spark, tmp_path):
    pages = [(i, f"http://h/{i % 3}", "x", f"2024-01-01 00:0{i}:00") for i in range(9)]
    df = spark.createDataFrame(pages, "page_id long, url string, html string, fetched string").withColumn("fetched", F.to_timestamp("fetched"))
    df.write.parquet(str(tmp_path / "p"))
    stream = spark.readStream.schema(df.schema).parquet(str(tmp_path / "p"))
    assert streams.replay(streams.dedup_pages(stream), "append", "pages").count() == streams.dedup_pages(df).count() == 3


def test_online_assignment(spark, tmp_path):
    items = [(1, i, [i % 2], [1.0]) for i in range(10)] + [(2, i, [0, 1], [1.0, float(i > 4)]) for i in range(10)]
    df = spark.createDataFrame(items, "query_id long, item_id long, concepts array<long>, weights array<double>")
    df.coalesce(1).write.parquet(str(tmp_path / "i"))
    stream = spark.readStream.schema(df.schema).parquet(str(tmp_path / "i"))
    got = streams.replay(streams.online_assign(stream, 0.9, idle=None), "append", "online").collect()
    one = {r.item_id: r.cluster_id for r in got if r.query_id == 1}
    flat = df.select("query_id", "item_id", F.explode(F.arrays_zip("concepts", "weights")).alias("x")).select("query_id", "item_id", F.col("x.concepts").alias("concept_id"), F.col("x.weights").alias("weight"))
    assert {(r.query_id, r.item_id): r.cluster_id for r in got} == {(r.query_id, r.item_id): r.cluster_id for r in streams.leader_groups(flat, 0.9).collect()}
    assert len(got) == 20 and all(one[i] % 2 == i % 2 for i in one) and len(set(one.values())) == 2


def test_growing_counts(spark, split):
    stream = streams.stream_events(spark, split).select(F.col("user_id").alias("concept_id"))
    made = streams.replay(streams.grow_df(stream), "complete", "grow")
    table = spark.read.parquet(f"{AT}/events.parquet").select(F.col("user_id").alias("concept_id"))
    assert rows(made) == rows(streams.grow_df(table))


def test_merged_counts_equal_the_table_form_and_survive_a_second_run(spark, split, tmp_path):
    table = spark.read.parquet(f"{AT}/events.parquet").select(F.col("user_id").alias("concept_id"))
    for _ in range(2):  # the second run finds nothing new
        query = streams.merge_df(streams.stream_events(spark, split, 3).select(F.col("user_id").alias("concept_id")), str(tmp_path / "df"))
        query.awaitTermination()
        assert rows(streams.merged_df(spark, str(tmp_path / "df"))) == rows(streams.grow_df(table))


def test_page_vectors_equal_the_table_form(spark, tmp_path):
    from sensegroup.operators import corpus, html_context, knowledge, linking

    articles, kb = knowledge.text_kb(spark, AT)
    links = knowledge.seed_links(articles, kb)
    idf, priors = linking.idf_of(links, articles.count()).cache(), knowledge.link_prior(links).cache()
    queries = corpus.labelled_queries(spark).filter("query_id < 2")
    pages = corpus.illustrated_pages(spark, AT)
    pages.coalesce(1).write.parquet(str(tmp_path / "pages"))
    titles = html_context.titles_of(kb)
    static = streams.stream_vectors(pages, queries, kb, idf, priors, titles)
    moving = streams.replay(streams.stream_vectors(streams.stream_pages(spark, str(tmp_path / "pages")), queries, kb, idf, priors, titles), "append", "vectors")
    assert rows(moving) == rows(static) and static.count() > 0
