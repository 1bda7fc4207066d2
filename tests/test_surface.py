import pytest

from sensegroup.functions import registered, vectors
from sensegroup.operators import corpus, linking, relational
from sensegroup.plans import planner, registry
from sensegroup.config import RunConfig
from sensegroup.sources import ranked, tables

AT = "/root/testdata/sf0.001"


def test_sql_names(spark):
    registered.register_all(spark)
    one = lambda q: spark.sql(q).first()[0]
    assert one("SELECT dense_cosine(array(1D, 2D), array(2D, 1D))") == pytest.approx(0.8)
    assert one("SELECT sparse_cosine(map(1L, 1D, 2L, 2D), map(1L, 2D, 2L, 1D))") == pytest.approx(0.8)
    assert one("SELECT dense_cosine(array(0D), array(1D))") is None
    assert one("SELECT word_tokens('Élan 3 vital')") == ["élan", "vital"]
    assert one("SELECT decode_entities('a &amp; b')") == "a & b"
    assert one("SELECT vector_sum(v) FROM VALUES (array(1D, 2D)), (array(3D, 4D)) AS t(v)") == [4.0, 6.0]
    rows = spark.sql("SELECT m.* FROM VALUES ('see new york now') AS t(x), LATERAL mentions(x, array('new york', 'york')) m").collect()
    assert [tuple(r) for r in rows] == [(1, "new york")]
    rows = spark.sql("""SELECT c.src, c.text FROM VALUES ('<p>some text <img src="a.png"></p>') AS t(x), LATERAL html_context(x) c""").collect()
    assert [tuple(r) for r in rows] == [("a.png", "some text")]


def test_ranked_results_source(spark, tmp_path):
    results = corpus.results(spark, AT)
    ranked.write_ranked(results, str(tmp_path / "r"))
    ranked.register(spark)
    df = spark.read.format("ranked_results").option("path", str(tmp_path / "r")).load()
    want = sorted(tuple(r) for r in results.select("query_id", "query", "page_id", "hits", "rank").collect())
    assert sorted(tuple(r) for r in df.collect()) == want
    some = df.filter("query_id = 0 AND rank <= 5")
    assert sorted(tuple(r) for r in some.collect()) == [r for r in want if r[0] == 0 and r[4] <= 5]


@pytest.mark.parametrize("fmt", ["json", "orc", "parquet", "csv"])
def test_round_trips(spark, tmp_path, fmt):
    df = spark.createDataFrame([(1, "a", 0.5), (2, "é\"x", 1.5)], "id long, name string, w double")
    tables.write_table(df, str(tmp_path / fmt), fmt)
    assert sorted(map(tuple, tables.read_table(spark, str(tmp_path / fmt), fmt, df.schema).collect())) == sorted(map(tuple, df.collect()))


def test_buckets_versions_and_html_folders(spark, tmp_path):
    vectors_ = spark.createDataFrame([(q, i, 1.0) for q in range(20) for i in range(3)], "query_id long, item_id long, weight double")
    tables.write_vectors(vectors_, str(tmp_path / "v"))
    one = tables.read_vectors(spark, str(tmp_path / "v"), 7)
    assert one.count() == 3 and "PartitionFilters: [isnotnull(bucket" in one._jdf.queryExecution().toString()
    for version in (1, 2):
        tables.publish_kb(vectors_.limit(version), str(tmp_path / "kb"), version)
    assert tables.read_kb(spark, str(tmp_path / "kb")).count() == 2 and tables.read_kb(spark, str(tmp_path / "kb"), 1).count() == 1
    (tmp_path / "h").mkdir()
    (tmp_path / "h" / "a.html").write_text("<p>x</p>")
    assert tables.read_html_dir(spark, str(tmp_path / "h")).first().html == "<p>x</p>"
    with pytest.raises(ValueError):
        tables.load(spark, AT, "pages", ["nothing"])


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_plans(spark):
    q = registry.queries()
    assert "WindowGroupLimit" in plan(q["topk_group"](spark, AT)) and "WindowGroupLimit" in plan(q["result_list"](spark, AT))
    for name in ("cosine_orders_in_customer", "cosine_text_pairs", "events_asof", "join_range", "events_interval_click"):
        text = plan(q[name](spark, AT))
        assert "CartesianProduct" not in text and "NestedLoop" not in text, name
    text = plan(tables.load(spark, AT, "pages", ["page_id"], "page_id = 3"))
    assert "PushedFilters: [IsNotNull(page_id), EqualTo(page_id,3)]" in text and "html" not in text
    assert "Python" not in plan(q["cf_idf_text"](spark, AT)) and "Python" not in plan(q["nmi"](spark, AT))


def test_planner():
    small, large = planner.explain_plan(RunConfig(), 100, 10, 10), planner.explain_plan(RunConfig(linkage="profile"), 10**6, 10**7, 10**7)
    assert dict(d[:2] for d in small.decisions) == {"clusterer": "grouped", "titles": "set in the workers", "idf": "broadcast", "cosine": "full"}
    assert {"rounds", "join before the parse", "shuffle", "prefix"} == {d[1] for d in large.decisions} and large.choice("clusterer") == "rounds"


def test_study_takes_rounds_for_large_queries(spark, monkeypatch):
    """Both engines give the same partitions when a low bound forces the rounds."""
    from sensegroup.operators import hac
    from sensegroup.plans import workloads

    queries = corpus.labelled_queries(spark).filter("query = 'la'")
    study = workloads.Study(spark, AT, queries, complete=False)
    cfg = RunConfig(clusterer="hac", context="whole", representation="bow", threshold=0.05)
    got = sorted(map(tuple, study.run(cfg).select("query_id", "item_id", "cluster_id").collect()))
    monkeypatch.setattr(planner, "MAX_GROUP", 5)
    monkeypatch.setattr(hac, "MAX_GROUP", 5)
    assert study.engine(cfg) == "rounds"
    assert sorted(map(tuple, study.run(cfg).select("query_id", "item_id", "cluster_id").collect())) == got and len(got) > 5


def test_salted_and_range_joins(spark):
    left = spark.createDataFrame([(1, i) for i in range(50)] + [(2, 99)], "k long, x long")
    right = spark.createDataFrame([(1, "a"), (2, "b"), (3, "c")], "k long, y string")
    assert sorted(map(tuple, relational.salted_join(left, right, ["k"], 4).select("k", "x", "y").collect())) == sorted(map(tuple, left.join(right, "k").select("k", "x", "y").collect()))
    rows = spark.createDataFrame([([1.0, 0.0], [1.0, 1.0])], "a array<double>, b array<double>")
    assert rows.select(vectors.dense_cosine(rows.a, rows.b)).first()[0] == pytest.approx(2**-0.5)


ORACLES = ["cosine_dense", "tri_stage_pages", "affinity", "hac_profile", "linked_by_context", "table_pages", "fn_strings", "kb_seed_links", "cf_idf_text", "result_list", "nmi", "score_table", "expanded_vectors", "events_session", "hac_single", "url_filter_scores", "illustrated_pages", "bow_vectors", "describe_clusters"]


@pytest.mark.parametrize("name", ORACLES)
def test_oracles(spark, name):
    import duckdb

    c = duckdb.connect()
    for t in ("pages", "documents", "events", "part", "lineitem", "embeddings", "labels", "benchmark", "orders"):
        c.sql(f"CREATE VIEW {t} AS SELECT * FROM '{AT}/{t}.parquet'")
    df = registry.queries()[name](spark, AT)
    want = c.sql(registry.oracle_sql()[name])
    columns = sorted(df.columns)
    assert sorted(want.columns) == columns
    same = lambda rows, at: sorted(repr(tuple(round(r[i], 6) + 0.0 if isinstance(r[i], float) else r[i] for i in at)) for r in rows)
    assert same(df.collect(), [df.columns.index(x) for x in columns]) == same(want.fetchall(), [want.columns.index(x) for x in columns])


def test_flagship(spark):
    import __spark_entry__

    df = __spark_entry__.entry(spark)
    assert df.count() > 0 and {"cluster_id", "size", "concepts", "f1", "nmi"} <= set(df.columns)


def test_queries_read_whole_pages(spark):
    from sensegroup.plans import queries

    kb = queries.knowledge.text_kb(spark, AT)[1]  # of whole first lines
    mentions = linking.detect_mentions(queries._items(spark, AT), kb, keys=queries.ITEM)
    assert queries.linked_by_context(spark, AT).count() == mentions.count() == registry.queries()["mentions_unigram"](spark, AT).count()
    whole = linking.concept_frequency(queries._linked(spark, AT)[2], keys=queries.ITEM)
    assert whole.agg({"cf": "sum"}).first()[0] == mentions.count()


def test_approximate_pairs_find_nine_of_ten(spark):
    r = registry.queries()["cosine_lsh_recall"](spark, "/root/testdata/sf0.01").first()
    assert r.pairs > 100 and r.found >= 0.9 * r.pairs


def test_sketched_quantiles_are_near(spark):
    for r in registry.queries()["kll_quantiles"](spark, AT).collect():
        assert r.near == pytest.approx(r["value"], rel=0.25)


def test_measures_and_clusterers_for_sql(spark):
    from sensegroup.operators import affinity, hac

    registered.register_all(spark)
    spark.createDataFrame([(c, l) for c, l in zip("1111222333", "aaabbbbcca")], "c string, l string").createOrReplaceTempView("cells")
    row = spark.sql("SELECT purity(c, l) AS p, purity(l, c) AS i, nmi(c, l) AS n FROM cells").first()
    assert (row.p, row.i, round(row.n, 6)) == (0.8, 0.8, 0.596162)
    rows = [(q, i, (i + j) % 5, 1.0 + j) for q in (1, 2) for i in range(8) for j in range(2)]
    v = spark.createDataFrame(rows, "query_id long, item_id long, concept_id long, weight double")
    v.createOrReplaceTempView("vectors")
    items = v.select("query_id", "item_id").distinct()
    got = spark.sql("SELECT * FROM cluster_hac(TABLE(vectors) PARTITION BY (query_id), 0.5D, 'average')")
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, hac.hac(v, items, 0.5).select("query_id", "item_id", "cluster_id").collect()))
    got = spark.sql("SELECT * FROM cluster_affinity(TABLE(vectors) PARTITION BY (query_id), 0.7D)")
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, affinity.affinity(v, items).select("query_id", "item_id", "exemplar").collect()))


def test_records_manifest_and_bucketed_base(spark, tmp_path):
    (tmp_path / "w").mkdir()
    record = "WARC/1.0\r\nWARC-Type: response\r\nWARC-Target-URI: http://a.example/%d\r\n\r\n<p>page %d</p>\n\n<p>more</p>\r\n\r\n"
    (tmp_path / "w" / "x.warc").write_text("".join(record % (i, i) for i in range(3)), newline="")
    pages = {r.url: r.html for r in tables.read_warc_text(spark, str(tmp_path / "w")).collect()}
    assert pages == {f"http://a.example/{i}": f"<p>page {i}</p>\n\n<p>more</p>" for i in range(3)}
    links = spark.createDataFrame([(a, c, 1) for a in range(10) for c in range(a % 3 + 1)], "article_id long, concept_id long, n long")
    for version in (1, 2):
        tables.publish_kb(links.filter(f"article_id < {5 * version}"), str(tmp_path / "kb"), version)
    assert sorted(map(tuple, tables.read_manifest(spark, str(tmp_path / "kb")).collect())) == [(1, 9, 3), (2, 19, 3)]
    assert tables.read_kb(spark, str(tmp_path / "kb")).count() == 19
    tables.save_kb(links, "kb_links", str(tmp_path / "bucketed"), 4)
    assert "Exchange" not in plan(spark.table("kb_links").groupBy("concept_id").count())
    spark.sql("DROP TABLE kb_links")
    few, rest = relational.capped_postings(links, "concept_id", 5)
    assert few.count() == 3 and rest.count() == 16


def test_aggregates_that_need_objects_or_sorting(spark):
    rows = spark.range(20).selectExpr("id % 3 AS k", "cast(id AS string) AS s")
    assert "ObjectHashAggregate" in plan(rows.groupBy("k").agg({"s": "collect_set"}))
    assert "SortAggregate" in plan(rows.groupBy("k").agg({"s": "max"}))
