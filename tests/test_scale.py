"""Steps that must not grow with the square of the tables, against the plain forms."""

import numpy as np
from pyspark.sql import functions as F

from sensegroup.operators import relational


def test_salted_join_repeats_only_frequent_keys_and_is_not_broadcast(spark):
    left = spark.range(4000).select(F.when(F.col("id") < 1500, 0).otherwise(F.col("id")).alias("k"), F.col("id").alias("v"))
    right = spark.range(0, 4000, 2).select(F.col("id").alias("k"), (F.col("id") * 10).alias("w"))
    joined = relational.salted_join(left, right, ["k"], 4)
    assert sorted(joined.collect()) == sorted(left.join(right, "k").select("k", "v", "w").collect())
    assert "SortMergeJoin [k" in joined._jdf.queryExecution().executedPlan().toString()


def test_rounds_choose_as_the_whole_table_of_shares(spark):
    from sensegroup.operators import completion, knowledge

    articles, kb = knowledge.text_kb(spark, "/root/testdata/sf0.001")
    kb, links, found = kb.cache(), knowledge.seed_links(articles, kb).cache(), completion.mentions(articles, kb).cache()
    unlinked = found.join(links, ["article_id", "surface"], "left_anti")
    shares = completion.scored(unlinked, links, kb)
    best = shares.groupBy("article_id", "surface", "n").agg(F.max_by(F.struct("concept_id", "share"), F.struct("share", -F.col("concept_id"))).alias("b"))
    for theta in (0.05, 0.2, 0.6):
        want = best.filter(F.col("b.share") >= theta).select("article_id", "surface", "n", "b.concept_id")
        got = completion.best_senses(unlinked, links, kb, theta)
        assert want.count() and sorted(got.collect()) == sorted(want.collect())
    keys = __import__("numpy").array([5, 1, 5, 3])
    assert completion.distinct(keys, 6).tolist() == completion.distinct(keys, 1 << 40).tolist() == [1, 3, 5]


def test_a_round_asks_a_stored_table_of_unlinked_mentions(spark, monkeypatch):
    from sensegroup.operators import completion, knowledge

    articles, kb = knowledge.text_kb(spark, "/root/testdata/sf0.001")
    kb, seeds, asked, real = kb.cache(), knowledge.seed_links(articles, kb).cache(), [], completion.best_senses
    monkeypatch.setattr(completion, "best_senses", lambda unlinked, *a: asked.append(unlinked) or real(unlinked, *a))
    links = completion.complete_links(articles, kb, seeds).cache()
    assert len(asked) > 1 and not any("Join" in x._jdf.queryExecution().optimizedPlan().toString() for x in asked)
    found = completion.mentions(articles, kb)
    for number, x in enumerate(asked, 1):
        before = links.filter(F.col("round") < number)
        assert sorted(x.collect()) == sorted(found.join(before, ["article_id", "surface"], "left_anti").select(x.columns).collect())


def test_context_choice_equals_a_comparison_of_all_senses(spark):
    import pytest

    from sensegroup.operators import linking

    kb = spark.createDataFrame([(i, i, s, "en") for i, s in enumerate("aaaabbbcd")], "article_id long, concept_id long, surface string, lang string")
    links = [(100, 2), (100, 7), (101, 2), (101, 8), (102, 5), (102, 8), (103, 1), (104, 1), (105, 6), (105, 7), (105, 5)]
    links = spark.createDataFrame([(a, "aaaabbbcd"[c], c, 1, 0) for a, c in links], "article_id long, surface string, concept_id long, n long, round int")
    items = spark.createDataFrame([(0, 1, "a b c"), (0, 2, "a b d"), (0, 3, "a b"), (0, 4, "a b c d"), (0, 5, None)], "query_id long, item_id long, text string")
    found = linking.detect_mentions(items, kb)
    held, prior = {}, {}
    for r in links.collect():
        held.setdefault(r.concept_id, set()).add(r.article_id)
    for s in "aaaabbbcd":
        prior[s] = sum(len(held.get(c, ())) for c, t in enumerate("aaaabbbcd") if t == s)
    rel = lambda x, y: len(held[x] & held[y]) / len(held[x] | held[y]) if x in held and y in held else 0
    for r in linking.link_mentions(found, kb, links, "context").collect():
        anchors = {1: [7], 2: [8], 3: [], 4: [7, 8]}[r.item_id]
        value = lambda c: round((len(held.get(c, ())) / prior[r.surface] + 1e-6) * (1 + sum(rel(a, c) for a in anchors)), 12)  # noqa: B023, E731
        senses = [c for c, t in enumerate("aaaabbbcd") if t == r.surface]
        assert r.concept_id == (max(senses, key=lambda c: (value(c), -c)) if len(senses) > 1 else senses[0]), r
    with pytest.raises(ValueError):
        linking.link_mentions(found, kb, links, "context", beta=-1.0)


def test_all_senses_are_counted_before_they_are_spread(spark):
    from sensegroup.operators import linking

    kb = spark.createDataFrame([(1, 1, "a", "en"), (2, 2, "a", "fr"), (3, 3, "b", "en"), (4, 3, "c", "en"), (5, 5, "c", "fr")], "article_id long, concept_id long, surface string, lang string")
    items = spark.createDataFrame([(0, 7, "a b a c c c"), (0, 8, "b"), (0, 9, None)], "query_id long, item_id long, text string")
    found = linking.detect_mentions(items, kb)
    got = linking.frequency_of_all_senses(found, kb)
    assert sorted(got.collect()) == sorted(linking.concept_frequency(linking.bag_of_concepts(found, kb, "all")).collect())
    assert {(r.item_id, r.concept_id): r.cf for r in got.collect()} == {(7, 1): 1.0, (7, 2): 1.0, (7, 3): 2.5, (7, 5): 1.5, (8, 3): 1.0}


def test_capitals_are_one_letter_for_one(spark):
    from sensegroup.functions.text import capital

    rows = spark.createDataFrame([("ßung", "ẞung"), ("ﬁn", "ﬁn"), ("élan", "Élan"), ("a", "A"), ("", ""), ("word", "Word")], "word string, want string")
    assert rows.filter(capital(F.col("word")) != F.col("want")).collect() == []


def test_grid_is_laid_over_the_results(spark):
    from sensegroup.plans import queries

    at = "/root/testdata/sf0.001"
    made = queries.grid_legal(spark, at)
    want = {r.query_id: r["count"] for r in queries.result_list(spark, at).groupBy("query_id").count().collect()}
    rows = made.collect()
    assert len(rows) == 27 * len(want) and all(r.n_items == (want[r.query_id] if r.legal else 0) for r in rows)
    assert sum(r.legal for r in rows) == 19 * len(want)


def test_visual_clusters_of_large_groups_go_by_rounds(spark):
    from sensegroup.operators import baselines

    rows = [(0, i, [1.0, i % 3 * 2.0, 0.1 * i]) for i in range(7)] + [(1, 9, [1.0, 0.0, 0.0])]
    features = spark.createDataFrame(rows, "query_id long, item_id long, vector array<double>")
    small, large = (baselines.visual_clusters(features, 0.9, most=m) for m in (100, 3))
    assert sorted(small.collect()) == sorted(large.collect())
    assert "FlatMapGroupsInPandas" in small._jdf.queryExecution().executedPlan().toString() and "FlatMapGroupsInPandas" not in large._jdf.queryExecution().executedPlan().toString()


def test_visual_clusters_do_not_depend_on_the_size_of_a_group(spark):
    from sensegroup.operators import baselines, hac

    rng = np.random.default_rng(11)
    x = rng.normal(size=(60, 5))
    x[50:56] = x[50]  # copies
    rows = [(0, i, x[i].tolist()) for i in range(60)] + [(0, 60, [0.0] * 5), (0, 61, [float("nan")] * 5), (0, 62, None), (1, 70, [-1.0] * 5), (1, 71, [-2.0] * 5)]
    features = spark.createDataFrame(rows, "query_id long, item_id long, vector array<double>")
    label = hac.labels_of(60, hac.merges(x, 0.3, "average"))
    want = [(0, i, int(label[i])) for i in range(60)] + [(0, i, i) for i in (60, 61, 62)] + [(1, 70, 70), (1, 71, 70)]
    assert len({*label}) < 40 and (hac.similarities(x) < 0).mean() > 0.3
    for most in (100, 3):
        assert sorted(map(tuple, baselines.visual_clusters(features, 0.3, most=most).collect())) == want


def test_average_linkage_of_arrays_makes_no_pairs(spark, monkeypatch):
    from sensegroup.operators import hac

    def refuse(*_, **__):
        raise AssertionError("a table or matrix of all pairs")

    rng = np.random.default_rng(3)
    x = rng.normal(size=(90, 4))
    want = hac.labels_of(90, hac.merges(x, 0.2, "average"))
    for name in ("similarities", "cosine_pairs", "dot_pairs"):
        monkeypatch.setattr(hac, name, refuse)
    features = spark.createDataFrame([(0, i, x[i].tolist()) for i in range(90)], "query_id long, item_id long, vector array<double>")
    for most, block in ((1000, 7), (20, 7)):
        made = hac.hac_arrays(features, 0.2, most, block)
        assert sorted((r.item_id, r.cluster_id) for r in made.collect()) == list(enumerate(want.tolist()))


def test_the_tag_stage_makes_no_text_vectors_and_words_are_counted_once(spark, monkeypatch):
    from sensegroup.config import RunConfig
    from sensegroup.operators import corpus, knowledge
    from sensegroup.plans import workloads

    def refuse(*_, **__):
        raise AssertionError("the first stage reads tag vectors alone")

    counted, count = [], knowledge.word_counts
    monkeypatch.setattr(workloads.Study, "vectors", refuse)
    monkeypatch.setattr(knowledge, "concept_neighbours", refuse)
    monkeypatch.setattr(knowledge, "word_counts", lambda articles: counted.append(1) or count(articles))
    study = workloads.Study(spark, "/root/testdata/sf0.001", corpus.labelled_queries(spark).filter("query = 'la'"))
    rows = study.stages(RunConfig(stages=(1,))).filter("stage = 1").collect()
    assert len(rows) == study.items.count() > 0 and len(counted) == 1


def test_context_choice_makes_no_pairs_of_concepts(spark):
    from sensegroup.operators import knowledge, linking

    articles, kb = knowledge.text_kb(spark, "/root/testdata/sf0.001")
    links = knowledge.seed_links(articles, kb)
    items = articles.select(F.lit(0).cast("long").alias("query_id"), F.col("article_id").alias("item_id"), "text")
    linked = linking.link_mentions(linking.detect_mentions(items, kb), kb, links, "context")
    assert "c1" not in linked._jdf.queryExecution().optimizedPlan().toString()


def test_ablations_share_one_base_and_one_run_of_the_stages(spark, monkeypatch):
    from sensegroup.operators import completion, corpus, knowledge
    from sensegroup.plans import workloads

    seen, complete, count, stages = [], completion.complete_links, knowledge.word_counts, workloads.Study.stages
    monkeypatch.setattr(corpus, "LABELLED", ["la"])
    monkeypatch.setattr(completion, "complete_links", lambda *a, **k: seen.append("links") or complete(*a, **k))
    monkeypatch.setattr(knowledge, "word_counts", lambda articles: seen.append("words") or count(articles))
    monkeypatch.setattr(workloads.Study, "stages", lambda self, cfg, context="sibling": seen.append(cfg.stages) or stages(self, cfg, context))
    rows = {r.method: r.f1 for r in workloads.w41_ablations(spark, "/root/testdata/sf0.001").filter("query_id IS NULL").collect()}
    assert set(rows) == {"stages (1,)", "stages (1, 2)", "stages (1, 2, 3)", "stages (2,)", "stages (2, 3)", "no url filter", "no query context", "seed links only", "no list rule"}
    assert seen.count("links") == seen.count("words") == 1
    assert sorted(x for x in seen if isinstance(x, tuple)) == [(1, 2, 3)] * 5 + [(2, 3)]


def test_dense_links_compare_all_pairs_by_blocks(spark):
    from sensegroup.operators import similarity

    rng = np.random.default_rng(5)
    x = rng.normal(size=(90, 6))
    x[40:60] = x[40]  # copies
    x[7] = 0
    rows = [(i % 3, i, x[i].tolist()) for i in range(90)] + [(1, 100, None), (1, 101, [float("nan")] * 6), (5, 200, [1.0] * 6), (None, 300, [1.0] * 6)]
    features = spark.createDataFrame(rows, "query_id long, item_id long, vector array<double>")
    made = [sorted(similarity.dense_links(features, 0.8, block).collect()) for block in (1000, 7)]
    pairs = {(r.i, r.j): r.sim for r in similarity.dense_pairs(features).collect() if r.j < 100 and r.sim is not None}
    both = pairs | {(j, i): s for (i, j), s in pairs.items()}
    lowest = {r[1]: r[1] for r in rows if r[0] is not None}
    for _ in rows:
        for (i, j), s in both.items():
            if s >= 0.8:
                lowest[i] = min(lowest[i], lowest[j])
    for found in made:
        assert [r.item_id for r in sorted(found, key=lambda r: r.item_id)] == sorted(lowest)
        for r in found:
            mine = {j: s for (i, j), s in both.items() if i == r.item_id}
            best = max(mine, key=lambda j: (round(mine[j], 9), -j), default=None)
            assert (r.cluster_id, r.n_links, r.nearest) == (lowest[r.item_id], sum(s >= 0.8 - 1e-12 for s in mine.values()), best)
            assert r.sim is None if best is None else abs(r.sim - mine[best]) < 1e-8


def test_shared_inputs_of_a_study_are_made_once_by_threads(spark):
    import time

    from sensegroup.plans import workloads

    class Slow(workloads.Study):
        @workloads.once
        def links(self):
            seen.append(1)
            time.sleep(0.2)
            return len(seen)

    seen, study = [], Slow(spark, "/root/testdata/sf0.001", lambda: seen.append("queries"))
    assert seen == []  # queries wait until they are asked for, so that they can go beside the base
    assert workloads.side_by_side(*[lambda: study.links] * 4) == [1] * 4 and study.queries is None and seen == [1, "queries"]


def test_stages_of_orders_by_blocks_are_those_of_one_query_at_a_time(spark, monkeypatch):
    from pyspark.sql import Window

    from sensegroup.config import RunConfig
    from sensegroup.operators import batches, tri_stage
    from sensegroup.plans import queries
    from sensegroup.sources.tables import load, settle

    at = "/root/testdata/sf0.001"
    made = {r.item_id: (r.query_id, r.cluster_1, r.cluster_2, r.cluster_3) for r in queries._order_blocks(spark, at, 3).collect()}
    items, vectors, _ = queries._twin(spark, at)
    vectors, lines = settle(vectors, "orders"), load(spark, at, "lineitem")
    tags = vectors.join(lines.filter("l_linestatus = 'F'").select(F.col("l_orderkey").alias("item_id"), F.col("l_partkey").alias("concept_id")).distinct(), ["item_id", "concept_id"], "left_semi")
    sold = lines.groupBy(F.col("l_partkey").alias("concept_id"), F.col("l_suppkey").alias("neighbour")).agg(F.count("*").alias("n"))
    neighbours = sold.withColumn("out_degree", F.count("*").over(Window.partitionBy("concept_id")))
    want = {}
    for r in tri_stage.tri_stage(items, tags, vectors, neighbours, None, RunConfig(tag_sim=0.3, text_sim=0.1, expand_sim=0.1)).collect():
        want.setdefault(r.item_id, [r.query_id, 0, 0, 0])[r.stage] = r.cluster_id
    assert made == {k: tuple(v) for k, v in want.items()} and len({v[3] for v in made.values()}) < len({v[1] for v in made.values()})
    monkeypatch.setattr(tri_stage, "tri_stage", lambda *_, **__: 1 / 0)  # vectors and expanded vectors of all orders as tables
    assert len(queries.w11_stages(spark, at).collect()) == 6
    lists = [[5, 1, 70000], [], [-3, None, 2**62, -(2**62)], [None]]
    packed = batches.packed_lists(spark.createDataFrame(list(enumerate([1] * 4)), "concept_id long, df long").join(spark.createDataFrame(list(enumerate(lists)), "concept_id long, neighbours array<long>"), "concept_id").coalesce(1))
    table = packed.orderBy("concept_id").toArrow()
    many, values = batches._unpacked(np.array([2, 0, 3, 1]), *batches._bytes(table.column("packed")))
    assert many.tolist() == [3, 3, 0, 0] and values.tolist() == [-(2**62), -3, 2**62, 1, 5, 70000]
    assert table.column("itself").to_pylist() == [False, False, True, True] and table.column("degree").to_pylist() == [3, 0, 4, 1]


def test_the_protocol_makes_the_first_stage_once_for_all_thresholds(spark, monkeypatch):
    from sensegroup.operators import corpus, hac, tri_stage
    from sensegroup.plans import workloads

    seen, cluster, sense = [], hac.hac, corpus.sense_queries
    monkeypatch.setattr(corpus, "LABELLED", ["la"])
    monkeypatch.setattr(corpus, "sense_queries", lambda *a: sense(*a).orderBy("labelled", "query_id").limit(4))
    for module in (hac, tri_stage):
        monkeypatch.setattr(module, "hac", lambda *a, **k: seen.append(a[3] if len(a) > 3 else "words") or cluster(*a, **k))
    rows = workloads.w2_protocol(spark, "/root/testdata/sf0.001", [0.01, 0.05, 0.1]).collect()
    assert sum(r.role == "tuned" for r in rows) == 9
    assert seen.count("average") == 2 and seen.count("words") == 1  # once outside and once on the labelled; the grid of words is one dendrogram
    assert seen.count("profile") == 2 * (3 + 1)
