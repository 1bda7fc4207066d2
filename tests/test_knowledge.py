import math

from sensegroup.operators import completion, knowledge, linking, url_filter
from sensegroup.plans import workloads

LINKS = "article_id long, surface string, concept_id long, n long, round int"


def test_weights(spark):
    links = [(a, "x", 1, 1, 0) for a in (1, 2)] + [(a, "y", 2, 1, 0) for a in range(4)] + [(a, "z", 3, 1, 0) for a in range(8)]
    links = spark.createDataFrame(links, LINKS)
    cf = spark.createDataFrame([(0, 0, c, 3.0) for c in (1, 2, 3)], "query_id long, item_id long, concept_id long, cf double")
    got = {r.concept_id: round(r.weight, 6) for r in linking.cf_idf(cf, linking.idf_of(links, 8)).collect()}
    assert got == {1: 4.158883, 2: 2.079442}
    for mode in ("exact", "two_level", "hll"):
        assert {r.concept_id: r.df for r in knowledge.concept_df(links, mode).collect()} == {1: 2, 2: 4, 3: 8}
    assert knowledge.concept_idf(knowledge.concept_df(links), 8).filter("concept_id = 3").first().idf == 0


def test_completion_follows_context_is_monotone_and_ends(spark):
    kb = spark.createDataFrame([(1, 1, "s", "en"), (2, 2, "s", "en"), (3, 3, "c", "en"), (4, 4, "d", "en")], "article_id long, concept_id long, surface string, lang string")
    seeds = [(10, "s", 1, 1, 0), (11, "s", 1, 1, 0), (12, "s", 1, 1, 0), (13, "s", 2, 1, 0), (13, "c", 3, 1, 0), (13, "d", 4, 1, 0), (20, "c", 3, 1, 0), (20, "d", 4, 1, 0)]
    links = spark.createDataFrame(seeds, LINKS)
    articles = spark.createDataFrame([(20, "en", "s c d"), (30, "en", "s alone")], "article_id long, lang string, text string")
    done = completion.complete_links(articles, kb, links, theta=0.1)
    new = {(r.article_id, r.surface): r.concept_id for r in done.filter("round > 0").collect()}
    assert new == {(20, "s"): 2, (30, "s"): 1}
    assert done.filter("round = 0").count() == len(seeds)
    again = completion.complete_links(articles, kb, done, theta=0.1)
    assert again.count() == done.count()


def test_mentions_senses_and_bags(spark):
    kb = spark.createDataFrame([(1, 1, "new york", "en"), (2, 2, "york", "en"), (3, 3, "york", "fr"), (4, 4, "new york city", "en")], "article_id long, concept_id long, surface string, lang string")
    items = spark.createDataFrame([(0, 5, "Old York, new york city and New York"), (0, 6, None)], "query_id long, item_id long, text string")
    found = linking.detect_mentions(items, kb, max_words=3)
    assert sorted((r.pos, r.surface) for r in found.collect()) == [(1, "york"), (2, "new york city"), (6, "new york")]
    assert [(r.pos, r.surface) for r in linking.detect_mentions(items, kb, 1).orderBy("pos").collect()] == [(1, "york"), (3, "york"), (7, "york")]
    links = spark.createDataFrame([(9, "york", 3, 2, 0), (8, "york", 2, 1, 0)], LINKS)
    pick = lambda m: linking.link_mentions(found, kb, links, m).filter("surface = 'york'").first().concept_id
    assert pick("prior") == 3 and pick("first") == 2 and pick("context") == 3
    bag = linking.concept_frequency(linking.bag_of_concepts(found, kb, "all"))
    assert {r.concept_id: r.cf for r in bag.collect()} == {1: 1.0, 2: 0.5, 3: 0.5, 4: 1.0}
    total = linking.concept_frequency(linking.bag_of_concepts(found, kb), "relative")
    assert math.isclose(sum(r.cf for r in total.collect()), 1.0)


def test_concatenation_adds_weights(spark):
    kb = spark.createDataFrame([(i, i, f"word{chr(97 + i)}", "en") for i in range(5)], "article_id long, concept_id long, surface string, lang string")
    links = spark.createDataFrame([(i, f"word{chr(97 + i)}", i, 1, 0) for i in range(5)], LINKS)
    texts = ["worda wordb worda", "wordc worda"]
    items = spark.createDataFrame([(0, i, t) for i, t in enumerate([*texts, " ".join(texts)])], "query_id long, item_id long, text string")
    rows = linking.conceptualize(items, kb, links, 5).collect()
    w = {(r.item_id, r.concept_id): r.weight for r in rows}
    for c in range(3):
        assert math.isclose(w.get((0, c), 0) + w.get((1, c), 0), w[2, c])


def test_url_filter_on_held_out_words(spark):
    documents = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    words = workloads.word_sample(knowledge.collapsed(documents)).cache()
    train, held = words.filter("crc32(token) % 5 > 0"), words.filter("crc32(token) % 5 = 0")
    noise = url_filter.noise_tokens(spark, 3000)
    for kind in ("bigram_nb", "logreg"):
        model = url_filter.train_url_filter(train, noise.limit(2000), kind)
        good = url_filter.filter_url_tokens(model, held).agg({"keep": "count"}).first()[0]
        kept = url_filter.filter_url_tokens(model, held).filter("keep").count()
        fresh = spark.range(500).selectExpr("substr(md5(concat('other', id)), 1, 8) AS token")
        wrong = url_filter.filter_url_tokens(model, fresh).filter("keep").count()
        assert kept / good > 0.9 and wrong / 500 < 0.1, (kind, kept / good, wrong)


def test_completion_reaches_every_sense_and_rejects_weak_ones(spark):
    kb = spark.createDataFrame([(i, i, "s", "en") for i in range(1, 9)] + [(20, 20, "c", "en"), (21, 21, "d", "en")], "article_id long, concept_id long, surface string, lang string")
    seeds = [(100, "s", 8, 1, 0), (100, "c", 20, 1, 0), (100, "d", 21, 1, 0), (200, "c", 20, 1, 0), (200, "d", 21, 1, 0)] + [(110 + i, "s", i, 2, 0) for i in range(1, 8)]
    articles = spark.createDataFrame([(200, "en", "s c d"), (300, "en", "s alone")], "article_id long, lang string, text string")
    links = spark.createDataFrame(seeds, LINKS)
    done = completion.complete_links(articles, kb, links)
    # the eighth sense by prior is the context's; without context no share of eight reaches theta
    assert {(r.article_id, r.surface): r.concept_id for r in done.filter("round > 0").collect()} == {(200, "s"): 8}


def test_studies_complete_links_in_full(spark):
    study = workloads.Study(spark, "/root/testdata/sf0.001")
    full = completion.complete_links(study.articles, study.kb, knowledge.seed_links(study.articles, study.kb))
    assert sorted(study.links.collect()) == sorted(full.collect())


def test_near_counts_equal_a_join(spark):
    articles, kb = knowledge.text_kb(spark, "/root/testdata/sf0.001")
    links = knowledge.seed_links(articles, kb).cache()
    candidates = completion.mentions(articles, kb).join(kb.select("surface", "concept_id"), "surface").select("article_id", "concept_id").cache()
    linked = {}
    for r in links.collect():
        linked.setdefault(r.article_id, set()).add(r.concept_id)
    together = {(c, o) for held in linked.values() for c in held for o in held if c != o}
    want = {(r.article_id, r.concept_id): n for r in candidates.collect() if (n := sum((r.concept_id, o) in together for o in linked.get(r.article_id, ())))}
    assert want and {(r.article_id, r.concept_id): r.near for r in completion.near_counts(candidates, links).collect()} == want


def test_titles_and_seed_links_come_from_the_whole_first_line(spark):
    filler = " ".join("ab" for _ in range(80))
    documents = spark.createDataFrame([(1, f"{filler} kiwi\nbody one", "en"), (2, f"{filler} kiwi\nbody two", "en"), (3, "pear\nbody kiwi", "en")], "doc_id long, text string, lang string")
    kb = knowledge.build_articles(documents)
    assert {(r.article_id, r.surface) for r in kb.collect()} == {(1, "kiwi"), (2, "kiwi")}
    assert {(r.article_id, r.concept_id) for r in knowledge.seed_links(knowledge.collapsed(documents), kb).collect()} == {(1, 1), (2, 2)}
