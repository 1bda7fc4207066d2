"""Knowledge bases: articles with titles, senses, links, document frequencies, priors and neighbours."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.text import tokens
from ..sources.tables import load

TITLE_LETTERS, LEAST_DF, MOST_DF = 4, 2, 50


def collapsed(documents: DataFrame) -> DataFrame:
    """article_id, lang, text: equal texts are one article, that of the smallest id. The group key is a digest, so texts are not compared row by row."""
    keyed = documents.filter("text IS NOT NULL").select("doc_id", "lang", "text", F.sha2("text", 256).alias("digest"))
    first = keyed.groupBy("digest").agg(F.min("doc_id").alias("article_id"))
    return keyed.join(first, (keyed.doc_id == first.article_id) & (keyed.digest == first.digest)).select("article_id", "lang", "text")


def first_line(articles: DataFrame, head: int | None = None) -> DataFrame:
    """article_id, lang, word for the words of every article's first line, or for its first ``head`` words."""
    words = tokens(F.split("text", "\n")[0])
    words = F.slice(words, 1, head) if head else words
    return articles.select("article_id", "lang", F.explode(words).alias("word"))


def build_articles(documents: DataFrame, sense_grain: str = "article", head: int | None = None) -> DataFrame:
    """article_id, concept_id, surface, lang of every article that gets a title.

    The title is the most frequent word (by documents, then by text) of the
    first line that is long enough and neither unique nor common. With
    ``sense_grain='lang'`` a surface has one concept for each language.
    """
    articles = collapsed(documents)
    words = articles.select("article_id", F.explode(F.array_distinct(tokens(F.col("text")))).alias("surface"))
    return titled_articles(articles, words, sense_grain, head)


def word_counts(articles: DataFrame) -> DataFrame:
    """article_id, surface, n: how often an article holds a word. Texts are dealt out, not words, of which there are many more."""
    words = articles.repartition("article_id").select("article_id", F.explode(tokens(F.col("text"))).alias("surface"))
    return words.groupBy("article_id", "surface").agg(F.count("*").alias("n"))


def titled_articles(articles: DataFrame, words: DataFrame, sense_grain: str = "article", head: int | None = None) -> DataFrame:
    """The titles of :func:`build_articles`, of articles whose distinct words (article_id, surface) are known."""
    n = articles.count()
    df = words.groupBy(F.col("surface").alias("word")).agg(F.count("*").alias("df"))
    fit = df.filter(F.col("df").between(LEAST_DF, max(MOST_DF, n // 20)) & (F.length("word") >= TITLE_LETTERS))
    titled = first_line(articles, head).join(fit, "word").groupBy("article_id", "lang").agg(F.max(F.struct("df", "word")).alias("t"))
    named = titled.select("article_id", F.col("article_id").alias("concept_id"), F.col("t.word").alias("surface"), "lang")
    if sense_grain == "lang":
        named = named.withColumn("concept_id", F.min("article_id").over(Window.partitionBy("surface", "lang")))
    return named


def polysemy(kb: DataFrame) -> DataFrame:
    return kb.groupBy("surface").agg(F.countDistinct("concept_id").alias("n_senses"))


def sense_dictionary(kb: DataFrame) -> DataFrame:
    return kb.groupBy("surface").agg(F.countDistinct("concept_id").alias("n_senses"), F.array_sort(F.collect_set("concept_id")).alias("senses"))


def seed_links(articles: DataFrame, kb: DataFrame, head: int | None = None) -> DataFrame:
    """article_id, surface, concept_id, n, round: titles that stand in an article's first line.

    Of several senses the article's own comes first, then those of its language, then the smaller id.
    """
    heads = first_line(articles, head).select("article_id", "lang", "word").distinct()
    # one candidate of each kind is enough, so a head word never meets all senses of a surface
    own = kb.filter("article_id = concept_id").select("article_id", F.col("surface").alias("word"), F.col("concept_id").alias("own")).distinct()
    near = kb.filter("lang IS NOT NULL").groupBy("lang", F.col("surface").alias("word")).agg(F.min("concept_id").alias("near"))
    least = kb.groupBy(F.col("surface").alias("word")).agg(F.min("concept_id").alias("least"))
    best = heads.join(least, "word").join(near, ["lang", "word"], "left").join(own, ["article_id", "word"], "left")
    return best.select("article_id", F.col("word").alias("surface"), F.coalesce("own", "near", "least").alias("concept_id"), F.lit(1).cast("long").alias("n"), F.lit(0).alias("round"))


def concept_df(links: DataFrame, mode: str = "exact") -> DataFrame:
    """concept_id and df, the number of articles that link to it: exact, in two levels, or by a sketch."""
    if mode == "two_level":
        return links.select("concept_id", "article_id").distinct().groupBy("concept_id").agg(F.count("*").alias("df"))
    count = F.approx_count_distinct("article_id", 0.02) if mode == "hll" else F.countDistinct("article_id")
    return links.groupBy("concept_id").agg(count.alias("df"))


def concept_idf(df: DataFrame, n_articles: int | DataFrame, smooth: bool = False) -> DataFrame:
    """The natural logarithm of articles over document frequency; a concept in all articles gets 0."""
    n = F.lit(n_articles) if isinstance(n_articles, int) else None
    rows = df if n is not None else df.crossJoin(F.broadcast(n_articles.agg(F.count("*").alias("n_articles"))))  # one row
    n = n if n is not None else F.col("n_articles")
    value = F.log((n + 1) / (F.col("df") + 1)) if smooth else F.log(n / F.greatest(F.col("df"), F.lit(1)))
    return rows.select("concept_id", "df", value.alias("idf"))


def link_prior(links: DataFrame) -> DataFrame:
    """surface, concept_id, prior: the share of a surface's links that go to a sense."""
    counts = links.groupBy("surface", "concept_id").agg(F.sum("n").alias("n"))
    return counts.withColumn("prior", F.col("n") / F.sum("n").over(Window.partitionBy("surface"))).select("surface", "concept_id", "prior")


def concept_neighbours(links: DataFrame, kb: DataFrame) -> DataFrame:
    """concept_id, neighbour, n, out_degree: what a concept's own articles link to, itself left out."""
    owned = kb.select("article_id", F.col("concept_id").alias("source"))
    out = links.join(owned, "article_id").filter("source <> concept_id").groupBy("source", "concept_id").agg(F.sum("n").alias("n"))
    return out.select(F.col("source").alias("concept_id"), F.col("concept_id").alias("neighbour"), "n", F.count("*").over(Window.partitionBy("source")).alias("out_degree"))


def relatedness(links: DataFrame, kind: str = "jaccard", n_articles: int | None = None) -> DataFrame:
    """c1 < c2 and rel, from the articles that link to both: Jaccard, or the normalized link distance turned into a similarity.

    This is the whole table of pairs, as large as the articles' link lists squared; what linking needs comes from :func:`relatedness_between`.
    """
    linked = links.select("article_id", "concept_id").distinct()
    return _related(linked, linked, links, kind, n_articles, F.col("c1") < F.col("c2"))


def relatedness_between(links: DataFrame, some: DataFrame, others: DataFrame, kind: str = "jaccard", n_articles: int | None = None) -> DataFrame:
    """c1, c2, rel for the concepts of two tables (concept_id) alone: within each article only their links meet."""
    linked = links.select("article_id", "concept_id").distinct()
    left, right = (linked.join(x.select("concept_id").distinct(), "concept_id", "left_semi").select("article_id", "concept_id") for x in (some, others))
    return _related(left, right, links, kind, n_articles, F.col("c1") != F.col("c2"))


def _related(left: DataFrame, right: DataFrame, links: DataFrame, kind: str, n_articles: int | None, wanted) -> DataFrame:
    df = concept_df(links)
    # frequencies go to the links, not to the pairs, which are many more
    left, right = (side.join(df, "concept_id").withColumnsRenamed({"concept_id": c, "df": d}) for side, c, d in ((left, "c1", "d1"), (right, "c2", "d2")))
    both = left.join(right, "article_id").filter(wanted).groupBy("c1", "c2").agg(F.count("*").alias("both"), F.first("d1").alias("d1"), F.first("d2").alias("d2"))
    if kind == "jaccard":
        rel = F.col("both") / (F.col("d1") + F.col("d2") - F.col("both"))
    else:
        top, low = F.log(F.greatest("d1", "d2")), F.log(F.least("d1", "d2"))
        rel = F.greatest(F.lit(0.0), 1 - (top - F.log("both")) / F.nullif(F.log(F.lit(n_articles)) - low, F.lit(0.0)))
    return both.select("c1", "c2", rel.alias("rel"))


# ---- the three bases ---------------------------------------------------------------------------------------------


def text_kb(spark, sf_dir, head: int | None = None):
    """Articles and titles of the text base, made of ``documents``; titles from whole first lines, or from their first ``head`` words."""
    documents = load(spark, sf_dir, "documents", ["doc_id", "text", "lang"])
    return collapsed(documents), build_articles(documents, head=head)


def benchmark_kb(spark, sf_dir) -> tuple[DataFrame, DataFrame]:
    """The small base, made of ``benchmark`` passages."""
    rows = load(spark, sf_dir, "benchmark", ["item_id", "text"]).select(F.col("item_id").alias("doc_id"), F.lit("en").alias("lang"), "text")
    return collapsed(rows), build_articles(rows)


def order_links(spark, sf_dir) -> DataFrame:
    """The relational base: an order links the parts on its lines; a part's name is the surface."""
    lines = load(spark, sf_dir, "lineitem", ["l_orderkey", "l_partkey"])
    names = load(spark, sf_dir, "part", ["p_partkey", "p_name"])
    counts = lines.groupBy(F.col("l_orderkey").alias("article_id"), F.col("l_partkey").alias("concept_id")).agg(F.count("*").alias("n"))
    return counts.join(names, F.col("concept_id") == F.col("p_partkey")).select("article_id", F.col("p_name").alias("surface"), "concept_id", "n", F.lit(0).alias("round"))
