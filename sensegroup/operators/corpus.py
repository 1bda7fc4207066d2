"""Stand-ins for the crawl: illustrated pages, ambiguous queries, result lists and gold labels."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.text import plain, slug, tokens
from ..sources.tables import load

# The labelled query words.
LABELLED = ["in", "en", "on", "er", "re", "ou", "tion", "es", "des", "la", "un", "que", "eren", "erst"]
N_QUERIES, TOP_K = 56, 100
MIN_PAGES, MIN_SHARE = 3, 0.10


def page_lang(url=None):
    return F.regexp_extract(F.col(url or "url"), r"//[^/]+/(\w+)/", 1)


def page_doc(url=None):
    return F.regexp_extract(F.col(url or "url"), r"//[^/]+/\w+/(\d+)", 1).cast("long")


def article_text(html):
    """The visible text of a page's article."""
    return plain(F.regexp_extract(html, r"(?s)<article>(.*)</article>", 1))


def pages(spark, sf_dir) -> DataFrame:
    """page_id, url, lang, text of the article."""
    read = load(spark, sf_dir, "pages", ["page_id", "url", "html"])
    return read.select("page_id", "url", page_lang().alias("lang"), article_text(F.col("html")).alias("text"))


def images(spark, sf_dir) -> DataFrame:
    """page_id, image_no, src and alt of the image that stands after each page's heading."""
    read = load(spark, sf_dir, "pages", ["page_id", "url", "html"])
    title = plain(F.regexp_extract("html", r"(?s)<h1>(.*?)</h1>", 1))
    site = F.regexp_extract("url", r"^(\w+://[^/]+)", 1)
    src = F.concat(site, F.lit("/media/"), slug(title, 4), F.lit("-"), F.substring(F.md5("url"), 1, 8), F.lit(".jpg"))
    alt = F.array_join(F.slice(tokens(title), 1, 6), " ")
    return read.select("page_id", F.lit(0).alias("image_no"), src.alias("src"), alt.alias("alt"))


def illustrated_pages(spark, sf_dir) -> DataFrame:
    """page_id, url and html with the image put behind the heading."""
    read = load(spark, sf_dir, "pages", ["page_id", "url", "html"])
    tag = F.concat(F.lit('</h1><img src="'), "src", F.lit('" alt="'), "alt", F.lit('">'))
    return read.join(images(spark, sf_dir), "page_id").select("page_id", "url", F.replace("html", F.lit("</h1>"), tag).alias("html"))


def page_words(spark, sf_dir, only: DataFrame | None = None) -> DataFrame:
    """page_id, lang, word and how often the page's article has it; of the words of ``only`` (word), a short list, where it is given."""
    words = pages(spark, sf_dir).select("page_id", "lang", F.explode(tokens(F.col("text"))).alias("word"))
    words = words if only is None else words.join(F.broadcast(only.distinct()), "word", "left_semi")
    return words.groupBy("page_id", "lang", "word").agg(F.count("*").alias("hits"))


def ambiguous_words(spark, sf_dir) -> DataFrame:
    """word, n_pages, n_langs: words that at least two languages use, each on three pages and a tenth of the word's pages at least."""
    by_lang = page_words(spark, sf_dir).groupBy("word", "lang").agg(F.count("*").alias("n"))
    total = F.sum("n").over(Window.partitionBy("word"))
    shares = by_lang.withColumn("n_pages", total).filter((F.col("n") >= MIN_PAGES) & (F.col("n") >= MIN_SHARE * F.col("n_pages")))
    return shares.groupBy("word", "n_pages").agg(F.count("*").alias("n_langs")).filter("n_langs >= 2").select("word", "n_pages", "n_langs")


def sense_queries(spark, sf_dir, n: int = N_QUERIES) -> DataFrame:
    """query_id, query and whether it is labelled: the ambiguous words of most pages."""
    best = ambiguous_words(spark, sf_dir).orderBy(F.desc("n_pages"), "word").limit(n)
    numbered = best.withColumn("query_id", F.row_number().over(Window.orderBy(F.desc("n_pages"), "word")).cast("long") + len(LABELLED) - 1)
    others = numbered.filter(~F.col("word").isin(LABELLED)).select("query_id", F.col("word").alias("query"), F.lit(False).alias("labelled"))
    return labelled_queries(spark).unionByName(others)


def labelled_queries(spark) -> DataFrame:
    rows = ", ".join(f"({i}L, '{w}', true)" for i, w in enumerate(LABELLED))
    return spark.sql(f"SELECT * FROM VALUES {rows} AS t(query_id, query, labelled)")


def result_list(queries: DataFrame, words: DataFrame, k: int = TOP_K) -> DataFrame:
    """query_id, query, page_id, image_no, hits, rank: the pages of most hits, ties to the smaller id."""
    hits = words.join(F.broadcast(queries.select("query_id", "query")), F.col("word") == F.col("query"))
    order = Window.partitionBy("query_id").orderBy(F.desc("hits"), "page_id")
    ranked = hits.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k)
    return ranked.select("query_id", "query", "page_id", F.lit(0).alias("image_no"), "hits", "rank")


def results(spark, sf_dir, queries: DataFrame | None = None, k: int = TOP_K) -> DataFrame:
    queries = queries if queries is not None else labelled_queries(spark)
    return result_list(queries, page_words(spark, sf_dir, queries.select(F.col("query").alias("word"))), k)


def gold(spark, sf_dir, kind: str = "lang") -> DataFrame:
    """page_id and label: the page's language, or the document it was made from."""
    label = {"lang": page_lang(), "doc": page_doc().cast("string")}[kind]
    return load(spark, sf_dir, "pages", ["page_id", "url"]).select("page_id", label.alias("label"))
