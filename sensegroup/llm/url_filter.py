"""URL rules: host-suffix and path-prefix expressions matched by short hash prefixes, then by full digest."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Hexadecimal digits of a digest that the equi-join compares.
PREFIX_HEX = 8


def url_host(url: Column) -> Column:
    """After the first ``://`` up to ``/``, ``?``, ``#`` or the end, A-Z lower-cased; empty without ``://``."""
    return F.coalesce(F.translate(F.regexp_extract(url, r"^(?s:.*?)://([^/?#]*)", 1), UPPER, LOWER), F.lit(""))


def url_path(url: Column) -> Column:
    """After the host up to ``?``, ``#`` or the end; empty without ``://``."""
    return F.coalesce(F.regexp_extract(url, r"^(?s:.*?)://[^/?#]*([^?#]*)", 1), F.lit(""))


def judge_urls(pages: DataFrame, rules: DataFrame, default: str = "allow") -> DataFrame:
    """page_id, host, path, rule and verdict for every row of ``pages`` (page_id, url).

    ``rules`` has rule_host, rule_path and verdict. A rule fits its host and
    every subdomain where the path starts with the rule's path; of several the
    longest wins (host and path together, then the longer host, then the
    smaller text). Host suffixes of as many labels as some rule has are combined
    with path prefixes of such lengths as some rule has, and the digests are
    joined on their first hexadecimal digits. Both sets of lengths are read from
    the rules, bounded by the longest rule, so work grows with a url's length
    and not with its labels times its path.

    Null urls and urls without ``://`` have an empty host and path; they and
    urls with no fitting rule get ``default`` and a null rule. Repeated rows
    stay repeated; other columns of ``pages`` are not read; an empty rule table
    leaves every row at the default.
    """
    named = F.concat("rule_host", "rule_path")
    table = (
        rules.select("rule_host", "rule_path", "verdict").dropna().distinct()
        .withColumns({"rule_name": named, "digest": F.sha2(named, 256)})
        .withColumn("short", F.substring("digest", 1, PREFIX_HEX))
    )
    distinct = lambda c: F.array(*(F.lit(r[0]) for r in table.select(c).distinct().sort(c).collect())).cast("array<int>")
    labels = lambda host: F.length(host) - F.length(F.replace(host, F.lit("."), F.lit(""))) + 1
    depths = F.filter(distinct(labels(F.col("rule_host"))), lambda n: n <= labels(F.col("host")))
    suffixes = F.transform(depths, lambda n: F.call_function("substring_index", F.col("host"), F.lit("."), -n))
    lengths = F.filter(distinct(F.length("rule_path")), lambda n: n <= F.length("path"))
    prefixes = F.transform(lengths, lambda n: F.substring(F.col("path"), F.lit(1), n))
    every = F.flatten(F.transform(suffixes, lambda h: F.transform(prefixes, lambda p: F.concat(h, p))))
    read = pages.select("page_id", url_host(F.col("url")).alias("host"), url_path(F.col("url")).alias("path"))
    keyed = read.select("page_id", "host", "path", F.posexplode_outer(F.array_distinct(every)).alias("at", "expression"))
    hashed = keyed.withColumn("full", F.sha2("expression", 256)).withColumn("start", F.substring("full", 1, PREFIX_HEX))
    hit = (F.col("start") == F.col("short")) & (F.col("full") == F.col("digest")) & (F.col("expression") == F.col("rule_name"))
    order = F.struct(F.length("rule_name").alias("n"), F.length("rule_host").alias("h"), F.col("rule_name").alias("r"))
    best = (
        hashed.join(table, hit, "left")
        .groupBy("page_id", "host", "path")
        .agg(
            F.max_by(F.struct(F.col("rule_name").alias("rule"), "verdict"), order).alias("won"),
            F.count_if(F.coalesce(F.col("at"), F.lit(0)) == 0).alias("copies"),
        )
    )
    return best.select(
        "page_id", "host", "path", F.col("won.rule").alias("rule"), F.coalesce("won.verdict", F.lit(default)).alias("verdict"),
        F.explode(F.sequence(F.lit(1).cast("bigint"), F.col("copies"))).alias("copy"),
    ).drop("copy")
