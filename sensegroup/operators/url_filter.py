"""A classifier that tells words from random strings in addresses."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.text import char_bigrams


def noise_tokens(spark, n: int, length: int = 8) -> DataFrame:
    """Random-looking strings: beginnings of digests."""
    return spark.range(n).select(F.substring(F.md5(F.concat(F.lit("noise"), F.col("id").cast("string"))), 1, length).alias("token"))


def bigram_model(words: DataFrame, noise: DataFrame) -> DataFrame:
    """bigram, log_odds: smoothed log of how much likelier a pair of characters is in words than in noise."""
    both = words.select("token", F.lit(1).alias("word")).unionByName(noise.select("token", F.lit(0).alias("word")))
    pairs = both.select("word", F.explode(char_bigrams(F.col("token"))).alias("bigram"))
    counts = pairs.groupBy("bigram").agg(F.sum("word").alias("w"), F.sum(1 - F.col("word")).alias("x"))
    totals = counts.agg(F.sum("w").alias("tw"), F.sum("x").alias("tx"), F.count("*").alias("v"))
    odds = F.log((F.col("w") + 1) / (F.col("tw") + F.col("v"))) - F.log((F.col("x") + 1) / (F.col("tx") + F.col("v")))
    return counts.crossJoin(F.broadcast(totals)).select("bigram", odds.alias("log_odds"))  # totals: one row


def score_tokens(tokens: DataFrame, model: DataFrame) -> DataFrame:
    """token, score, keep for distinct tokens: the mean log-odds of the pairs; unknown pairs count 0."""
    one = tokens.select("token").distinct().filter("length(token) > 0")
    pairs = one.select("token", F.explode(char_bigrams(F.col("token"))).alias("bigram"))
    scored = pairs.join(model, "bigram", "left").groupBy("token").agg(F.avg(F.coalesce("log_odds", F.lit(0.0))).alias("score"))
    return scored.withColumn("keep", F.col("score") > 0)


def train_url_filter(words: DataFrame, noise: DataFrame, kind: str = "bigram_nb"):
    """The table of log-odds, or a fitted logistic regression on hashed pairs."""
    if kind == "bigram_nb":
        return bigram_model(words, noise)
    from pyspark.ml import Pipeline
    from pyspark.ml.classification import LogisticRegression
    from pyspark.ml.feature import HashingTF

    rows = words.select("token", F.lit(1.0).alias("label")).unionByName(noise.select("token", F.lit(0.0).alias("label")))
    rows = rows.withColumn("pairs", char_bigrams(F.col("token")))
    return Pipeline(stages=[HashingTF(inputCol="pairs", outputCol="features", numFeatures=4096), LogisticRegression(maxIter=30, regParam=1e-3)]).fit(rows)


def filter_url_tokens(model, tokens: DataFrame) -> DataFrame:
    """token, score, keep."""
    if isinstance(model, DataFrame):
        return score_tokens(tokens, model)
    rows = tokens.select("token").distinct().withColumn("pairs", char_bigrams(F.col("token")))
    return model.transform(rows).select("token", F.col("prediction").alias("score"), (F.col("prediction") > 0.5).alias("keep"))


