"""Queries that apply each corpus operator to its whole table, and the SQL that checks them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import byte_repeats, fingerprints, mixing, near_dups, nearest, packing, secrets, toxicity, url_filter, word_repeats
from .common import table


def op1_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    plan = mixing.plan_mix(table(spark, sf_dir, "documents", "doc_id", "text", "source"))
    return plan.select("doc_id", "size", "source_size", "target", "taken")


def op3_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = secrets.scan_secrets(table(spark, sf_dir, "documents", "doc_id", "text"))
    count = lambda k: F.size(F.filter("base_spans", lambda s: s["kind"] == k)).cast("long")
    return found.select(
        "doc_id", *(count(i).alias(f"n_{k}") for i, k in enumerate(secrets.PATTERNS)),
        F.sha2(secrets.written(F.col("base_spans")), 256).alias("base_sha256"), secrets.written(F.col("all_spans")).alias("spans"),
    )


def op2_nearest(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = table(spark, sf_dir, "embeddings", "vec_id", "embedding")
    return nearest.nearest(vectors, vectors.filter("vec_id % 20 = 0"), k=20)


def word_tokenizer() -> str:
    """Path of the public word-level vocabulary."""
    from sensegroup import _tokenizer_assets

    return str(_tokenizer_assets.path("word_bpe_49k.json"))


def op4_pack(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(table(spark, sf_dir, "documents", "doc_id", "text"), word_tokenizer())


def op5_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprints.fingerprint_edits(table(spark, sf_dir, "documents", "doc_id", "text"))


def op6_word_repeats(spark: SparkSession, sf_dir: str) -> DataFrame:
    return word_repeats.remove_repeats(table(spark, sf_dir, "documents", "doc_id", "text"), window=20)


def op7_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents", "doc_id", "text")
    model = toxicity.train(docs, table(spark, sf_dir, "labels", "doc_id", "toxic"))
    scored = toxicity.score_documents(docs, model)
    verdict = (F.col("toxicity") >= toxicity.THRESHOLD).cast("int").alias("predicted")
    return scored.select("doc_id", toxicity.held_out(F.col("doc_id")).alias("held_out"), F.col("toxicity").alias("score"), verdict)


def op8_near_dups(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dups.near_duplicates(table(spark, sf_dir, "documents", "doc_id", "text"), words=3, percent=85)


def op10_byte_repeats(spark: SparkSession, sf_dir: str) -> DataFrame:
    return byte_repeats.remove_repeats(table(spark, sf_dir, "documents", "doc_id", "text"), window=100)


#: host, path and verdict of the rules that the pages are judged by.
URL_RULES = [("net", "/", "block"), ("example.net", "/en/", "allow"), ("example.com", "/de/", "block"), ("org", "/fr/", "allow")]


def op9_urls(spark: SparkSession, sf_dir: str) -> DataFrame:
    rules = spark.createDataFrame(URL_RULES, "rule_host string, rule_path string, verdict string")
    return url_filter.judge_urls(table(spark, sf_dir, "pages", "page_id", "url"), rules)


OP9_SQL = r"""
WITH cut AS (
  SELECT page_id, instr(url, '://') AS mark, substr(url, instr(url, '://') + 3) AS rest FROM pages),
parts AS (
  SELECT page_id, CASE WHEN mark > 0 THEN translate(regexp_extract(rest, '^[^/?#]*'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') ELSE '' END AS host,
    CASE WHEN mark > 0 THEN regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) ELSE '' END AS path
  FROM cut),
rules(rule_host, rule_path, verdict) AS (VALUES ('net', '/', 'block'), ('example.net', '/en/', 'allow'), ('example.com', '/de/', 'block'), ('org', '/fr/', 'allow')),
judged AS (
  SELECT page_id, coalesce(host, '') AS host, coalesce(path, '') AS path,
    (SELECT max_by(rule_host || rule_path || ' ' || verdict, length(rule_host || rule_path)) FROM rules
     WHERE (host = rule_host OR ends_with(host, '.' || rule_host)) AND starts_with(path, rule_path)) AS won
  FROM parts)
SELECT page_id, host, path, split_part(won, ' ', 1) AS rule, coalesce(split_part(won, ' ', 2), 'allow') AS verdict FROM judged
"""


OP6_SQL = r"""
WITH split AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS ws FROM documents),
windows AS (
  SELECT doc_id, i, md5(array_to_string(ws[i : i + 19], ' ')) AS h FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - 18)) AS i FROM split WHERE len(ws) >= 20)),
firsts AS (SELECT h, min(doc_id * 4294967296::HUGEINT + i) AS first FROM windows GROUP BY h HAVING count(*) > 1),
gone AS (
  SELECT DISTINCT doc_id, i + k AS at FROM (SELECT doc_id, i FROM windows JOIN firsts USING (h) WHERE doc_id * 4294967296::HUGEINT + i > first), range(20) t(k)),
words AS (SELECT doc_id, unnest(ws) AS word, unnest(range(1, len(ws) + 1)) AS at FROM split),
kept AS (
  SELECT w.doc_id, string_agg(w.word, ' ' ORDER BY w.at) FILTER (g.at IS NULL) AS text, count(g.at) AS n_removed
  FROM words w LEFT JOIN gone g ON w.doc_id = g.doc_id AND w.at = g.at GROUP BY w.doc_id)
SELECT s.doc_id, len(s.ws) AS n_words, coalesce(k.n_removed, 0) AS n_removed, sha256(coalesce(k.text, '')) AS kept_sha256
FROM split s LEFT JOIN kept k USING (doc_id)
"""

OP8_SQL = r"""
WITH RECURSIVE split AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws FROM documents),
shingles AS MATERIALIZED (
  SELECT DISTINCT doc_id, md5(array_to_string(ws[i : i + 2], ' ')) AS h
  FROM (SELECT doc_id, ws, unnest(range(1, greatest(len(ws) - 1, 2))) AS i FROM split WHERE len(ws) > 0)),
sizes AS MATERIALIZED (SELECT doc_id, count(*) AS n FROM shingles GROUP BY doc_id),
links AS MATERIALIZED (
  SELECT a, b FROM (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS common FROM shingles x JOIN shingles y ON x.h = y.h AND x.doc_id < y.doc_id GROUP BY ALL)
  JOIN sizes s ON s.doc_id = a JOIN sizes t ON t.doc_id = b WHERE 100 * common >= 85 * (s.n + t.n - common)),
ways AS MATERIALIZED (SELECT a, b FROM links UNION ALL SELECT b, a FROM links),
reach(doc_id, other) AS (SELECT doc_id, doc_id FROM sizes UNION SELECT r.doc_id, w.b FROM reach r JOIN ways w ON r.other = w.a),
least AS (SELECT doc_id, min(other) AS component_id FROM reach GROUP BY doc_id)
SELECT d.doc_id, coalesce(n, 0) AS n_shingles, coalesce(component_id, d.doc_id) AS component_id, coalesce(component_id, d.doc_id) = d.doc_id AS kept
FROM documents d LEFT JOIN sizes USING (doc_id) LEFT JOIN least USING (doc_id)
"""


def queries() -> dict:
    return {
        "op1_mix": op1_mix, "op2_nearest": op2_nearest, "op3_secrets": op3_secrets, "op4_pack": op4_pack, "op5_fingerprints": op5_fingerprints,
        "op6_word_repeats": op6_word_repeats, "op7_toxicity": op7_toxicity, "op8_near_dups": op8_near_dups, "op9_urls": op9_urls, "op10_byte_repeats": op10_byte_repeats,
    }


def oracle_sql() -> dict:
    return {"op1_mix": mixing.ORACLE, "op6_word_repeats": OP6_SQL, "op8_near_dups": OP8_SQL, "op9_urls": OP9_SQL}
