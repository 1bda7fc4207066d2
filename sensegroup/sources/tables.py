"""Reading and writing tables, with checked schemas."""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.text import tokens

#: Buckets that results, vectors and knowledge bases are partitioned into on disk.
BUCKETS = 64


def require_columns(df: DataFrame, names: set[str] | list[str]) -> DataFrame:
    if missing := set(names) - set(df.columns):
        raise ValueError(f"columns are missing: {sorted(missing)}; there are {df.columns}")
    return df


def load(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None, where: Column | str | None = None) -> DataFrame:
    """One table, read once, with pruned columns and pushed filters."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    df = df.filter(where) if where is not None else df
    return require_columns(df, columns).select(*columns) if columns else df


def shared_dir(spark: SparkSession) -> str:
    """The folder in spark.checkpoint.dir; a local session may do without, a cluster may not."""
    at = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    master = spark.sparkContext.master
    if not at and master != "local" and not master.startswith("local["):
        raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
    return at or "file:///tmp/checkpoints/sensegroup"


def settle(df: DataFrame, name: str) -> DataFrame:
    """Writes a table in the shared folder and reads it again, so later steps neither repeat nor lose it."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    jpath = spark._jvm.org.apache.hadoop.fs.Path(path)
    jpath.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(jpath)
    return spark.read.schema(df.schema).parquet(path)


def read_table(spark: SparkSession, path: str, fmt: str, schema=None) -> DataFrame:
    reader = spark.read.format(fmt)
    reader = reader.option("header", True) if fmt == "csv" else reader
    return (reader.schema(schema) if schema else reader).load(path)


def write_table(df: DataFrame, path: str, fmt: str) -> None:
    (df.write.option("header", True) if fmt == "csv" else df.write).format(fmt).mode("overwrite").save(path)


def read_html_dir(spark: SparkSession, path: str) -> DataFrame:
    """page_id, url and html of a folder of HTML files, one page each; the id is a hash of the file's name."""
    files = spark.read.format("binaryFile").option("pathGlobFilter", "*.htm*").load(path)
    return files.select(F.xxhash64("path").alias("page_id"), F.col("path").alias("url"), F.decode("content", "UTF-8").alias("html"))


def query_bucket(query: Column) -> Column:
    return F.pmod(F.xxhash64(query), F.lit(BUCKETS)).cast("int")


def write_vectors(df: DataFrame, path: str, key: str = "query_id") -> None:
    """Vectors partitioned by a bucket of the query, sorted within, so one query reads one folder."""
    bucketed = df.withColumn("bucket", query_bucket(F.col(key)))
    bucketed.repartition("bucket").sortWithinPartitions("bucket", key).write.mode("overwrite").partitionBy("bucket").parquet(path)


def read_vectors(spark: SparkSession, path: str, query_id: int | None = None) -> DataFrame:
    df = spark.read.parquet(path)
    if query_id is not None:
        wanted = spark.range(1).select(query_bucket(F.lit(query_id).cast("long")).alias("b")).first()["b"]
        df = df.filter((F.col("bucket") == wanted) & (F.col("query_id") == query_id))
    return df.drop("bucket")


def read_warc_text(spark: SparkSession, path: str) -> DataFrame:
    """page_id, url and html of text files that hold one record after another, WARC-like: header lines with the
    target address, an empty line, and the page up to the next record. The id is a hash of the address."""
    records = spark.read.option("lineSep", "WARC/1.0").text(path).filter(F.length(F.trim("value")) > 0)
    text = F.regexp_replace("value", "\r\n", "\n")
    url = F.regexp_extract(text, r"(?im)^WARC-Target-URI:\s*(\S+)", 1)
    html = F.regexp_extract(text, r"(?s)\n\n(.*)$", 1)
    return records.select(F.xxhash64(url).alias("page_id"), url.alias("url"), F.regexp_replace(html, r"\s+$", "").alias("html")).filter("url <> ''")


def save_kb(links: DataFrame, table: str, path: str | None = None, buckets: int = BUCKETS) -> None:
    """Links as a table (in the warehouse, or at a path) bucketed and sorted by concept, so that joins and counts by concept need no shuffle."""
    writer = links.repartition(buckets, "concept_id").write.mode("overwrite").bucketBy(buckets, "concept_id").sortBy("concept_id").format("parquet")
    (writer.option("path", path) if path else writer).saveAsTable(table)


def publish_kb(links: DataFrame, path: str, version: int) -> None:
    """A numbered snapshot of the links, and a line in the manifest with its size; older ones stay."""
    links.write.mode("overwrite").parquet(f"{path}/version={version}")
    spark = links.sparkSession
    concepts = F.countDistinct("concept_id") if "concept_id" in links.columns else F.lit(0).cast("long")
    made = spark.read.parquet(f"{path}/version={version}").agg(F.count("*").alias("links"), concepts.alias("concepts"))
    made.select(F.lit(version).alias("of_version"), "links", "concepts").coalesce(1).write.mode("overwrite").json(f"{path}/_manifest/{version}")


def read_manifest(spark: SparkSession, path: str) -> DataFrame:
    """of_version, links, concepts of every snapshot."""
    return spark.read.schema("of_version int, links long, concepts long").json(f"{path}/_manifest/*")


def read_kb(spark: SparkSession, path: str, version: int | None = None) -> DataFrame:
    """One snapshot, by default the newest that the manifest names."""
    version = read_manifest(spark, path).agg(F.max("of_version")).first()[0] if version is None else version
    return spark.read.parquet(f"{path}/version={version}")


def matching(pages: DataFrame, query: str, text: str = "text") -> DataFrame:
    """Pages that hold the word, with the number of hits."""
    return pages.withColumn("hits", F.size(F.filter(tokens(F.col(text)), lambda w: w == query.lower()))).filter("hits > 0")
