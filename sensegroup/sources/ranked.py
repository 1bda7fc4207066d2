"""A data source: spark.read.format('ranked_results').option('path', folder).load().

The folder holds result lists as :func:`write_ranked` leaves them, a file for
each bucket of queries. Filters on query_id choose the files, filters on rank
stop the reading early.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, Filter, InputPartition, LessThan, LessThanOrEqual

SCHEMA = "query_id long, query string, page_id long, hits long, rank int"
BUCKETS = 16


def write_ranked(results: DataFrame, path: str) -> None:
    """JSON lines, partitioned by a bucket of the query, in the order of rank."""
    from pyspark.sql import functions as F

    rows = results.select("query_id", "query", "page_id", F.col("hits").cast("long").alias("hits"), "rank").withColumn("bucket", F.col("query_id") % BUCKETS)
    rows.repartition("bucket").sortWithinPartitions("bucket", "query_id", "rank").write.mode("overwrite").partitionBy("bucket").json(path)


class BucketPartition(InputPartition):
    def __init__(self, bucket: int):
        self.bucket = bucket


class RankedReader(DataSourceReader):
    def __init__(self, path: str):
        self.path, self.query_id, self.most = path, None, None

    def pushFilters(self, filters: list[Filter]) -> Iterable[Filter]:
        for f in filters:
            if isinstance(f, EqualTo) and f.attribute == ("query_id",):
                self.query_id = f.value
            elif isinstance(f, LessThanOrEqual) and f.attribute == ("rank",):
                self.most = f.value
            elif isinstance(f, LessThan) and f.attribute == ("rank",):
                self.most = f.value - 1
            else:
                yield f

    def partitions(self) -> list[BucketPartition]:
        if self.query_id is not None:
            return [BucketPartition(self.query_id % BUCKETS)]
        return [BucketPartition(b) for b in range(BUCKETS)]

    def read(self, partition: BucketPartition) -> Iterator[tuple]:
        import json

        from pyarrow import fs

        system, root = fs.FileSystem.from_uri(self.path) if "://" in self.path else (fs.LocalFileSystem(), self.path)
        folder = fs.FileSelector(f"{root}/bucket={partition.bucket}", allow_not_found=True)
        for file in sorted((f.path for f in system.get_file_info(folder) if f.path.endswith(".json"))):
            for line in system.open_input_stream(file).read().decode().splitlines():
                row = json.loads(line)
                if (self.query_id is None or row["query_id"] == self.query_id) and (self.most is None or row["rank"] <= self.most):
                    yield row["query_id"], row["query"], row["page_id"], row["hits"], row["rank"]


class RankedResults(DataSource):
    @classmethod
    def name(cls) -> str:
        return "ranked_results"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> RankedReader:
        return RankedReader(self.options["path"])


def register(spark: SparkSession) -> None:
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(RankedResults)
