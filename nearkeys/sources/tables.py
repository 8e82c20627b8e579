"""Reading and writing the engine's tables: explicit schemas, bucketed and partitioned index sinks, deltas."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from nearkeys.functions.bits import Part, hamming
from nearkeys.operators import multiindex

KEYS = T.StructType([T.StructField("key_id", T.LongType()), T.StructField("key", T.LongType())])
QUERIES = T.StructType([T.StructField("query_id", T.LongType()), T.StructField("qkey", T.LongType()), T.StructField("kind", T.StringType())])
POSTINGS = T.StructType([T.StructField("part", T.IntegerType()), T.StructField("config", T.LongType()), T.StructField("key_id", T.LongType()), T.StructField("key", T.LongType())])
ANSWERS = T.StructType([T.StructField(n, T.LongType()) for n in ("query_id", "key_id", "key")] + [T.StructField("dist", T.IntegerType())])
DOCUMENTS = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("text", T.StringType()), T.StructField("lang", T.StringType()), T.StructField("source", T.StringType()), T.StructField("n_chars", T.LongType())])


def scan(spark: SparkSession, path: str, schema: T.StructType, *, format: str = "parquet", columns: list[str] | None = None, **options) -> DataFrame:
    """Read with a declared schema (nothing is inferred); only ``columns`` reach the scan."""
    df = spark.read.format(format).schema(schema).options(**options).load(path)
    return df.select(*columns) if columns else df


def write(df: DataFrame, path: str, *, format: str = "parquet", partition_by: list[str] | None = None, mode: str = "error", **options) -> None:
    out = df.write.format(format).mode(mode).options(**options)
    (out.partitionBy(*partition_by) if partition_by else out).save(path)


def write_partitioned(postings: DataFrame, path: str) -> None:
    """One folder per part, sorted by configuration, so scans prune parts and skip row groups."""
    postings.repartitionByRange("part", "config").sortWithinPartitions("part", "config").write.partitionBy("part").parquet(path)


class SegmentedIndex:
    """Base index with delta segments: a batch is appended as postings, and compaction merges all into one.

    A key may lie in several segments until a compaction, which drops repeats, writes a new base beside the old
    one and switches to it.  A search reads the segments as they are and drops repeats among its answers.
    """

    def __init__(self, spark: SparkSession, folder: str, index: list[Part]):
        self.spark, self.folder, self.index, self.segments, self.count = spark, folder.rstrip("/"), index, [], 0

    def _path(self, label: str) -> str:
        self.count += 1
        return f"{self.folder}/{label}-{self.count:06d}"

    def append(self, keys: DataFrame) -> str:
        path = self._path("delta")
        multiindex.postings(keys, self.index).write.parquet(path)
        self.segments.append(path)
        return path

    def postings(self) -> DataFrame:
        if not self.segments:
            return self.spark.createDataFrame([], POSTINGS)
        return self.spark.read.schema(POSTINGS).parquet(*self.segments)

    def search(self, queries: DataFrame, *, k: int) -> DataFrame:
        """``(query_id, key_id, key, dist)``; the index is not shuffled to find repeats, only answers are."""
        dist = hamming("key", "qkey")
        rows = self.postings().join(multiindex.probes(queries, self.index), ["part", "config"]).filter(dist <= k)
        rows = rows.filter(F.col("part") == multiindex.first_finder(self.index, F.col("key"), F.col("qkey")))
        found = rows.select("query_id", "key_id", "key", dist.alias("dist"))
        return found if len(self.segments) < 2 else found.dropDuplicates(["query_id", "key_id"])

    def keys(self) -> DataFrame:
        found = self.postings().filter(F.col("part") == 0).select("key_id", "key")
        return found if len(self.segments) < 2 else found.distinct()

    def compact(self) -> str:
        path = self._path("base")
        self.postings().distinct().repartitionByRange("part", "config").sortWithinPartitions("part", "config").write.parquet(path)
        self.segments = [path]
        return path
