"""Element stores: by tag, by value, bucketed by document; zone maps; result sinks; streams of files."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


def write_elements(df: DataFrame, path: str, layout: str = "tag") -> None:
    """The tag index: a folder for each tag, rows sorted by document and start, so that a scan reads only its tags."""
    if layout != "tag":
        raise ValueError("a path takes the layout tag; write_bucketed makes a table")
    df.repartition("tag", F.pmod(F.xxhash64("doc_id"), F.lit(64))).sortWithinPartitions("tag", "doc_id", "start").write.mode("overwrite").partitionBy("tag").parquet(path)


def write_bucketed(df: DataFrame, table: str, buckets: int, path: str | None = None) -> None:
    """A table bucketed and sorted by document: sweeps over it need no exchange."""
    writer = df.write.mode("overwrite").format("parquet").bucketBy(buckets, "doc_id").sortBy("doc_id", "start")
    (writer.option("path", path) if path else writer).saveAsTable(table)


def write_value_index(df: DataFrame, path: str, parts: int | None = None, bloom_values: int | None = None) -> None:
    """The value index: rows ranged and sorted by tag, value, document and start, so that row groups are skipped by value.

    With `bloom_values`, the distinct values expected in a row group, each row group whose values have
    outgrown the dictionary bears a bloom filter, by which lookups of absent values skip it.
    """
    keys = ["tag", "value", "doc_id", "start"]
    ranged = df.repartitionByRange(parts, *keys) if parts else df.repartitionByRange(*keys)
    writer = ranged.sortWithinPartitions(*keys).write.mode("overwrite")
    if bloom_values:
        writer = writer.option("parquet.bloom.filter.enabled#value", "true").option("parquet.bloom.filter.expected.ndv#value", str(bloom_values))
    writer.parquet(path)


def read_elements(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)


def append_elements(path: str):
    """A foreachBatch function that appends a stream's elements to the tag store; a batch that comes twice is written once."""

    def write(batch: DataFrame, batch_id: int) -> None:
        batch.withColumn("batch", F.lit(batch_id)).write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("batch", "tag").parquet(path)

    return write


def write_matches(df: DataFrame, path: str, mode: str = "overwrite", batch_id: int | None = None) -> None:
    """Matches as Parquet; with a batch number that batch alone is replaced, so that a retry leaves no copy."""
    if batch_id is None:
        df.write.mode(mode).parquet(path)
    else:
        df.withColumn("batch", F.lit(batch_id)).write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("batch").parquet(path)


def run_noop(df: DataFrame) -> None:
    """Runs the whole plan and keeps nothing: for timing."""
    df.write.format("noop").mode("overwrite").save()


EVENTS = T.StructType([T.StructField("event_id", T.LongType()), T.StructField("ts", T.TimestampNTZType()), T.StructField("user_id", T.LongType()), T.StructField("event_type", T.StringType()), T.StructField("value", T.DoubleType()), T.StructField("props", T.StringType())])


def stream_events(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    """Event files as a stream; ts becomes a timestamp with zone, as watermarks ask for."""
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))
