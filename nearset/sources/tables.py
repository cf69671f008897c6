"""Reading event tables and logs, and keeping occurrences and patterns."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

EVENT_LOG = "seq_id string, t long, item string, ts timestamp"


def load(spark: SparkSession, folder: str, name: str) -> DataFrame:
    """A table by name; columns are pruned by what reads it."""
    return spark.read.parquet(f"{folder}/{name}.parquet")


def read_events(spark: SparkSession, path: str, fmt: str, schema: str = EVENT_LOG, **options) -> DataFrame:
    """An event log as csv, json (one object per line), parquet or orc, by an explicit schema; or text, one item per line."""
    if fmt == "text":
        return spark.read.text(path).withColumnRenamed("value", "item")
    if fmt not in ("csv", "json", "parquet", "orc"):
        raise ValueError("fmt is csv, json, parquet, orc or text")
    return spark.read.schema(schema).options(**options).format(fmt).load(path)


def save_occurrences(occ: DataFrame, table: str, buckets: int, item: str = "rank") -> None:
    """Occurrences bucketed by item and sorted by stamp: later joins by item need no exchange."""
    occ.write.mode("overwrite").format("parquet").bucketBy(buckets, item).sortBy(item, "t").saveAsTable(table)


def save_patterns(patterns: DataFrame, path: str) -> None:
    """Patterns by size, so that a reader of some sizes skips the others."""
    patterns.write.mode("overwrite").partitionBy("size").parquet(path)


def resume(spark: SparkSession, path: str, max_size: int | None = None) -> DataFrame:
    """Patterns kept by ``save_patterns``, of sizes up to ``max_size``."""
    kept = spark.read.parquet(path)
    return kept.where(kept["size"] <= max_size) if max_size else kept


def stream_events(spark: SparkSession, path: str, schema: str, fmt: str = "parquet", files_per_trigger: int = 1) -> DataFrame:
    """A folder of event files as a stream."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).format(fmt).load(path)
