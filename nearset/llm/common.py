"""Shared helpers of the training-data operators."""

from __future__ import annotations

import contextlib
import importlib
import os
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_ROOT = os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__))))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def on_workers(module: str, function: str, **options):
    """A function of an iterator for mapInArrow that calls ``module.function(iterator, **options)`` on the worker.

    The closure travels by value and finds the package by path or by installation, so the driver need
    not have set PYTHONPATH for its workers.
    """
    root = _ROOT

    def run(batches):
        import importlib as _importlib
        import sys

        if root not in sys.path:
            sys.path.insert(0, root)
        yield from getattr(_importlib.import_module(module), function)(batches, **options)

    return run


def call(module: str, function: str, *args, **kwargs):
    return getattr(importlib.import_module(module), function)(*args, **kwargs)


def ensure_checkpoint_dir(spark: SparkSession) -> None:
    """Use the cluster's spark.checkpoint.dir; where it is unset, a local folder on a local master, else RuntimeError."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        shared = spark.conf.get("spark.checkpoint.dir", None)
        if shared is None and not (sc.master == "local" or sc.master.startswith("local[")):
            raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
        sc.setCheckpointDir(shared or tempfile.mkdtemp(prefix="nearset-checkpoint-"))


def delete(spark: SparkSession, path: str) -> None:
    """Removes a folder, wherever it lies."""
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)


def release(spark: SparkSession) -> None:
    """Lets Spark delete the shuffles of DataFrames that nothing refers to any more, which it does after a collection only, and executors give back memory."""
    import gc

    gc.collect()
    spark._jvm.System.gc()
    collect_executors(spark)


def collect_executors(spark: SparkSession) -> None:
    """A full collection in each executor: else its heap keeps the size that it grew to, which leaves its Python workers less of its memory.

    A task for each executor: an idle cluster deals tasks to executors in turn. One that gets none just keeps its heap.
    """
    n = max(1, spark.sparkContext._jsc.sc().getExecutorMemoryStatus().size() - 1)  # the driver is one of them
    spark.range(0, n, 1, n).select(F.expr("java_method('java.lang.System', 'gc')")).collect()


@contextlib.contextmanager
def small_batches(spark: SparkSession, rows: int):
    """Python workers get ``rows`` rows at once at most: a batch of whole texts is held outside the JVM's heap and in the worker."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(key)
    if not 0 < int(before) <= rows:
        spark.conf.set(key, rows)
    try:
        yield
    finally:
        spark.conf.set(key, before)


def slices(batches, rows: int):
    """Arrow batches of up to ``rows`` rows each: what is made of a whole batch's texts would be held in the worker and in the JVM at once."""
    for batch in batches:
        for at in range(0, max(1, batch.num_rows), rows):
            yield batch.slice(at, rows)


def own_name(df: DataFrame, name: str) -> str:
    """``name``, with underscores put before it until no column of ``df`` has it, in any case of letters."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name = f"_{name}"
    return name


def cut(df: DataFrame) -> DataFrame:
    """Materialise ``df`` in the shared checkpoint folder: lineage ends there and survives lost executors."""
    ensure_checkpoint_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def written(df: DataFrame) -> tuple[DataFrame, str]:
    """``df`` as a Parquet table in the shared checkpoint folder, and its path, for ``delete`` once it is not needed."""
    spark = df.sparkSession
    ensure_checkpoint_dir(spark)
    path = f"{spark.sparkContext.getCheckpointDir()}/table-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path), path


def slots(df: DataFrame, group: str, order: list[str], out: str = "slot") -> DataFrame:
    """Gapless numbers from 0 within each ``group``, in the order of ``order`` (nulls first), for groups of any size.

    Rows are dealt to ranges of (group, order) and sorted there; a row's number is its place in its range, less
    the place where its group begins there, plus the group's rows in the ranges before. There are (#groups +
    #ranges) of these offsets at most, which are broadcast: groups must be few. Rows equal in all ``order``
    columns are split between ranges too, and get numbers in any order. ``df`` is materialised.
    """
    from pyspark.sql import Window

    nth = F.monotonically_increasing_id()  # partition number in the bits above 33, place within it below
    keys = [group, *order, "_nth"]
    marked = cut(df.withColumn("_nth", nth).repartitionByRange(*keys).sortWithinPartitions(*keys).withColumn("_place", nth))
    part = F.shiftright("_place", 33)
    sizes = marked.groupBy(F.col(group).alias("_group"), part.alias("_part")).agg(F.count(F.lit(1)).alias("_size"), F.min("_place").alias("_first"))
    before = Window.partitionBy("_group").orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)  # a row for each range
    offsets = sizes.select("_group", "_part", (F.coalesce(F.sum("_size").over(before), F.lit(0)) - F.col("_first")).alias("_from"))
    joined = marked.join(F.broadcast(offsets), F.col(group).eqNullSafe(F.col("_group")) & (part == F.col("_part")))
    return joined.withColumn(out, (F.col("_place") + F.col("_from")).cast("long")).drop("_nth", "_place", "_group", "_part", "_from")
