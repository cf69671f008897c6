"""Settings and materialisation that hold on one machine and on a cluster alike."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_folder(spark: SparkSession) -> str:
    """The cluster's spark.checkpoint.dir. Where none is set, a local folder on a local master, else RuntimeError."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        shared = spark.conf.get("spark.checkpoint.dir", None)
        if shared is None and not (sc.master == "local" or sc.master.startswith("local[")):
            raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
        sc.setCheckpointDir(shared or tempfile.mkdtemp(prefix="nearset-"))
    return sc.getCheckpointDir()


def clear(spark: SparkSession) -> None:
    """Deletes what this application has materialised (its own folder under the checkpoint folder).

    To be called once results are written: DataFrames made before can no longer be read.
    """
    folder = spark.sparkContext.getCheckpointDir()
    if folder:
        path = spark._jvm.org.apache.hadoop.fs.Path(folder)
        system = path.getFileSystem(spark._jsc.hadoopConfiguration())
        system.delete(path, True)
        system.mkdirs(path)


def cut(df: DataFrame) -> DataFrame:
    """``df`` materialised in the shared folder; its lineage ends there and survives lost executors."""
    shared_folder(df.sparkSession)
    return df.checkpoint(eager=True)


def release(spark: SparkSession) -> None:
    """Lets Spark delete the shuffles of DataFrames that nothing refers to any more, which it does after a collection only."""
    import gc

    gc.collect()
    spark._jvm.System.gc()


def few(df: DataFrame, limit: int = 1_000_000) -> DataFrame:
    """``df`` materialised, and to be broadcast if it has up to ``limit`` rows."""
    kept = cut(df)
    return F.broadcast(kept) if kept.count() <= limit else kept


def written(df: DataFrame, name: str) -> DataFrame:
    """``df`` as a Parquet table in the shared folder: column pruning and statistics hold for what follows."""
    path = f"{shared_folder(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def global_rank(df: DataFrame, order: list[str], out: str = "t") -> DataFrame:
    """Ranks 1..n in the total order ``order``, without a window over the whole table.

    Rows are dealt to ranges and sorted there; a row's rank is its place in its range plus the sizes of the
    ranges before, of which there is one number per partition. Rows equal in ``order`` get ranks in any order.
    """
    from pyspark.sql import Window

    place = F.monotonically_increasing_id()  # partition number in the bits above 33, place within it below
    marked = written(df.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("_place", place), "ranked")
    part, inner = F.shiftright("_place", 33), F.col("_place").bitwiseAND(F.lit((1 << 33) - 1))
    sizes = marked.groupBy(part.alias("_part")).agg(F.count(F.lit(1)).alias("_size"))
    before = Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)  # one row per partition
    offsets = sizes.select(F.col("_part"), F.coalesce(F.sum("_size").over(before), F.lit(0)).alias("_from"))
    joined = marked.join(F.broadcast(offsets), part == F.col("_part"))
    return joined.withColumn(out, (inner + F.col("_from") + 1).cast("long")).drop("_place", "_part", "_from")


def global_before(df: DataFrame, key: str, size: str, out: str) -> DataFrame:
    """``df`` with ``out``, the sum of ``size`` over all rows of lesser ``key``, range by range as in ``global_rank``; keys are all different."""
    from pyspark.sql import Window

    marked = cut(df.repartitionByRange(key).sortWithinPartitions(key).withColumn("_place", F.monotonically_increasing_id()))
    marked = marked.withColumn("_part", F.shiftright("_place", 33))
    order = Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)  # one row per partition
    offsets = marked.groupBy("_part").agg(F.sum(size).alias("_size")).select("_part", F.coalesce(F.sum("_size").over(order), F.lit(0)).alias("_from"))
    within = Window.partitionBy("_part").orderBy("_place").rowsBetween(Window.unboundedPreceding, -1)
    joined = marked.withColumn("_in", F.coalesce(F.sum(size).over(within), F.lit(0))).join(F.broadcast(offsets), "_part")
    return joined.withColumn(out, (F.col("_in") + F.col("_from")).cast("long")).drop("_place", "_part", "_in", "_from")
