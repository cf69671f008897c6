"""Rankings of mined patterns and comparisons between methods' rankings."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.cluster import global_rank

#: Lists of up to so many patterns are broadcast.
BROADCAST_TOP = 100_000


def as_base(patterns: DataFrame, method: str = "cohesive") -> DataFrame:
    """Mined patterns in the form of the other methods' rows; the supports' sum is the number of occurrences."""
    return patterns.select("seq_id", F.lit(method).alias("method"), "items", "size", F.col("cohesion").alias("value"), F.col("n_occ").alias("sup_sum"))


def rank_patterns(found: DataFrame, sup_sum: bool = False, size: str = "desc", top: int | None = None) -> DataFrame:
    """``found`` with rank: by value (largest first), size, the supports' sum if asked for (largest first), then
    the sorted items. With ``top`` only the first so many are ranked, by a top-k; else ranks are made range by range."""
    signed = {"desc": -F.col("size"), "asc": F.col("size")}[size]
    keys = found.withColumn("_v", -F.col("value")).withColumn("_k", signed).withColumn("_s", -F.col("sup_sum") if sup_sum else F.lit(0)).withColumn("_i", F.concat_ws("|", F.array_sort("items")))
    order = ["_v", "_k", "_s", "_i"]
    if top is not None:
        first = keys.orderBy(*order).limit(top)
        return first.withColumn("rank", F.row_number().over(Window.orderBy(*order))).drop(*order)
    return global_rank(keys, order, "rank").withColumn("rank", F.col("rank").cast("int")).drop(*order)


def top_k(ranked: DataFrame, k: int) -> DataFrame:
    return ranked.where(F.col("rank") <= k)


def _key(items: str = "items"):
    return F.concat_ws("|", F.array_sort(items))


def overlap(ours: DataFrame, other: DataFrame, ks=(100, 500, 2500)) -> DataFrame:
    """(k, method, common, share): patterns among the first k of both rankings, and their share of k."""
    a = ours.where(F.col("rank") <= max(ks)).select(_key().alias("key"), F.col("rank").alias("ra"))
    b = other.where(F.col("rank") <= max(ks)).select(_key().alias("key"), F.col("rank").alias("rb"), "method")
    both = b.join(F.broadcast(a) if max(ks) <= BROADCAST_TOP else a, "key").withColumn("at", F.greatest("ra", "rb"))
    methods = other.select("method").distinct()
    counted = both.select("method", F.explode(F.array(*(F.when(F.col("at") <= k, F.lit(k)) for k in ks))).alias("k")).where(F.col("k").isNotNull()).groupBy("method", "k").agg(F.count(F.lit(1)).alias("common"))
    grid = methods.select("method", F.explode(F.array(*(F.lit(k) for k in ks))).alias("k"))
    return grid.join(counted, ["method", "k"], "left").select("k", "method", F.coalesce("common", F.lit(0)).alias("common"), (F.coalesce("common", F.lit(0)) / F.col("k")).alias("share"))


def rank_lookup(ranked: DataFrame, wanted: DataFrame) -> DataFrame:
    """``wanted`` (items) with each pattern's rank and value in another ranking; null where it is not in it."""
    w = wanted.select("items", _key().alias("key"))
    return w.join(ranked.select(_key().alias("key"), "rank", "value"), "key", "left").select("items", "rank", "value")


def size_profile(ranked: DataFrame, ks=(100, 500)) -> DataFrame:
    """(method, k, size, n): sizes among the first k."""
    each = ranked.select("method", "size", F.explode(F.array(*(F.when(F.col("rank") <= k, F.lit(k)) for k in ks))).alias("k")).where(F.col("k").isNotNull())
    return each.groupBy("method", "k", "size").agg(F.count(F.lit(1)).alias("n"))


def missed_by(ours: DataFrame, other: DataFrame, top: int, n: int) -> DataFrame:
    """Our first ``top`` patterns that are not among the first ``n`` of another method."""
    b = other.where(F.col("rank") <= n).select(_key().alias("key"))
    return ours.where(F.col("rank") <= top).withColumn("key", _key()).join(b, "key", "left_anti").drop("key")


def count_patterns(found: DataFrame) -> DataFrame:
    return found.groupBy("size").agg(F.count(F.lit(1)).alias("n"))


def explain_pattern(seq: DataFrame, items: list[str]) -> DataFrame:
    """(seq_id, item, sup, w_min, w_mean, w_max): each item's support and the windows around its occurrences."""
    from .windows import min_occurrences

    cand = seq.sparkSession.createDataFrame([(sorted(items),)], "x array<string>")
    w = min_occurrences(seq, cand, len(items)).join(seq, ["seq_id", "t"])
    return w.groupBy("seq_id", "item").agg(F.count(F.lit(1)).alias("sup"), F.min("w").alias("w_min"), F.avg("w").alias("w_mean"), F.max("w").alias("w_max"))


def timed(make) -> tuple[float, DataFrame]:
    """Seconds to compute all rows of the DataFrame that ``make`` returns, without keeping them."""
    began = time.time()
    out = make()
    out.write.format("noop").mode("overwrite").save()
    return time.time() - began, out
