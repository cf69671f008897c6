"""Supports of items, the frequent ones, and the sequence restricted to them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.cluster import global_rank

#: Frequent items up to this many are broadcast when a sequence is restricted; more are joined by item.
BROADCAST_ITEMS = 1_000_000
ORDERS = ("support_asc", "support_desc", "lexical")


def item_support(seq: DataFrame) -> DataFrame:
    """(seq_id, item, sup): occurrences of each item."""
    return seq.groupBy("seq_id", "item").agg(F.count(F.lit(1)).alias("sup"))


def frequent_items(seq: DataFrame, min_sup: int, item_order: str = "support_asc") -> DataFrame:
    """(seq_id, item, sup, rank): items that occur ``min_sup`` times or more, ranked from 1.

    Rank 1 is the rarest item (ties by item), unless another order is asked for.
    """
    if min_sup < 1:
        raise ValueError("min_sup must be at least 1")
    return ranked_items(item_support(seq).where(F.col("sup") >= min_sup), item_order)


def ranked_items(items: DataFrame, item_order: str) -> DataFrame:
    """(seq_id, item, sup) with rank within each sequence, made range by range: no task holds a whole alphabet."""
    if item_order not in ORDERS:
        raise ValueError(f"item_order is one of {ORDERS}")
    by = {"support_asc": F.col("sup"), "support_desc": -F.col("sup"), "lexical": F.lit(0).cast("long")}[item_order]
    placed = global_rank(items.withColumn("_by", by), ["seq_id", "_by", "item"], "_r")
    first = placed.groupBy("seq_id").agg(F.min("_r").alias("_first"))
    return placed.join(first, "seq_id").select("seq_id", "item", "sup", (F.col("_r") - F.col("_first") + 1).cast("int").alias("rank"))


def restrict(seq: DataFrame, frequent: DataFrame, size: int | None = None) -> DataFrame:
    """(seq_id, t, rank) of the frequent items' events. Stamps stay: what is dropped still takes up room."""
    small = size is not None and size <= BROADCAST_ITEMS
    names = frequent.select("seq_id", "item", "rank")
    return seq.join(F.broadcast(names) if small else names, ["seq_id", "item"]).select("seq_id", "t", "rank")


def postings(occ: DataFrame, key: str = "rank") -> DataFrame:
    """(seq_id, item, ts): sorted stamps of each item, for items whose lists fit a task; rows serve otherwise."""
    return occ.groupBy("seq_id", key).agg(F.array_sort(F.collect_list("t")).alias("ts"))


def occurrences(seq: DataFrame, cand: DataFrame) -> DataFrame:
    """(seq_id, x, t): N(X) of each candidate (x ARRAY of items), each stamp once."""
    each = cand.select("x", F.explode("x").alias("item"))
    return seq.join(each, "item").select("seq_id", "x", "t").distinct()


def is_frequent(cand: DataFrame, supports: DataFrame, min_sup: int) -> DataFrame:
    """(seq_id, x, frequent): whether every item of x occurs ``min_sup`` times."""
    each = cand.select("x", F.explode("x").alias("item"))
    held = each.join(supports.where(F.col("sup") >= min_sup), "item").groupBy("seq_id", "x").agg(F.count_distinct("item").alias("n"))
    return held.select("seq_id", "x", (F.col("n") == F.size("x")).alias("frequent"))
