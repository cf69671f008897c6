"""From tables to event sequences: (seq_id STRING, t LONG, item STRING)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.cluster import global_rank

#: The one sequence of a table without a key.
WHOLE = ""


def _column(c: str | Column) -> Column:
    return F.col(c) if isinstance(c, str) else c


def to_sequence(df: DataFrame, item: str | Column, order_by: list[str | Column] | None = None, clock: str = "rank", t: str | Column | None = None, seq_id: str | Column | None = None) -> DataFrame:
    """Events of ``df`` in order.

    ``clock="rank"``: stamps 1..n (per key, if ``seq_id`` is given) in the total order ``order_by``.
    ``clock="stamp"``: the integer stamps ``t``, which must be strictly increasing per key, else ValueError.
    Rows with a null item are no events and get no stamp; a null key is the key "".
    """
    key = F.coalesce(_column(seq_id).cast("string"), F.lit(WHOLE)) if seq_id is not None else F.lit(WHOLE)
    rows = df.where(_column(item).isNotNull())
    if clock == "stamp":
        if t is None:
            raise ValueError("clock='stamp' needs t")
        seq = rows.select(key.alias("seq_id"), _column(t).cast("long").alias("t"), _column(item).cast("string").alias("item"))
        return assert_strict(seq)
    if clock != "rank" or not order_by:
        raise ValueError("clock is 'rank' with order_by, or 'stamp' with t")
    order = [f"_o{i}" for i in range(len(order_by))]
    keyed = rows.select(key.alias("seq_id"), _column(item).cast("string").alias("item"), *(_column(c).alias(o) for c, o in zip(order_by, order, strict=True)))
    if seq_id is None:
        return global_rank(keyed, order).select("seq_id", "t", "item")
    ranked = global_rank(keyed, ["seq_id", *order], "_r").select("seq_id", "item", "_r")
    first = ranked.groupBy("seq_id").agg((F.min("_r") - 1).alias("_before"))
    return ranked.join(first, "seq_id").select("seq_id", (F.col("_r") - F.col("_before")).alias("t"), "item")


def strictness(seq: DataFrame) -> DataFrame:
    """events and violations: rows without a stamp, and rows that share one within their sequence."""
    per = seq.groupBy("seq_id", "t").agg(F.count(F.lit(1)).alias("n"))
    bad = F.when(F.col("t").isNull(), F.col("n")).otherwise(F.col("n") - 1)
    return per.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("events"), F.coalesce(F.sum(bad), F.lit(0)).alias("violations"))


def assert_strict(seq: DataFrame) -> DataFrame:
    """``seq``, or ValueError if two events of a sequence share a stamp or one has none."""
    if strictness(seq).first()["violations"]:
        raise ValueError("stamps must be strictly increasing: one event per stamp")
    return seq


def sequence_stats(seq: DataFrame, approximate: bool = False) -> DataFrame:
    """length and alphabet of each sequence."""
    distinct = F.approx_count_distinct("item") if approximate else F.count_distinct("item")
    return seq.groupBy("seq_id").agg(F.count(F.lit(1)).alias("length"), distinct.alias("alphabet"))


def letters(spark, text: str, gap: int = 1) -> DataFrame:
    """One event per letter at stamps ``gap``, 2 ``gap``, ..."""
    return spark.createDataFrame([(WHOLE, (i + 1) * gap, c) for i, c in enumerate(text)], "seq_id string, t long, item string")
