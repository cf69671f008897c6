"""Measures of given itemsets: cohesion and the measures it is compared with."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.bounds import cohesion_value
from ..functions.cluster import cut, few
from .windows import minimal_windows, stamps_around, sum_windows
from .windows import min_occurrences as _min_occurrences


def cohesion(occ: DataFrame, cand: DataFrame, k: int, item: str = "item", bucket: int | None = None) -> DataFrame:
    """(seq_id, x, k, n, s, mean_w, cohesion); sets of one item and of none have cohesion 1."""
    sums = sum_windows(_min_occurrences(occ, cand, k, item, bucket))
    return sums.withColumn("mean_w", F.col("s").cast("double") / F.col("n")).withColumn("cohesion", cohesion_value(F.col("k"), F.col("n"), F.col("s")))


def bounds_of(seq: DataFrame) -> DataFrame:
    return seq.groupBy("seq_id").agg(F.min("t").alias("t_min"), F.max("t").alias("t_max"))


def window_freq(seq: DataFrame, cand: DataFrame, k: int, w: int, edges: str = "inside", item: str = "item", bucket: int | None = None, rows: DataFrame | None = None) -> DataFrame:
    """(seq_id, x, value): windows of length w that hold all of x.

    A window holds x if it holds a minimal window; the starts that do so form a range for each minimal
    window, and as both ends of minimal windows increase, the union is counted range by range.
    ``edges="inside"`` counts windows within the sequence, "overhang" also those that stand out at its ends.
    """
    if edges not in ("inside", "overhang"):
        raise ValueError("edges is 'inside' or 'overhang'")
    found = minimal_windows(seq, cand, k, item, w, bucket, rows)
    first = F.greatest(F.col("e") - w + 1, F.coalesce(F.col("before") + 1, F.lit(-(1 << 62))))
    found = found.select("seq_id", "x", first.alias("first"), F.col("s").alias("last"))
    if edges == "inside":
        found = found.join(few(bounds_of(seq)), "seq_id")
        found = found.withColumn("first", F.greatest("first", "t_min")).withColumn("last", F.least(F.col("last"), F.col("t_max") - w + 1))
    return found.groupBy("seq_id", "x").agg(F.sum(F.greatest(F.col("last") - F.col("first") + 1, F.lit(0))).alias("value")).where(F.col("value") > 0)


def islands(found: DataFrame, bucket: int | None = None) -> DataFrame:
    """Minimal windows with their island, windows that overlap one after another: the end of its first one.

    With ``bucket`` the windows of a set are gone through stretch by stretch, and what lies before is carried in.
    """
    found = found.withColumn("_b", F.floor(F.col("e") / F.lit(bucket)) if bucket else F.lit(0).cast("long"))
    order = Window.partitionBy("seq_id", "x", "_b").orderBy("e")
    upto = order.rowsBetween(Window.unboundedPreceding, 0)
    marked = found.withColumn("_end", F.lag("e").over(order))
    if not bucket:
        opens = F.when(F.col("_end").isNull() | (F.col("_end") < F.col("s")), F.col("e"))
        return marked.withColumn("_open", opens).withColumn("island", F.max("_open").over(upto)).drop("_b", "_end", "_open")
    key = ["seq_id", "x", "_b"]
    earlier = Window.partitionBy("seq_id", "x").orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)  # a row for each stretch
    ends = found.groupBy(*key).agg(F.max("e").alias("_last")).select(*key, F.max("_last").over(earlier).alias("_carried"))
    marked = cut(marked.join(ends, key).withColumn("_end", F.coalesce("_end", "_carried")).withColumn("_open", F.when(F.col("_end").isNull() | (F.col("_end") < F.col("s")), F.col("e"))))
    opened = marked.groupBy(*key).agg(F.max("_open").alias("_last")).select(*key, F.max("_last").over(earlier).alias("_since"))
    return marked.join(opened, key).withColumn("island", F.coalesce(F.max("_open").over(upto), "_since")).drop("_b", "_end", "_carried", "_open", "_since")


#: Sums of 1 / length are kept as whole numbers of this part's kind: exact for windows of up to so many stamps.
EXACT_LENGTHS = 60


def _best(batches, unit: int):
    """Windows sorted by (seq_id, x, island, e) -> most disjoint windows and largest sum of unit / length, per island.

    Holds the windows that overlap the current one at most, so that islands may be of any length.
    """
    from collections import deque

    import pyarrow as pa

    from decimal import Decimal

    key, count, end, best, base, recent = None, 0, None, 0, 0, deque()
    rows: list[tuple] = []

    def out():
        keys, counts, sums = zip(*rows, strict=True) if rows else ((), (), ())
        batch = pa.RecordBatch.from_arrays(
            [pa.array([k[0] for k in keys], pa.string()), pa.array([k[1] for k in keys], pa.string()), pa.array(counts, pa.int64()), pa.array([Decimal(s) for s in sums], pa.decimal128(38, 0))],
            names=["seq_id", "xs", "disjoint", "weighted"],
        )
        rows.clear()
        return batch

    for batch in batches:
        for seq_id, xs, island, s, e in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            if (seq_id, xs, island) != key:
                if key is not None:
                    rows.append((key, count, best))
                key, count, end, best, base, recent = (seq_id, xs, island), 0, None, 0, 0, deque()
            if end is None or s > end:  # earliest end first
                count, end = count + 1, e
            while recent and recent[0][0] < s:
                base = recent.popleft()[1]
            best = max(best, base + unit // (e - s + 1))
            recent.append((e, best))
        yield out()
    if key is not None:
        rows.append((key, count, best))
        yield out()


def disjoint_measures(seq: DataFrame, cand: DataFrame, k: int, w: int, item: str = "item", bucket: int | None = None, rows: DataFrame | None = None) -> DataFrame:
    """(seq_id, x, disjoint, weighted) over minimal windows of length up to w.

    ``disjoint``: most pairwise disjoint windows; ``weighted``: largest sum of 1 / length over disjoint ones.
    Islands share no stamp, so their optima add up.
    """
    return best_disjoint(islands(minimal_windows(seq, cand, k, item, w, bucket, rows), bucket), w)


def best_disjoint(found: DataFrame, w: int) -> DataFrame:
    """(seq_id, x, disjoint, weighted) from minimal windows (seq_id, x, island, s, e); an island may hold several."""
    from math import lcm

    unit = lcm(*range(1, min(w, EXACT_LENGTHS) + 1))

    def best(batches):
        yield from _best(batches, unit)

    found = found.withColumn("xs", F.to_json("x"))
    dealt = found.select("seq_id", "xs", "island", "s", "e").repartition("seq_id", "xs", "island").sortWithinPartitions("seq_id", "xs", "island", "e")
    kind = found.schema["x"].dataType.simpleString()
    each = dealt.mapInArrow(best, "seq_id string, xs string, disjoint long, weighted decimal(38,0)")
    weighted = F.sum("weighted").cast("double") / F.lit(float(unit))
    return each.groupBy("seq_id", "xs").agg(F.sum("disjoint").alias("disjoint"), weighted.alias("weighted")).select("seq_id", F.from_json("xs", kind).alias("x"), "disjoint", "weighted")


def coverage_interest(seq: DataFrame, cand: DataFrame, k: int, normalise: bool = True, item: str = "item") -> DataFrame:
    """(seq_id, x, coverage, cohesion, value): coverage (occurrences of all items, by default as a share of the length) times cohesion."""
    found = cohesion(seq, cand, k, item)
    if normalise:
        lengths = seq.groupBy("seq_id").agg(F.count(F.lit(1)).alias("length"))
        found = found.join(few(lengths), "seq_id").withColumn("coverage", F.col("n") / F.col("length"))
    else:
        found = found.withColumn("coverage", F.col("n").cast("double"))
    return found.select("seq_id", "x", "coverage", "cohesion", (F.col("coverage") * F.col("cohesion")).alias("value"))


def graph_cohesion(seq: DataFrame, cand: DataFrame, k: int, item: str = "item") -> DataFrame:
    """(seq_id, x, n, distance, value) on the path graph of neighbouring events: n (k - 1) over the sum of each
    occurrence's distances to the nearest occurrence of every other item. ``t`` must number the events 1..n."""
    around = stamps_around(seq, cand, k, item)
    t = F.col("t")
    away = [F.when(F.col("slot") != i, F.least(t - F.col(f"p{i}"), F.col(f"n{i}") - t)).otherwise(F.lit(0)) for i in range(k)]
    sums = around.select("seq_id", "x", sum(away[1:], away[0]).alias("d")).groupBy("seq_id", "x").agg(F.count(F.lit(1)).alias("n"), F.sum("d").alias("distance"), F.count("d").alias("_whole"))
    return sums.where(F.col("_whole") == F.col("n")).select("seq_id", "x", "n", "distance", (F.col("n") * (k - 1) / F.col("distance")).alias("value"))
