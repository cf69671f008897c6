"""Level-wise miners of the frequency measures, for comparison with cohesion.

The three window measures never rise when an item is added, so that a level's candidates are joined from the
one before and lose those with a subset that failed. Coverage times cohesion and graph cohesion have no such
property: their miners go through all sets of a small alphabet.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.cluster import cut, release, written
from . import stretches
from .measures import best_disjoint, bounds_of, coverage_interest, disjoint_measures, graph_cohesion, window_freq
from .support import BROADCAST_ITEMS, frequent_items, item_support, ranked_items, restrict

#: What spans up to so many stamps is worked on set by set; up to SEQUENCES longer sequences stretch by stretch.
STRETCH, SEQUENCES = 1 << 18, 1000
#: Where only the first sets are asked for: so many items with the largest supports, and so many times the sets asked for of
#: their pairs, say how much a set must reach at least. They have no say in the result.
FIRST_ITEMS, FIRST_PAIRS = 64, 4
METHODS = ("window_freq", "disjoint_freq", "weighted_freq")
BASE = "seq_id string, method string, items array<string>, size int, value double, sup_sum long"


def apriori_candidates(level: DataFrame, k: int) -> DataFrame:
    """(seq_id, x) of size k + 1 all of whose subsets of size k are in ``level`` (x sorted)."""
    left = level.select("seq_id", F.slice("x", 1, k - 1).alias("head"), F.element_at("x", -1).alias("a"))
    right = level.select("seq_id", F.slice("x", 1, k - 1).alias("head"), F.element_at("x", -1).alias("b"))
    joined = left.join(right, ["seq_id", "head"]).where(F.col("a") < F.col("b")).select("seq_id", F.concat("head", F.array("a", "b")).alias("x"))
    if k < 2:
        return joined
    # the two parents are there; each other subset lacks one of the first k - 1 items
    needed = joined.select("seq_id", "x", F.explode(F.sequence(F.lit(1), F.lit(k - 1))).alias("i"))
    needed = needed.withColumn("sub", F.concat(F.slice("x", F.lit(1), F.col("i") - 1), F.slice("x", F.col("i") + 1, F.lit(k + 1))))
    missing = needed.join(level.select("seq_id", F.col("x").alias("sub")), ["seq_id", "sub"], "left_anti").select("seq_id", "x").distinct()
    return joined.join(missing, ["seq_id", "x"], "left_anti")


def pair_rows(occ: DataFrame, w: int) -> DataFrame:
    """(seq_id, x, t, slot): occurrences of the items of each pair that have the other item within w stamps.

    They are all that a window of length w or less can hold. A range join over stretches of w stamps; one
    event per stamp bounds what a stretch can hold.
    """
    near = occ.select("seq_id", F.col("t").alias("u"), F.col("item").alias("other"), F.explode(F.array(*(F.floor(F.col("t") / w) + d for d in (-1, 0, 1)))).alias("_b"))
    met = occ.withColumn("_b", F.floor(F.col("t") / w)).join(near, ["seq_id", "_b"]).where((F.abs(F.col("t") - F.col("u")) < w) & (F.col("item") != F.col("other")))
    return met.select("seq_id", F.array(F.least("item", "other"), F.greatest("item", "other")).alias("x"), "t", F.when(F.col("item") < F.col("other"), 0).otherwise(1).alias("slot")).distinct()


def evaluate(seq: DataFrame, cand: DataFrame | None, k: int, method: str, w: int, edges: str = "inside", rows: DataFrame | None = None, bucket: int | None = None) -> DataFrame:
    """(seq_id, x, value) of the candidates with any window that counts."""
    if method == "window_freq":
        return window_freq(seq, cand, k, w, edges, rows=rows, bucket=bucket).select("seq_id", "x", F.col("value").cast("double").alias("value"))
    found = disjoint_measures(seq, cand, k, w, rows=rows, bucket=bucket)
    return found.select("seq_id", "x", F.col("disjoint" if method == "disjoint_freq" else "weighted").cast("double").alias("value"))


def mine_windows(seq: DataFrame, method: str, w: int, min_freq: float, max_size: int = 5, edges: str = "inside", min_size: int = 2, top: int | None = None) -> DataFrame:
    """BASE rows of all sets of ``min_size`` to ``max_size`` items whose measure reaches ``min_freq``.

    With ``top`` sets may be left out that so many others exceed; ties with the last of these stay.
    """
    if method not in METHODS:
        raise ValueError(f"method is one of {METHODS}")
    if w < 1:
        raise ValueError("the window is 1 at least")
    single = seq.select("seq_id", F.array("item").alias("x")).distinct()
    limits = cut(bounds_of(seq))
    longest = limits.agg(F.max(F.col("t_max") - F.col("t_min"))).first()[0] or 0
    bucket = STRETCH if longest > STRETCH else None
    if bucket and limits.count() <= SEQUENCES:
        return _mine_stretches(seq, limits, method, w, min_freq, max_size, edges, min_size, top)
    level = cut(evaluate(seq, single, 1, method, w, edges, bucket=bucket).where(F.col("value") >= min_freq))
    kept = cut(seq.join(level.select("seq_id", F.element_at("x", 1).alias("item")), ["seq_id", "item"]).select("seq_id", "t", "item"))
    # what is not frequent is left out, but the sequence keeps its ends
    ends = limits.select("seq_id", F.explode(F.array("t_min", "t_max")).alias("t"), F.lit("").alias("item"))
    framed = kept.unionByName(ends)
    done = [(1, level)] if min_size == 1 else []
    k = 1
    while k < max_size:
        if k == 1:
            found = evaluate(framed, None, 2, method, w, edges, pair_rows(kept, w), bucket)
        else:
            cand = cut(apriori_candidates(level.select("seq_id", "x"), k))
            if cand.isEmpty():
                break
            found = evaluate(framed, cand, k + 1, method, w, edges, bucket=bucket)
        level = cut(found.where(F.col("value") >= min_freq))
        k += 1
        done.append((k, level))
        if level.isEmpty():
            break
    sup = frequent_items(kept, 1).select("seq_id", "item", "sup")
    spark = seq.sparkSession
    if not done:
        return spark.createDataFrame([], BASE)
    every = done[0][1]
    for _, more in done[1:]:
        every = every.unionByName(more)
    return named(every, sup, method)


def _mine_stretches(seq: DataFrame, limits: DataFrame, method: str, w: int, min_freq: float, max_size: int, edges: str, min_size: int, top: int | None = None) -> DataFrame:
    """``mine_windows`` of long sequences. Of pairs the sums over all minimal windows are made for all stretches; they are
    sliding windows' measure, and no less than the other two, which are made of the pairs that reach the threshold by them."""
    ends = {r["seq_id"]: (r["t_min"], r["t_max"]) for r in limits.collect()}
    first, last = min(a for a, _ in ends.values()), max(e for _, e in ends.values())
    sup = cut(item_support(seq))
    # an occurrence is in w windows at most; windows of one item are disjoint
    items = sup.where(F.col("sup") * (w if method == "window_freq" else 1) >= min_freq)
    freq = cut(ranked_items(items, "lexical"))
    kept = written(restrict(seq, freq, freq.count()), "kept")
    release(seq.sparkSession)  # the sequence's shuffles
    events = kept.count()
    length = stretches.length_of(events, last - first + 1)
    alphabet = (freq.agg(F.max("rank")).first()[0] or 0) + 1

    def measured(cand: DataFrame | None, k: int, most: int | None = None) -> DataFrame:
        """The candidates that reach the threshold; with ``most`` only of the pairs with the largest sums over minimal windows."""

        def over(cand, keep=False):
            return stretches.windows(kept, cand, k, length, method, w, ends, edges, keep)

        if k == 2:
            pairs = cut(stretches.pair_sums(kept, alphabet, events, length, method, w, ends, edges, min_freq - 1e-6))
            release(seq.sparkSession)  # the stretches' shuffles
            if method == "window_freq":
                return pairs.where(F.col("value") >= min_freq)
            cand = cut(pairs.orderBy(F.desc("value"), "seq_id", "x").limit(most)) if most else pairs
            cand = cand.select("seq_id", "x")
        if method == "window_freq" or k == 1:
            each = over(cand)
        else:
            each = over(cand, keep=True)
            each = written(each.select("seq_id", "x", "value", "s", "e"), "windows")
            worth = each.groupBy("seq_id", "x").agg(F.sum("value").alias("most")).where(F.col("most") >= min_freq - 1e-6).drop("most")
            found = each.join(worth, ["seq_id", "x"]).select("seq_id", "x", F.explode(F.arrays_zip("s", "e")).alias("z")).select("seq_id", "x", "z.s", "z.e")
            each = best_disjoint(found.withColumn("island", F.lit(0).cast("long")), w)
            each = each.select("seq_id", "x", F.col("disjoint" if method == "disjoint_freq" else "weighted").cast("double").alias("value"))
        return cut(each.groupBy("seq_id", "x").agg(F.sum("value").alias("value")).where(F.col("value") >= min_freq))

    def reached(level: DataFrame) -> float:
        """What ``top`` sets of a level reach: a set with less is not among the first, nor is one that holds it."""
        first = [r["value"] for r in level.orderBy(F.desc("value")).select("value").limit(top).collect()]
        return max(min_freq, first[-1]) if len(first) == top else min_freq

    if top and min_size > 1 and max_size > 1:
        whole = kept

        def narrowed(items: DataFrame):
            items = items.select("seq_id", "rank")
            rows = written(whole.join(F.broadcast(items) if items.count() <= BROADCAST_ITEMS else items, ["seq_id", "rank"]).select("seq_id", "t", "rank"), "kept")
            n = rows.count()
            return rows, n, stretches.length_of(n, last - first + 1)

        kept, events, length = narrowed(freq.orderBy(F.desc("sup"), "seq_id", "rank").limit(FIRST_ITEMS))
        min_freq = reached(measured(None, 2, FIRST_PAIRS * top))
        # disjoint windows of two items and more are two stamps long at least
        share = {"window_freq": float(w), "disjoint_freq": 1.0, "weighted_freq": 0.5}[method]
        kept, events, length = narrowed(freq.where(F.col("sup") * share >= min_freq - 1e-6))

    done = [(1, measured(None, 1))] if min_size == 1 else []
    k, level = 1, None
    while k < max_size:
        cand = None if k == 1 else cut(apriori_candidates(level.select("seq_id", "x"), k))
        if k > 1 and cand.isEmpty():
            break
        k += 1
        level = measured(cand, k)
        if top and min_size > 1:
            min_freq = reached(level)
            level = level.where(F.col("value") >= min_freq)
        done.append((k, level))
        if level.isEmpty():
            break
    if not done:
        return seq.sparkSession.createDataFrame([], BASE)
    every = done[0][1]
    for _, more in done[1:]:
        every = every.unionByName(more)
    each = every.withColumn("_x", F.col("x")).select("seq_id", "_x", "value", F.explode("x").alias("rank")).join(freq, ["seq_id", "rank"])
    summed = each.groupBy("seq_id", "_x", "value").agg(F.array_sort(F.collect_list("item")).alias("items"), F.sum("sup").alias("sup_sum"))
    return summed.select("seq_id", F.lit(method).alias("method"), "items", F.size("items").alias("size"), "value", "sup_sum")


def named(found: DataFrame, sup: DataFrame, method: str) -> DataFrame:
    """BASE rows from (seq_id, x, value) and supports."""
    each = found.select("seq_id", "x", "value", F.explode("x").alias("item")).join(sup, ["seq_id", "item"])
    summed = each.groupBy("seq_id", "x", "value").agg(F.sum("sup").alias("sup_sum"))
    return summed.select("seq_id", F.lit(method).alias("method"), F.array_sort("x").alias("items"), F.size("x").alias("size"), "value", "sup_sum")


def fp_growth_windows(seq: DataFrame, w: int, min_freq: int, max_size: int = 5) -> DataFrame:
    """Sliding-window frequent sets of 2 to ``max_size`` items by the library's FP-growth: (items, value).

    Each window within the (one) sequence is a basket: the cross-check of ``mine_windows``, which needs no
    baskets. Rows grow by the window's length.
    """
    from pyspark.ml.fpm import FPGrowth

    ends = bounds_of(seq).first()
    if ends is None or ends["t_max"] - ends["t_min"] + 1 < w:
        return seq.sparkSession.createDataFrame([], "items array<string>, value long")
    first, last = ends["t_min"], ends["t_max"] - w + 1
    starts = F.sequence(F.greatest(F.col("t") - w + 1, F.lit(first)), F.least(F.col("t"), F.lit(last)))
    baskets = seq.where((F.col("t") >= first) & (F.col("t") - w + 1 <= last)).select(F.explode(starts).alias("a"), "item").groupBy("a").agg(F.collect_set("item").alias("items"))
    baskets = cut(baskets)
    n = max(1, baskets.count())
    model = FPGrowth(itemsCol="items", minSupport=max(1, min_freq - 0.5) / n).fit(baskets)
    found = model.freqItemsets.where((F.size("items") >= 2) & (F.size("items") <= max_size) & (F.col("freq") >= min_freq))
    return found.select(F.array_sort("items").alias("items"), F.col("freq").alias("value"))


def all_sets(seq: DataFrame, max_size: int, min_sup: int = 1, limit: int = 64) -> list[tuple[int, DataFrame]]:
    """(k, candidates) of all sets of 2 to ``max_size`` frequent items, for alphabets of up to ``limit`` items."""
    freq = frequent_items(seq, min_sup).select("seq_id", "item")
    if freq.groupBy("seq_id").count().agg(F.max("count")).first()[0] not in range(limit + 1):
        raise ValueError(f"this measure prunes nothing; it is for alphabets of 1 to {limit} items")
    level, out = freq.select("seq_id", F.array("item").alias("x")), []
    for k in range(2, max_size + 1):
        level = level.join(freq, "seq_id").where(F.col("item") > F.element_at("x", -1)).select("seq_id", F.concat("x", F.array("item")).alias("x"))
        out.append((k, level))
    return out


def mine_coverage_interest(seq: DataFrame, min_value: float, max_size: int = 3, normalise: bool = True) -> DataFrame:
    found = None
    for k, cand in all_sets(seq, max_size):
        own = coverage_interest(seq, cand, k, normalise).where(F.col("value") >= min_value).select("seq_id", "x", "value")
        found = own if found is None else found.unionByName(own)
    return named(found, frequent_items(seq, 1).select("seq_id", "item", "sup"), "coverage_interest")


def mine_graph_cohesion(seq: DataFrame, min_value: float, max_size: int = 3) -> DataFrame:
    found = None
    for k, cand in all_sets(seq, max_size):
        own = graph_cohesion(seq, cand, k).where(F.col("value") >= min_value).select("seq_id", "x", "value")
        found = own if found is None else found.unionByName(own)
    return named(found, frequent_items(seq, 1).select("seq_id", "item", "sup"), "graph_cohesion")
