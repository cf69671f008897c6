"""Minimal occurrences, their sums, and minimal windows, for many candidates of one size at once.

``occ``: (seq_id, t, item); ``cand``: (x ARRAY of items), all of size k, with seq_id where candidates belong
to a sequence. With ``bucket``, stamps are cut into stretches of that length: windows run within a stretch
and each stretch takes in the last stamps before it and the first ones after it, so that one candidate over
a very long sequence is worked on by many tasks.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.closedform import shortest, whole_start

EXACT = "decimal(38,0)"


def _rows(occ: DataFrame, cand: DataFrame, item: str) -> DataFrame:
    keys = ["seq_id", "_item"] if "seq_id" in cand.columns else ["_item"]
    each = cand.select(*[c for c in cand.columns if c == "seq_id"], "x", F.posexplode("x").alias("slot", "_item"))
    return occ.select("seq_id", "t", F.col(item).alias("_item")).join(each, keys).select("seq_id", "x", "t", "slot")


def stamps_around(occ: DataFrame, cand: DataFrame | None, k: int, item: str = "item", bucket: int | None = None, rows: DataFrame | None = None) -> DataFrame:
    """(seq_id, x, t, slot, p0.., n0..): last stamp up to t and first one from t of each of the k items.

    Both come from growing frames, one in each direction of time: a frame that shrinks would be gone through
    anew for every row. With ``bucket`` there is also ``carried``, the start of the shortest interval that
    ends before the stretch and holds all items. ``rows`` (seq_id, x, t, slot) stand for the occurrences of
    the candidates where the caller has them.
    """
    rows = _rows(occ, cand, item) if rows is None else rows
    key = ["seq_id", "x"]
    if bucket:
        rows = rows.withColumn("_b", F.floor(F.col("t") / F.lit(bucket)))
        key.append("_b")
    own = [F.when(F.col("slot") == i, F.col("t")) for i in range(k)]
    up = Window.partitionBy(*key).orderBy("t").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    down = Window.partitionBy(*key).orderBy(F.col("t").desc()).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    out = rows.select("*", *(F.last(o, ignorenulls=True).over(up).alias(f"p{i}") for i, o in enumerate(own)))
    out = out.select("*", *(F.last(o, ignorenulls=True).over(down).alias(f"n{i}") for i, o in enumerate(own)))
    if not bucket:
        return out
    ends = rows.groupBy(*key).agg(*(F.max(o).alias(f"_h{i}") for i, o in enumerate(own)), *(F.min(o).alias(f"_l{i}") for i, o in enumerate(own)))
    before = Window.partitionBy("seq_id", "x").orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)
    after = Window.partitionBy("seq_id", "x").orderBy(F.col("_b").desc()).rowsBetween(Window.unboundedPreceding, -1)
    carry = ends.select(
        *key,
        *(F.last(f"_h{i}", ignorenulls=True).over(before).alias(f"_P{i}") for i in range(k)),
        *(F.last(f"_l{i}", ignorenulls=True).over(after).alias(f"_N{i}") for i in range(k)),
    )
    joined = out.join(carry, key)
    return joined.select(
        "seq_id",
        "x",
        "t",
        "slot",
        "_b",
        *(F.coalesce(f"p{i}", f"_P{i}").alias(f"p{i}") for i in range(k)),
        *(F.coalesce(f"n{i}", f"_N{i}").alias(f"n{i}") for i in range(k)),
        whole_start([F.col(f"_P{i}") for i in range(k)]).alias("carried"),
    )


def min_occurrences(occ: DataFrame, cand: DataFrame, k: int, item: str = "item", bucket: int | None = None) -> DataFrame:
    """(seq_id, x, t, w): W_t(X) at each occurrence; w is null if an item of x never occurs in the sequence."""
    around = stamps_around(occ, cand, k, item, bucket)
    w = shortest(F.col("t"), [F.col(f"p{i}") for i in range(k)], [F.col(f"n{i}") for i in range(k)]) if k > 1 else F.lit(1).cast("long")
    return around.select("seq_id", "x", "t", w.alias("w"))


def pair_occurrences(occ: DataFrame, cand: DataFrame, item: str = "item") -> DataFrame:
    """min_occurrences of pairs: one more than the distance to the nearest occurrence of the other item."""
    around = stamps_around(occ, cand, 2, item)
    t = F.col("t")
    other_p, other_n = (F.when(F.col("slot") == 0, F.col(f"{c}1")).otherwise(F.col(f"{c}0")) for c in "pn")
    return around.select("seq_id", "x", "t", (F.least(t - other_p, other_n - t) + 1).alias("w"))


def sum_windows(min_occ: DataFrame) -> DataFrame:
    """(seq_id, x, k, n, s, w_min, w_max): occurrences and the sum of their windows; s is null if a w is."""
    whole = F.count("w") == F.count(F.lit(1))
    return min_occ.groupBy("seq_id", "x").agg(
        F.count(F.lit(1)).alias("n"), F.when(whole, F.sum(F.col("w").cast(EXACT))).alias("s"), F.min("w").alias("w_min"), F.max("w").alias("w_max")
    ).select("seq_id", "x", F.size("x").alias("k"), "n", F.col("s").cast(EXACT).alias("s"), "w_min", "w_max")


def minimal_windows(occ: DataFrame, cand: DataFrame, k: int, item: str = "item", max_len: int | None = None, bucket: int | None = None, rows: DataFrame | None = None) -> DataFrame:
    """(seq_id, x, s, e, len, before): intervals that hold all of x with no smaller one inside; both ends increase strictly.

    ``before`` is the start of the one before (null for the first), whatever its length.
    """
    around = stamps_around(occ, cand, k, item, bucket, rows)
    start = whole_start([F.col(f"p{i}") for i in range(k)])
    key = ["seq_id", "x", *(["_b"] if bucket else [])]
    order = Window.partitionBy(*key).orderBy("t")
    marked = around.withColumn("_s", start).withColumn("_was", F.lag("_s").over(order))
    if bucket:
        marked = marked.withColumn("_was", F.coalesce("_was", "carried"))
    found = marked.where(F.col("_s").isNotNull() & (F.col("_was").isNull() | (F.col("_s") > F.col("_was"))))
    out = found.select("seq_id", "x", F.col("_s").alias("s"), F.col("t").alias("e"), (F.col("t") - F.col("_s") + 1).alias("len"), F.col("_was").alias("before"))
    return out.where(F.col("len") <= max_len) if max_len else out


def scan_windows(events: list[tuple[int, object]], x, cap: int | None = None):
    """W_t(X) from one pass over time-ordered (t, item) events, for one itemset: (t, w) in the order of closing.

    Open occurrences wait for a smaller interval; an occurrence closes as soon as none can come, when even
    an interval that ended now would not be shorter. With ``cap`` the pass ends with None once the closed
    widths, and the least possible ones of all others, exceed it.
    """
    x = set(x)
    last: dict = {}
    waiting: dict[int, float] = {}
    closed: list[tuple[int, int]] = []
    todo = sum(item in x for _, item in events)
    total = 0

    def close(now: int) -> None:
        nonlocal total
        for u in [u for u, w in waiting.items() if w <= now - u + 1]:
            closed.append((u, int(waiting.pop(u))))
            total += closed[-1][1]

    for t, item in events:
        if item not in x:
            continue
        close(t - 1)
        last[item] = t
        waiting[t] = float("inf")
        if len(last) == len(x):
            start = min(last.values())
            for u, w in waiting.items():
                waiting[u] = min(w, t - min(start, u) + 1)
        close(t)
        if cap is not None and total + len(x) * (todo - len(closed)) > cap:
            return None
    if any(w == float("inf") for w in waiting.values()):
        return [(u, None) for u, _ in closed] + [(u, None) for u in waiting]
    return closed + [(u, int(w)) for u, w in waiting.items()]


def scan_trace(events: list[tuple[int, object]], x):
    """The pass of ``scan_windows`` step by step: (t, item, previous and next stamp of the item, open and closed widths)."""
    x = set(x)
    own = [(t, i) for t, i in events if i in x]
    rows = []
    for n, (t, item) in enumerate(own):
        seen = own[: n + 1]
        last = {i: u for u, i in seen}
        nxt = next((u for u, i in own[n + 1 :] if i == item), None)
        prv = next((u for u, i in reversed(own[:n]) if i == item), None)
        widths = {}
        if len(last) == len(x):
            for u, _ in seen:
                best = None
                for v, _ in seen:
                    lasts = {i: z for z, i in seen if z <= v}
                    if len(lasts) == len(x):
                        best = min(best or 1 << 62, max(v, u) - min(min(lasts.values()), u) + 1)
                widths[u] = best
        rows.append((t, item, prv, nxt, widths, {u: w for u, w in widths.items() if w <= t - u + 1}))
    return rows
