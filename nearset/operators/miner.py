"""Search for all cohesive itemsets, level by level, with whole branches cut by an upper bound.

Items are ranked by support (rarest first); a set grows by items of higher rank only. All sets that a set X
can grow into by items from rank j on have a cohesion of at most the bound of (X, F[j..]), and the bound only
falls as j rises. So for each X one number, the last j whose bound passes, says which children to make; and
as the items are sorted by support, the bound over a suffix needs no more than the sums of the few largest
supports. The window sums of a level's sets are made in one job.

That bound lets an added item be next to X at all of its occurrences. By default a closer one is used, with the
same answers: an added item makes up for wide occurrences of X only where it is near X's items, which is known
from the pairs; sets all of whose pairs may do so are joined, and are summed only if the sums of their parts allow.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, replace
from fractions import Fraction
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.bounds import cohesion_value, may_reach, ratio, reaches
from ..functions.cluster import cut, release, written
from ..functions.closedform import shortest
from . import stretches
from .nearby import SCHEMA, Occurrences, meet
from .support import BROADCAST_ITEMS, ORDERS, frequent_items, ranked_items, restrict
from .windows import EXACT, stamps_around

PATTERNS = "seq_id string, items array<string>, size int, n_occ long, sum_w decimal(38,0), mean_w double, cohesion double"
#: Stamps of one stretch of a candidate's windows; sequences that span more are worked on stretch by stretch.
STRETCH = 1 << 20
#: Sequences of up to so many occurrences in all are sent to every task (about 32 bytes each); longer ones are worked
#: on stretch by stretch, for up to CANDIDATES sets at once, which are sent to every task; so are sets with as many occurrences.
SENT, CANDIDATES = 4_000_000, 2_000_000
#: Pairs are looked for within so many times the mean width that no cohesive set exceeds; in stretches, within fewer.
NEAR, NEAR_LONG = 4, 1.5
#: Thresholds that the first patterns are looked for with before the given one.
FIRST = (Fraction(9, 10), Fraction(3, 5))
#: Gains of up to so many items are summed from the largest; those of more are taken for all there are.
GAINS = 8


@dataclass(frozen=True)
class MineSpec:
    min_sup: int
    min_coh: Fraction
    max_size: int | None = 5
    prune: bool = True
    early_stop: bool = True
    item_order: str = "support_asc"

    @classmethod
    def of(cls, min_sup, min_coh, max_size=5, prune=True, early_stop=True, item_order="support_asc") -> MineSpec:
        if not isinstance(min_sup, int) or min_sup < 1:
            raise ValueError("min_sup is a whole number of at least 1")
        if max_size is not None and (not isinstance(max_size, int) or max_size < 2):
            raise ValueError("max_size is a whole number of at least 2, or None")
        if item_order not in ORDERS:
            raise ValueError(f"item_order is one of {ORDERS}")
        if max_size is None and not prune:
            raise ValueError("without pruning max_size must be given")
        return cls(min_sup, ratio(min_coh), max_size, prune, early_stop, item_order)


class Search:
    """One search over one table of sequences: the restricted occurrences, the ranks and the levels so far."""

    def __init__(self, seq: DataFrame, spec: MineSpec, stats: bool = False):
        self.spec, self.spark = spec, seq.sparkSession
        self.freq = cut(frequent_items(seq, spec.min_sup, spec.item_order))
        row = self.freq.agg(F.count(F.lit(1)).alias("f"), F.max("rank").alias("most")).first()
        self.f, self.most = row["f"], row["most"] or 0
        occ = restrict(seq, self.freq, self.f)
        self.occ = written(occ, "occurrences")
        row = self.occ.agg(F.count(F.lit(1)).alias("n"), F.min("t").alias("a"), F.max("t").alias("b")).first()
        self.events, self.span = row["n"], (row["b"] - row["a"] + 1) if row["n"] else 0
        self.ends = (row["a"] or 0, row["b"] or 0)
        self.bucket = STRETCH if self.span > STRETCH else None
        #: Sums of window lengths: longs where none can be too large for them.
        self.whole = "long" if self.events * self.span < 1 << 62 else EXACT
        self.counting, self.stats = stats, []
        self._known_tops: DataFrame | None = None

    @property
    def tops(self) -> DataFrame:
        """(seq_id, f, top): number of frequent items and sums of the r largest supports, r = 1, 2, ... up to max_size."""
        if self._known_tops is None:
            by_support = self.freq if self.spec.item_order == "support_asc" else ranked_items(self.freq.select("seq_id", "item", "sup"), "support_asc")
            sizes = self.freq.groupBy("seq_id").agg(F.max("rank").alias("f"))
            last = by_support.join(self._small(sizes), "seq_id")
            if self.spec.max_size is not None:
                last = last.where(F.col("rank") > F.col("f") - self.spec.max_size)
            largest = last.groupBy("seq_id").agg(F.sort_array(F.collect_list("sup"), asc=False).alias("l"))
            top = F.aggregate("l", F.array().cast("array<long>"), lambda acc, v: F.concat(acc, F.array(F.coalesce(F.try_element_at(acc, F.lit(-1)), F.lit(0).cast("long")) + v)))
            self._known_tops = cut(sizes.join(largest.select("seq_id", top.alias("top")), "seq_id"))
        return self._known_tops

    def _small(self, df: DataFrame) -> DataFrame:
        """``df``, of one row for each item at most, to be broadcast if there are few items."""
        return F.broadcast(df) if self.f <= BROADCAST_ITEMS else df

    # --- children

    def with_cut(self, level: DataFrame, k: int, c: Fraction) -> DataFrame:
        """``level`` with f and cut, the last rank whose suffix passes the bound (0 if none does).

        With the r rarest-first last items as suffix the bound has M = k + r and K = top(r); more items than
        there is room for change neither. The smallest r that passes gives the cut.
        """
        spec = self.spec
        joined = level.join(self._small(self.tops), "seq_id")
        if not spec.prune:
            return joined.withColumn("cut", F.col("f"))

        def passes(r, top):
            return may_reach(F.lit(k) + r, F.col("n"), F.col("s"), top, c)

        if spec.max_size is None:
            room = F.col("f") - F.col("last")
            ways = F.filter(F.sequence(F.lit(1), F.greatest(room, F.lit(1))), lambda r: (r <= room) & passes(r, F.element_at("top", r)))
            least = F.array_min(ways)
        else:
            least = F.lit(None).cast("int")
            for r in range(spec.max_size - k, 0, -1):
                ok = (F.col("f") >= r) & passes(F.lit(r), F.try_element_at("top", F.lit(r)))
                least = F.when(ok, F.lit(r)).otherwise(least)
        return joined.withColumn("cut", F.coalesce(F.col("f") - least + 1, F.lit(0)))

    def children(self, level: DataFrame, k: int, c: Fraction) -> DataFrame:
        """(seq_id, x) of the next level."""
        spec = self.spec
        if spec.item_order == "support_asc" or not spec.prune:
            grown = self.with_cut(level, k, c).where(F.col("cut") > F.col("last"))
            return grown.select("seq_id", F.col("x"), F.explode(F.sequence(F.col("last") + 1, F.col("cut"))).alias("j")).select("seq_id", F.concat("x", F.array("j")).alias("x"))
        # other orders: every suffix has largest supports of its own
        each = level.join(self.tops.select("seq_id", "f"), "seq_id").where(F.col("last") < F.col("f"))
        each = each.select("*", F.explode(F.sequence(F.col("last") + 1, F.col("f"))).alias("j")).join(self._suffix_tops(), ["seq_id", "j"])
        room = F.col("f") - F.col("j") + 1
        r = room if spec.max_size is None else F.least(room, F.lit(spec.max_size - k))
        ok = may_reach(F.lit(k) + r, F.col("n"), F.col("s"), F.element_at("suffix_top", r), c)
        return each.where(ok).select("seq_id", F.concat("x", F.array("j")).alias("x"))

    def _suffix_tops(self) -> DataFrame:
        """(seq_id, j, suffix_top): sums of the r largest supports from rank j on; for the orders kept for comparison."""
        m = self.spec.max_size or self.most
        pairs = self.freq.select("seq_id", F.col("rank").alias("j")).join(self.freq.select("seq_id", "rank", "sup"), "seq_id").where(F.col("rank") >= F.col("j"))
        lists = pairs.groupBy("seq_id", "j").agg(F.slice(F.sort_array(F.collect_list("sup"), asc=False), 1, m).alias("largest"))
        running = F.aggregate("largest", F.array().cast("array<long>"), lambda acc, v: F.concat(acc, F.array(F.coalesce(F.try_element_at(acc, F.lit(-1)), F.lit(0).cast("long")) + v)))
        return lists.select("seq_id", "j", running.alias("suffix_top"))

    # --- what is near

    def reach(self, c: Fraction) -> Fraction:
        """The mean width that no cohesive set exceeds: largest size / threshold."""
        return Fraction(min(self.spec.max_size or self.most, self.most)) / c

    def _room(self, k: int) -> int:
        return min(self.spec.max_size or self.most, self.most) - k

    def _gain(self, k: int):
        """What k items more can make up for, of column gain."""
        return F.element_at("gain", min(self._room(k), GAINS + 1) + 1)

    def _alive(self, k: int, c: Fraction, s):
        """Whether a set of size k, or one that it grows into, can be cohesive: a test that never fails for one that can.

        Widths of a cohesive set are ``reach`` on average, so what the occurrences of X are wider must be made up
        for by others that are narrower: those of the items still to come, at most the gains of the best of them.
        """
        over = s.cast("double") - F.col("n").cast("double") * float(self.reach(c))
        return over <= self._gain(k) * (1 + 1e-9) + 1e-6

    def _saved(self, w, c: Fraction):
        """How much narrower than ``reach`` an occurrence of width w is; in a set of the largest size w is that size at least."""
        m = min(self.spec.max_size or self.most, self.most)
        return F.greatest(F.lit(0.0), F.lit(float(self.reach(c))) - F.greatest(w, F.lit(m)))

    def _gains(self, saved: DataFrame) -> DataFrame:
        """(seq_id, rank, sup, gain) from (seq_id, rank, g), one row per item that meets ``rank``: g is what is saved at its occurrences.

        gain holds the sums of the 0, 1, ... GAINS largest and of all.
        """
        lists = saved.groupBy("seq_id", "rank").agg(F.sum("g").alias("all"), F.slice(F.sort_array(F.collect_list("g"), asc=False), 1, GAINS).alias("g"))
        upto = [F.aggregate(F.slice("g", 1, r), F.lit(0.0), lambda acc, v: acc + v) for r in range(1, GAINS + 1)]
        sums = lists.select("seq_id", "rank", F.array(F.lit(0.0), *upto, F.col("all")).alias("gain"))
        none = F.array(*[F.lit(0.0)] * (GAINS + 2))
        return self.freq.select("seq_id", "rank", "sup").join(sums, ["seq_id", "rank"], "left").withColumn("gain", F.coalesce("gain", none))

    def _with_gains(self, pairs: DataFrame, gains: DataFrame) -> DataFrame:
        """``pairs`` (seq_id, a, b, ..) with sup_a, sup_b and the lesser gain of both."""
        for i in "ab":
            pairs = pairs.join(self._small(gains.select("seq_id", F.col("rank").alias(i), F.col("sup").alias(f"sup_{i}"), F.col("gain").alias(f"gain_{i}"))), ["seq_id", i])
        return pairs.withColumn("gain", F.zip_with("gain_a", "gain_b", lambda x, y: F.least(x, y))).drop("gain_a", "gain_b")

    def _sups(self) -> dict | None:
        """Each sequence's supports by rank, if there are few items."""
        import numpy as np

        if self.f > BROADCAST_ITEMS:
            return None
        found: dict = {}
        for r in self.freq.select("seq_id", "rank", "sup").collect():
            found.setdefault(r["seq_id"], []).append((r["rank"], r["sup"]))
        out = {s: np.zeros(max(k for k, _ in rows) + 1, np.int64) for s, rows in found.items()}
        for s, rows in found.items():
            out[s][[k for k, _ in rows]] = [n for _, n in rows]
        return out

    def every_pair(self) -> DataFrame:
        """(seq_id, a, b) of all pairs of ranks."""
        last = self.freq.groupBy("seq_id").agg(F.max("rank").alias("f"))
        each = self.freq.repartition("seq_id", "rank").join(self._small(last), "seq_id").where(F.col("rank") < F.col("f"))
        return each.select("seq_id", F.col("rank").alias("a"), F.explode(F.sequence(F.col("rank") + 1, F.col("f"))).alias("b"))

    def first_level(self, c: Fraction) -> DataFrame:
        """The pairs that are cohesive or may grow into cohesive sets, with exact sums.

        Every two items of a cohesive set meet within ``reach`` stamps at least once; else all widths exceed it.
        Sequences of up to SENT occurrences are sent to all tasks, each of which looks around the occurrences of
        some items. Of longer ones, all pairs are summed where the alphabet is so small that most of them meet, else
        those that meet often enough in some stretch. Pairs are looked for within NEAR times ``reach``: what does not
        meet there counts as just beyond.
        """
        r = NEAR * int(self.reach(c))
        if self.events <= SENT:
            return self._sent_level(c, r)
        r = max(int(self.reach(c)) + 2, int(NEAR_LONG * self.reach(c)))
        if self.span * (self.most - 1) <= 2 * r * self.events:
            self._tested = None
            level = self.sums(self.every_pair().select("seq_id", F.array("a", "b").alias("x")), 2, c)
            level = cut(level.withColumns({"a": F.element_at("x", 1), "b": F.element_at("x", 2)}))
            saved = level.select("seq_id", F.explode(F.array(*(F.struct(F.col(i).alias("rank"), F.element_at("saved", k).alias("g")) for i, k in (("a", 2), ("b", 1))))).alias("p")).select("seq_id", "p.*")
            level = self._with_gains(level, cut(self._gains(saved)))
        else:
            room, reach = self._room(2), float(self.reach(c))
            least = (1 - stretches.SHARE) * (r + 1 - reach) * (1 - 1e-9)
            largest = min(self.spec.max_size or self.most, self.most)
            met = cut(stretches.near_pairs(self.occ, self.events, *self.ends, self.most + 1, reach, r, largest, room, GAINS, least * 2 * self.spec.min_sup - 1e-6, self._sups()))
            release(self.spark)  # the stretches' shuffles
            columns = min(room, GAINS + 1)
            gains = met.where(F.size("x") == 1).select("seq_id", F.element_at("x", 1).alias("rank"), F.concat(F.array(F.lit(0.0)), "gain").alias("gain"))
            gains = self.freq.select("seq_id", "rank", "sup").join(self._small(gains), ["seq_id", "rank"], "left")
            gains = cut(gains.withColumn("gain", F.coalesce("gain", F.array(*[F.lit(0.0)] * (columns + 1)))))
            pairs = met.where(F.size("x") == 2).select("seq_id", "x", "value", F.element_at("x", 1).alias("a"), F.element_at("x", 2).alias("b"))
            pairs = self._with_gains(pairs, gains)
            pairs = cut(pairs.where(F.col("value") >= (F.col("sup_a") + F.col("sup_b")) * least - 1e-6).select("seq_id", "x", "sup_a", "sup_b", "gain"))
            self._tested = pairs
            level = self.sums(pairs, 2, c).join(pairs, ["seq_id", "x"])
        level = level.where(self._alive(2, c, F.col("s")))
        return cut(level.select("seq_id", "x", "n", "s", "parts", F.col("sup_b").alias("last_n"), "gain"))

    def _sent_level(self, c: Fraction, r: int) -> DataFrame:
        known = self.spark.sparkContext.broadcast(Occurrences(self.occ))
        reach, largest, room = float(self.reach(c)), min(self.spec.max_size or self.most, self.most), self._room(2)
        items = self.freq.select("seq_id", "rank").repartition(4 * self.spark.sparkContext.defaultParallelism, "seq_id", "rank")

        def around(batches):
            yield from meet(batches, known, reach, r, largest, room, GAINS)

        met = cut(items.mapInArrow(around, SCHEMA))
        gains = self._small(met.where(F.col("b").isNull()).select("seq_id", F.col("a").alias("b"), F.col("gain").alias("gain_b")))
        own = self._small(met.where(F.col("b").isNull()).select("seq_id", "a", F.col("gain").alias("gain_a")))
        pairs = met.where(F.col("b").isNotNull()).drop("gain").join(gains, ["seq_id", "b"]).join(own, ["seq_id", "a"])
        self._tested = pairs
        level = pairs.select(
            "seq_id",
            F.array("a", "b").alias("x"),
            (F.col("sup_a") + F.col("sup_b")).alias("n"),
            (F.col("s_a") + F.col("s_b")).cast(self.whole).alias("s"),
            F.array(F.col("s_a").cast(self.whole), F.col("s_b").cast(self.whole)).alias("parts"),
            F.col("sup_b").alias("last_n"),
            F.zip_with("gain_a", "gain_b", lambda x, y: F.least(x, y)).alias("gain"),
        )
        return cut(level.where(self._alive(2, c, F.col("s"))))

    def grow(self, level: DataFrame, pairs: DataFrame, k: int, c: Fraction) -> DataFrame:
        """(seq_id, x, last_n, gain) of the sets of size k + 1 worth summing.

        Two sets that share all but the last item and whose last items are a pair worth it too. The widths at an
        item's occurrences are no less than in any part of the set, which gives a sum from below before any is made.
        """
        columns = ["x", "n", "parts", "last_n", "gain"]
        head, last = F.slice("x", 1, k - 1), F.element_at("x", -1)
        one = level.select("seq_id", head.alias("head"), last.alias("y"), *(F.col(c).alias(f"{c}1") for c in columns))
        two = level.select("seq_id", head.alias("head"), last.alias("z"), *(F.col(c).alias(f"{c}2") for c in columns))
        ends = pairs.select("seq_id", F.element_at("x", 1).alias("y"), F.element_at("x", 2).alias("z"), F.element_at("parts", 1).alias("yz"), F.element_at("parts", 2).alias("zy"))
        both = one.join(two, ["seq_id", "head"]).where(F.col("y") < F.col("z")).join(ends, ["seq_id", "y", "z"])
        parts = [*(F.greatest(F.element_at("parts1", i), F.element_at("parts2", i)) for i in range(1, k)), F.greatest(F.element_at("parts1", k), F.col("yz")), F.greatest(F.element_at("parts2", k), F.col("zy"))]
        grown = both.select(
            "seq_id",
            F.concat("x1", F.array("z")).alias("x"),
            (F.col("n1") + F.col("last_n2")).alias("n"),
            sum(parts[1:], parts[0]).alias("s"),
            F.col("last_n2").alias("last_n"),
            F.zip_with("gain1", "gain2", lambda x, y: F.least(x, y)).alias("gain"),
        )
        self._tested = grown
        return cut(grown.where(self._alive(k + 1, c, F.col("s"))).select("seq_id", "x", "last_n", "gain"))

    # --- levels

    def sums(self, cand: DataFrame, k: int, c: Fraction | None = None) -> DataFrame:
        """(seq_id, x, last, n, s, parts): occurrences, the sum of their widths, and that sum item by item; with ``c`` also what is saved at each."""
        cand = cut(cand.select("seq_id", "x"))
        n = cand.count()
        if max(self.events, n * k * self.events // max(self.f, 1)) > SENT:
            if n <= CANDIDATES:
                return self._stretch_sums(cand, k, c)
            parts = -(-n // CANDIDATES)
            some = [cut(self._stretch_sums(cand.where(F.pmod(F.xxhash64("seq_id", "x"), F.lit(parts)) == i), k, c)) for i in range(parts)]
            return reduce(DataFrame.unionByName, some)
        around = stamps_around(self.occ, cand.select("seq_id", "x"), k, "rank", self.bucket)
        w = shortest(F.col("t"), [F.col(f"p{i}") for i in range(k)], [F.col(f"n{i}") for i in range(k)])
        each = around.select("seq_id", "x", "slot", w.alias("w"))
        own = [F.coalesce(F.sum(F.when(F.col("slot") == i, F.col("w").cast(self.whole))), F.lit(0)).cast(self.whole).alias(f"s{i}") for i in range(k)]
        saved = [F.sum(F.when(F.col("slot") == i, self._saved(F.col("w"), c))).alias(f"g{i}") for i in range(k)] if c and k == 2 else []
        summed = each.groupBy("seq_id", "x").agg(F.count(F.lit(1)).alias("n"), *own, *saved)
        parts = [F.col(f"s{i}") for i in range(k)]
        return summed.select("seq_id", "x", F.element_at("x", -1).alias("last"), "n", sum(parts[1:], parts[0]).alias("s"), F.array(*parts).alias("parts"), *([F.array("g0", "g1").alias("saved")] if saved else []))

    def _stretch_sums(self, cand: DataFrame, k: int, c: Fraction | None) -> DataFrame:
        """``sums`` stretch by stretch: no row of a set is shuffled but its sums."""
        length = stretches.length_of(self.events, self.span, stretches.SMALL if self.f <= stretches.DENSE else stretches.LARGE)
        largest = min(self.spec.max_size or self.most, self.most)
        summed = stretches.sums(self.occ, cand, k, *self.ends, length, largest, float(self.reach(c)) if c else 0.0)
        parts = [F.col(f"s{i}").cast(self.whole) for i in range(k)]
        saved = [F.array(*(f"g{i}" for i in range(k))).alias("saved")] if c and k == 2 else []
        return summed.select("seq_id", "x", F.element_at("x", -1).alias("last"), "n", sum(parts[1:], parts[0]).alias("s"), F.array(*parts).alias("parts"), *saved)

    def _count(self, k: int, tested: DataFrame | None, summed: DataFrame, level: DataFrame, c: Fraction, began: float) -> None:
        """Counts for the statistics, if they are wanted."""
        if not self.counting:
            return
        made = summed.count()
        tried = tested.count() if tested is not None else made
        row = level.agg(F.count(F.lit(1)).alias("alive"), F.sum("n").alias("n"), F.count(F.when(reaches(F.lit(k), F.col("n"), F.col("s"), c), 1)).alias("emitted")).first()
        self.stats.append({"level": k, "tested": tried, "summed": made, "pruned": tried - made, "stopped": made - row["alive"], "occurrences": row["n"] or 0, "emitted": row["emitted"], "seconds": time.time() - began})

    def levels(self, feedback=None):
        """(k, sums of the level's sets, threshold): each level as it is done. ``feedback`` may raise the threshold.

        With early stop the level holds the sets that may be cohesive or grow into cohesive ones; without it all
        that the bound of the branch lets pass, or, without pruning, all.
        """
        if self.most < 2:
            return
        yield from (self._near_levels(feedback) if self.spec.prune and self.spec.early_stop else self._cut_levels(feedback))

    def _near_levels(self, feedback):
        c, k, began = self.spec.min_coh, 2, time.time()
        pairs = level = self.first_level(c)
        summed = level
        while not level.isEmpty():
            self._count(k, self._tested, summed, level, c, began)
            if feedback is not None:
                c = feedback(level, k, c)
            yield k, level, c
            if not self._room(k):
                return
            began = time.time()
            summed = self.grow(level, pairs, k, c)
            if summed.isEmpty():
                return
            k += 1
            level = cut(self.sums(summed, k).join(summed, ["seq_id", "x"]).where(self._alive(k, c, F.col("s"))))

    def _cut_levels(self, feedback):
        c, k, began = self.spec.min_coh, 2, time.time()
        cand = cut(self.every_pair().select("seq_id", F.array("a", "b").alias("x")))
        while not cand.isEmpty():
            level = cut(self.sums(cand, k))
            self._count(k, None, cand, level, c, began)
            if feedback is not None:
                c = feedback(level, k, c)
            yield k, level, c
            if not self._room(k):
                return
            began = time.time()
            cand = cut(self.children(level, k, c))
            k += 1

    def named(self, found: DataFrame) -> DataFrame:
        """``found`` (seq_id, x, ..) with the sorted names of x's items."""
        each = found.select("*", F.explode("x").alias("rank")).join(self._small(self.freq.select("seq_id", "rank", "item")), ["seq_id", "rank"])
        return each.groupBy(*found.columns).agg(F.array_sort(F.collect_list("item")).alias("items"))

    def decode(self, found: DataFrame) -> DataFrame:
        """Patterns with item names, from (seq_id, x, n, s)."""
        named = self.named(found.select("seq_id", "x", "n", "s"))
        k = F.size("items")
        return named.select(
            "seq_id", "items", k.alias("size"), F.col("n").cast("long").alias("n_occ"), F.col("s").cast(EXACT).alias("sum_w"), (F.col("s").cast("double") / F.col("n")).alias("mean_w"), cohesion_value(k, F.col("n"), F.col("s")).alias("cohesion")
        )


def mine_cohesive(seq: DataFrame, min_sup: int, min_coh, max_size: int | None = 5, prune: bool = True, early_stop: bool = True, item_order: str = "support_asc", stats: bool = False):
    """Patterns: all sets of 2 to ``max_size`` items (any number with None), each occurring ``min_sup`` times in
    its sequence, whose cohesion reaches ``min_coh``. With ``stats`` also a DataFrame of counts per level: sets
    tested, summed, left out by a bound before that, stopped after it, cohesive.

    The switches change the work, never the answer: ``prune`` the bounds, ``early_stop`` those by what is near
    (else the bound of the branch alone), ``item_order`` the ranks. Sequences (seq_id) are searched side by side.
    """
    spec = MineSpec.of(min_sup, min_coh, max_size, prune, early_stop, item_order)
    search = Search(seq, spec, stats)
    found = None
    for k, level, c in search.levels():
        own = level.where(reaches(F.lit(k), F.col("n"), F.col("s"), c)).select("seq_id", "x", "n", "s")
        found = own if found is None else found.unionByName(own)
    spark = seq.sparkSession
    patterns = search.decode(found) if found is not None else spark.createDataFrame([], PATTERNS)
    if not stats:
        return patterns
    schema = "level int, tested long, summed long, pruned long, stopped long, occurrences long, emitted long, seconds double"
    return patterns, spark.createDataFrame([tuple(s.values()) for s in search.stats], schema)


def top_cohesive(seq: DataFrame, n: int, min_sup: int, min_coh=0.01, max_size: int | None = 5) -> DataFrame:
    """The ``n`` most cohesive patterns (ties at the end included): after each level the threshold rises to the
    n-th best cohesion so far, so that later levels are cut more. Higher thresholds are tried first: where ``n``
    patterns reach one of them, what is below is not among the first."""
    search = Search(seq, MineSpec.of(min_sup, min_coh, max_size))
    kept: list[DataFrame] = []

    def raised(level, k, c):
        own = level.where(reaches(F.lit(k), F.col("n"), F.col("s"), c)).select("seq_id", "x", "n", "s", F.lit(k).alias("k"))
        kept.append(own)
        every = kept[0]
        for more in kept[1:]:
            every = every.unionByName(more)
        best = every.orderBy(F.desc(cohesion_value(F.col("k"), F.col("n"), F.col("s")))).limit(n).select("k", "n", "s").collect()
        return max(c, min(Fraction(r["k"] * r["n"], int(r["s"])) for r in best)) if len(best) == n else c

    lowest = search.spec.min_coh
    c = lowest
    for start in sorted({max(lowest, f) for f in (*FIRST, lowest)}, reverse=True):
        search.spec = replace(search.spec, min_coh=start)
        kept.clear()
        c = start
        for _, _, c in search.levels(raised):
            pass
        if sum(own.limit(n).count() for own in kept) >= n:
            break
    if not kept:
        return seq.sparkSession.createDataFrame([], PATTERNS)
    every = kept[0]
    for more in kept[1:]:
        every = every.unionByName(more)
    return search.decode(every.where(reaches(F.col("k"), F.col("n"), F.col("s"), c)).drop("k"))


def search_local(events: list[tuple[int, str]], min_sup: int, min_coh, max_size: int | None = 5, first: str | None = None, count: dict | None = None):
    """The depth-first search on one machine, over (t, item) events: [(items, n, s)].

    For small inputs and as a check of the distributed search; ``first`` restricts it to sets whose rarest
    item it is (branches are independent). ``count`` receives the numbers of nodes visited, of sums made, and of
    sums that would be made if each node had its own.
    """
    from collections import Counter

    from ..functions.bounds import c_max
    from .windows import scan_windows

    c = ratio(min_coh)
    sup = Counter(item for _, item in events)
    items = sorted((i for i in sup if sup[i] >= min_sup), key=lambda i: (sup[i], i))
    m = len(items) if max_size is None else max_size
    found, seen = [], {"nodes": 0, "sums": 0, "sums_without_reuse": 0}
    starts = [k for k, i in enumerate(items) if first in (None, i)]
    agenda = [([items[k]], k + 1) for k in reversed(starts)]
    while agenda:
        x, nxt = agenda.pop()
        n = sum(sup[i] for i in x)
        s = n if len(x) == 1 else sum(w for _, w in scan_windows(events, x))
        seen["sums"] += len(x) > 1
        seen["sums_without_reuse"] += len(x) > 1
        if len(x) > 1 and Fraction(len(x) * n, s) >= c:
            found.append((sorted(x), n, s))
        seen["nodes"] += 1
        if len(x) == m:
            continue
        for j in range(nxt, len(items)):
            if c_max(len(x), n, s, [sup[i] for i in items[j:]], m) < c:
                break
            seen["nodes"] += 1
            seen["sums_without_reuse"] += len(x) > 1  # the branch without the item has the same sum
            agenda.append(([*x, items[j]], j + 1))
    if count is not None:
        count.update(seen)
    return found


def mine_local(seq: DataFrame, min_sup: int, min_coh, max_size: int | None = 5) -> DataFrame:
    """Patterns of small sequences by the depth-first search, one task per sequence and first item.

    Every task reads its whole sequence: for sequences that fit a task only.
    """
    import pandas as pd

    freq = frequent_items(seq, min_sup).select("seq_id", F.col("item").alias("first"))
    c = str(ratio(min_coh))

    def run(key, pdf):
        events = sorted(zip(pdf["t"].tolist(), pdf["item"].tolist(), strict=True))
        rows = search_local(events, min_sup, Fraction(c), max_size, key[1])
        return pd.DataFrame([(key[0], x, len(x), n, s, s / n, len(x) * n / s) for x, n, s in rows], columns=["seq_id", "items", "size", "n_occ", "sum_w", "mean_w", "cohesion"])

    return seq.join(freq, "seq_id").groupBy("seq_id", "first").applyInPandas(run, PATTERNS.replace("decimal(38,0)", "long"))
