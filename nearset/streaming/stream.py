"""Event streams: supports by windows, and the running cohesion of watched itemsets."""

from __future__ import annotations

import json
from collections.abc import Iterator

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def clean_stream(df: DataFrame, ts: str = "ts", key: str = "event_id", delay: str = "10 minutes") -> DataFrame:
    """``df`` with a watermark; an event that comes again within it counts once."""
    return df.withWatermark(ts, delay).dropDuplicatesWithinWatermark([key])


def stream_support(df: DataFrame, kind: str = "tumbling", size: str = "1 hour", slide: str | None = None, gap: str = "10 minutes", ts: str = "ts", item: str = "item") -> DataFrame:
    """(start, end, item, sup) per tumbling, sliding or session window (sessions are per item); for batches too."""
    windows = {"tumbling": lambda: F.window(ts, size), "sliding": lambda: F.window(ts, size, slide), "session": lambda: F.session_window(ts, gap)}
    if kind not in windows:
        raise ValueError("kind is tumbling, sliding or session")
    grouped = df.groupBy(windows[kind]().alias("w"), item).agg(F.count(F.lit(1)).alias("sup"))
    return grouped.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), F.col(item).alias("item"), "sup")


def stream_window_freq(df: DataFrame, x: list[str], size: str, slide: str, ts: str = "ts", item: str = "item") -> DataFrame:
    """(start, holds): sliding windows in which all items of x occur."""
    held = df.where(F.col(item).isin(x)).groupBy(F.window(ts, size, slide).alias("w")).agg(F.size(F.collect_set(item)).alias("n"))
    return held.where(F.col("n") == len(set(x))).select(F.col("w.start").alias("start"), F.lit(True).alias("holds"))


def stream_pairs(a: DataFrame, b: DataFrame, within: str, ts: str = "ts", key: str | None = None) -> DataFrame:
    """Events of two watermarked streams at most ``within`` apart (of the same key, if given)."""
    near = (F.col(f"a.{ts}") >= F.col(f"b.{ts}") - F.expr(f"INTERVAL {within}")) & (F.col(f"a.{ts}") <= F.col(f"b.{ts}") + F.expr(f"INTERVAL {within}"))
    if key:
        near = near & (F.col(f"a.{key}") == F.col(f"b.{key}"))
    return a.alias("a").join(b.alias("b"), near)


class Watch:
    """Window sums of one itemset over events in order; closed widths are final, open ones provisional."""

    def __init__(self, x, saved: str | None = None):
        self.x = set(x)
        s = json.loads(saved) if saved else {"last": {}, "open": [], "n": 0, "sum": 0}
        self.last, self.open, self.n, self.sum = s["last"], s["open"], s["n"], s["sum"]

    def saved(self) -> str:
        return json.dumps({"last": self.last, "open": self.open, "n": self.n, "sum": self.sum})

    def add(self, t: int, item: str) -> None:
        if item not in self.x:
            return
        self.n += 1
        self.last[item] = t
        self.open.append([t, None])
        if len(self.last) == len(self.x):
            start = min(self.last.values())
            for o in self.open:
                w = t - min(start, o[0]) + 1
                o[1] = w if o[1] is None else min(o[1], w)
        final = [o for o in self.open if o[1] is not None and o[1] <= t - o[0] + 1]
        self.sum += sum(o[1] for o in final)
        self.open = [o for o in self.open if o not in final]

    def result(self) -> tuple[int, int, int, float | None]:
        """(occurrences, sum so far, open ones, cohesion if no event followed)."""
        total = self.sum + sum(o[1] or 0 for o in self.open)
        whole = all(o[1] is not None for o in self.open) and self.n
        return self.n, total, len(self.open), len(self.x) * self.n / total if whole else None


WATCHED = "seq_id string, items string, n long, sum_w long, open long, cohesion double, late long"


def stream_cohesion(df: DataFrame, watch: list[list[str]], delay: str = "10 minutes", ts: str = "ts") -> DataFrame:
    """Running cohesion of the watched itemsets, per sequence, over a stream of (seq_id, t, item, ts) events.

    Events wait in the state until the watermark has passed them, and are then taken in the order of their
    stamps; what comes later than that is dropped and counted in ``late``. The last output of a sequence
    still leaves out the events that wait.
    """
    import pandas as pd
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    sets = [sorted(set(x)) for x in watch]

    def step(key, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        saved, waiting, late, upto = state.get if state.exists else (json.dumps([None] * len(sets)), "[]", 0, -1)
        watches = [Watch(x, s) for x, s in zip(sets, json.loads(saved), strict=True)]
        queue = json.loads(waiting)
        mark = state.getCurrentWatermarkMs()
        for pdf in batches:
            for t, item, ms in zip(pdf["t"].tolist(), pdf["item"].tolist(), (pdf[ts].astype("datetime64[ms]").astype("int64")).tolist(), strict=True):
                if t <= upto:
                    late += 1
                else:
                    queue.append([t, item, ms])
        queue.sort()
        ready = 0
        while ready < len(queue) and queue[ready][2] <= mark:
            for w in watches:
                w.add(queue[ready][0], queue[ready][1])
            upto = queue[ready][0]
            ready += 1
        queue = queue[ready:]
        state.update((json.dumps([w.saved() for w in watches]), json.dumps(queue), late, upto))
        if queue:
            state.setTimeoutTimestamp(max(mark + 1, queue[0][2] + 1))
        rows = [(key[0], "|".join(x), *w.result(), late) for x, w in zip(sets, watches, strict=True)]
        yield pd.DataFrame(rows, columns=["seq_id", "items", "n", "sum_w", "open", "cohesion", "late"])

    marked = df.withWatermark(ts, delay)
    return marked.groupBy("seq_id").applyInPandasWithState(step, WATCHED, "saved string, waiting string, late long, upto long", "update", GroupStateTimeout.EventTimeTimeout)
