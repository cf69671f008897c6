"""SQL names for the measures: functions, a table function and an entry for text statements."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def register(spark: SparkSession) -> None:
    """Registers stem_word(word), cohesion_of(k, n, s), cohesion_agg(items, stamps), min_occurrence(items, stamps, x)
    and the table functions minimal_windows(items, stamps, x) and scan_trace(items, stamps, x)."""
    from ..operators.textprep import stem_udf

    spark.udf.register("stem_word", stem_udf())
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION cohesion_of(k BIGINT, n BIGINT, s DECIMAL(38,0)) RETURNS DOUBLE RETURN CAST(k * n AS DOUBLE) / CAST(s AS DOUBLE)")
    spark.udf.register("cohesion_agg", cohesion_agg())
    spark.udf.register("min_occurrence", min_occurrence())
    spark.udtf.register("minimal_windows", minimal_windows_udtf())
    spark.udtf.register("scan_trace", scan_trace_udtf())


def min_occurrence():
    """Map from each stamp of an item of x, in one small sequence given as two arrays, to its shortest interval's length."""
    import pandas as pd

    def widths(items, stamps, x):
        from nearset.operators.windows import scan_windows

        return pd.Series([{int(t): w for t, w in scan_windows(sorted(zip((int(t) for t in s), i, strict=True)), set(q))} for i, s, q in zip(items, stamps, x, strict=True)])

    widths.__annotations__ = {"items": pd.Series, "stamps": pd.Series, "x": pd.Series, "return": pd.Series}
    return F.pandas_udf(widths, "map<long,long>")


def scan_trace_udtf():
    from pyspark.sql.functions import udtf

    class ScanTrace:
        """Rows (t, item, previous, next, open, closed) of the pass over one small sequence given as two arrays."""

        def eval(self, items, stamps, x):
            from nearset.operators.windows import scan_trace

            for t, item, prv, nxt, widths, closed in scan_trace(sorted(zip(stamps, items, strict=True)), set(x)):
                text = lambda d: ",".join(f"{u}:{w}" for u, w in sorted(d.items()))
                yield t, item, prv, nxt, text({u: w for u, w in widths.items() if u not in closed}), text(closed)

    return udtf(ScanTrace, returnType="t long, item string, previous long, next long, open string, closed string")


def cohesion_agg():
    """Grouped aggregate of a small group's events: the cohesion of all items in it."""
    import pandas as pd

    def agg(items, stamps):
        from nearset.operators.windows import scan_windows

        events = sorted((int(t), i) for t, i in zip(stamps, items, strict=True) if i is not None)
        x = {i for _, i in events}
        return len(x) * len(events) / sum(w for _, w in scan_windows(events, x)) if events else float("nan")

    agg.__annotations__ = {"items": pd.Series, "stamps": pd.Series, "return": float}
    return F.pandas_udf(agg, "double")


def minimal_windows_udtf():
    from pyspark.sql.functions import udtf

    class MinimalWindows:
        """Rows (s, e) of the minimal windows of x in one small sequence given as two arrays."""

        def eval(self, items, stamps, x):
            last, was = {}, None
            for t, i in sorted(zip(stamps, items, strict=True)):
                if i not in x:
                    continue
                last[i] = t
                if len(last) == len(set(x)):
                    start = min(last.values())
                    if was is None or start > was:
                        yield start, t
                    was = start

    return udtf(MinimalWindows, returnType="s long, e long")


def mine_view(spark: SparkSession, view: str, min_sup: int, min_coh, max_size: int | None = 5) -> DataFrame:
    """Patterns of the sequence in a temporary view with columns (seq_id, t, item)."""
    from ..operators.miner import mine_cohesive

    return mine_cohesive(spark.table(view).select(F.col("seq_id"), F.col("t").cast("long").alias("t"), "item"), min_sup, min_coh, max_size)
