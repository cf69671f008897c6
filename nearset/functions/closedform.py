"""Column expressions over the last and next stamps of an itemset's items around an occurrence."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Stands for a stamp that does not exist; larger than any.
NEVER = 1 << 62


def shortest(t: Column, prv: list[Column], nxt: list[Column]) -> Column:
    """Length of the shortest interval around t that holds all items; null if some item never occurs.

    ``prv[i]`` and ``nxt[i]`` are item i's last stamp up to t and first stamp from t (null if none). An
    interval that starts at s holds item i if prv[i] >= s, and has to reach nxt[i] otherwise. Only t and the
    prv are worth starting at, so that k + 1 starts of k items each settle it, without any loop over rows.
    """
    ahead = [F.coalesce(n, F.lit(NEVER)) for n in nxt]
    lengths = []
    for s in [t, *prv]:
        reach = F.greatest(t, *(F.when(p.isNotNull() & (p >= s), t).otherwise(a) for p, a in zip(prv, ahead, strict=True)))
        lengths.append(F.when(s.isNotNull() & (reach < F.lit(NEVER)), reach - s + 1))
    return reduce(lambda a, b: F.least(a, b), lengths)  # least() passes over nulls


def whole_start(prv: list[Column]) -> Column:
    """Start of the shortest interval that ends at t and holds all items; null before all have occurred."""
    every = reduce(lambda a, b: a & b, [p.isNotNull() for p in prv])
    return F.when(every, F.least(*prv) if len(prv) > 1 else prv[0])
