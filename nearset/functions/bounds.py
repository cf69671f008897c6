"""Cohesion, its upper bound over a branch of the search, and exact tests of both.

For an itemset X of size k with n occurrences and window sum s, and a set of items that may still be added:
the bound is M (n + K) / (s + M K), where M is the largest size and K the most occurrences that additions
can bring (the sum of the largest supports of as many items as still fit).
"""

from __future__ import annotations

from decimal import Decimal
from fractions import Fraction

from pyspark.sql import Column
from pyspark.sql import functions as F

EXACT = "decimal(38,0)"


def ratio(value) -> Fraction:
    """A threshold in (0, 1] without float edges: 0.1 means one tenth."""
    f = Fraction(str(value)) if isinstance(value, float) else Fraction(value) if not isinstance(value, Decimal) else Fraction(str(value))
    if not 0 < f <= 1:
        raise ValueError("the cohesion threshold lies in (0, 1]")
    return f


# --- numbers

def cohesion(k: int, n: int, s: int) -> Fraction:
    return Fraction(1) if k == 0 else Fraction(k * n, s)


def n_max(k: int, supports: list[int], max_size: int | None) -> int:
    """Most occurrences that additions to a set of size k can bring."""
    room = len(supports) if max_size is None else min(max_size - k, len(supports))
    return sum(sorted(supports, reverse=True)[:room]) if room > 0 else 0


def largest(k: int, left: int, max_size: int | None) -> int:
    return k + left if max_size is None else min(max_size, k + left)


def c_max(k: int, n: int, s: int, supports: list[int], max_size: int | None) -> Fraction:
    """Bound on the cohesion of all sets between X and X with items of ``supports``."""
    if k == 0:
        return Fraction(1)
    m, more = largest(k, len(supports), max_size), n_max(k, supports, max_size)
    return Fraction(m * (n + more), s + m * more)


def w_max(k: int, n: int, supports: list[int], max_size: int | None, c: Fraction) -> Fraction:
    """Largest window sum with which the branch can still reach cohesion c."""
    m, more = largest(k, len(supports), max_size), n_max(k, supports, max_size)
    return m * (n + more * (1 - c)) / c


# --- columns

def _exact(c) -> Column:
    return (c if isinstance(c, Column) else F.lit(c)).cast(EXACT)


def reaches(k, n, s, c: Fraction) -> Column:
    """Whether k n / s >= c, in integers."""
    return _exact(k) * _exact(n) * _exact(c.denominator) >= _exact(s) * _exact(c.numerator)


def may_reach(m, n, s, more, c: Fraction) -> Column:
    """Whether the bound M (n + K) / (s + M K) is c or more, in integers."""
    m, n, s, more = (_exact(v) for v in (m, n, s, more))
    return (m * (n + more)).cast(EXACT) * _exact(c.denominator) >= (s + (m * more).cast(EXACT)) * _exact(c.numerator)


def cohesion_value(k, n, s) -> Column:
    """k n / s as the double nearest to a division of exact integers."""
    return ((k if isinstance(k, Column) else F.lit(k)) * n).cast("double") / s.cast("double")
