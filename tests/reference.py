"""Definitions by brute force over all intervals and all sets, for short sequences."""

from __future__ import annotations

import itertools
from collections import Counter
from fractions import Fraction


def events(text: str, gap: int = 1) -> list[tuple[int, str]]:
    return [((i + 1) * gap, c) for i, c in enumerate(text)]


def width(ev, x, t):
    stamps = [u for u, _ in ev]
    found = [e - s + 1 for s in stamps for e in stamps if s <= t <= e and set(x) <= {i for u, i in ev if s <= u <= e}]
    return min(found, default=None)


def sums(ev, x):
    own = [t for t, i in ev if i in x]
    widths = [width(ev, x, t) for t in own]
    return len(own), None if None in widths else sum(widths)


def mine(ev, min_sup, c, m):
    sup = Counter(i for _, i in ev)
    items = sorted(i for i in sup if sup[i] >= min_sup)
    out = {}
    for k in range(2, (m or len(items)) + 1):
        for x in itertools.combinations(items, k):
            n, s = sums(ev, x)
            if Fraction(k * n, s) >= c:
                out[x] = (n, s)
    return out


def minimal_windows(ev, x):
    stamps = [u for u, _ in ev]
    holds = [(s, e) for s in stamps for e in stamps if s <= e and set(x) <= {i for u, i in ev if s <= u <= e}]
    return sorted((s, e) for s, e in holds if not any((a, b) != (s, e) and s <= a and b <= e for a, b in holds))


def window_freq(ev, x, w, edges):
    first, last = ev[0][0], ev[-1][0]
    starts = range(first, last - w + 2) if edges == "inside" else range(first - w + 1, last + 1)
    return sum(set(x) <= {i for u, i in ev if a <= u < a + w} for a in starts)


def disjoint(ev, x, w):
    wins = [v for v in minimal_windows(ev, x) if v[1] - v[0] + 1 <= w]
    best_n, best_s = 0, Fraction(0)
    for r in range(len(wins) + 1):
        for c in itertools.combinations(wins, r):
            if all(a[1] < b[0] for a, b in itertools.pairwise(c)):
                best_n, best_s = max(best_n, r), max(best_s, sum((Fraction(1, e - s + 1) for s, e in c), Fraction(0)))
    return best_n, best_s
