import itertools
import random
from fractions import Fraction

import pytest
from nearset.functions import bounds
from nearset.functions.stemming import stem
from nearset.operators.miner import MineSpec, search_local
from nearset.operators.windows import scan_trace, scan_windows
from reference import events, mine, sums, width


def texts(n, seed, alphabet="abcd", low=4, high=9):
    r = random.Random(seed)
    return ["".join(r.choice(alphabet) for _ in range(r.randint(low, high))) for _ in range(n)]


@pytest.mark.parametrize("m", [2, 3, 4, None])
def test_bound_holds_for_every_set_of_a_branch(m):
    for text in texts(12, 1):
        ev = events(text)
        sup = {i: text.count(i) for i in set(text)}
        for k in (1, 2):
            for x in itertools.combinations(sorted(sup), k):
                rest = [i for i in sorted(sup) if i not in x]
                n, s = sums(ev, x)
                bound = bounds.c_max(k, n, s, [sup[i] for i in rest], m)
                for r in range(min(len(rest), (m or 9) - k) + 1):
                    for more in itertools.combinations(rest, r):
                        z = (*x, *more)
                        nz, sz = sums(ev, z)
                        assert bounds.cohesion(len(z), nz, sz) <= bound
                c = Fraction(3, 5)
                assert (s > bounds.w_max(k, n, [sup[i] for i in rest], m, c)) == (bound < c)


def test_worked_bounds():
    ev = events("acb")
    n, s = sums(ev, "ab")
    assert (n, s) == (2, 6) and bounds.cohesion(2, n, s) == Fraction(2, 3)
    assert bounds.c_max(2, n, s, [1], None) == 1
    n, s = sums(events("abcxacbybac"), "ab")
    assert bounds.c_max(2, n, s, [3], None) == Fraction(27, 23)
    assert bounds.w_max(2, n, [3], None, Fraction(9, 10)) == 21
    assert bounds.c_max(2, n, s, [], None) == bounds.cohesion(2, n, s)
    assert bounds.c_max(0, 0, 0, [1], None) == 1


def test_most_added_occurrences_is_the_largest_sum():
    sup = [5, 1, 3, 2]
    for k in (1, 2, 3):
        assert bounds.n_max(k, sup, 4) == max(sum(c) for r in range(4 - k + 1) for c in itertools.combinations(sup, r))


def test_bound_falls_along_the_suffix():
    for text in texts(20, 2, "abcde", 6, 12):
        ev = events(text)
        items = sorted(set(text), key=lambda i: (text.count(i), i))
        for x in itertools.combinations(items, 2):
            n, s = sums(ev, x)
            rest = [text.count(i) for i in items if i not in x]
            for c in (Fraction(3, 10), Fraction(7, 10), Fraction(1)):
                ok = [bounds.c_max(2, n, s, rest[j:], 4) >= c for j in range(len(rest) + 1)]
                assert ok == sorted(ok, reverse=True)


def test_scan_equals_definition_and_stops_early():
    for text in texts(40, 3, "abcx", 4, 14):
        ev = events(text, 2)
        for x in ("ab", "abc"):
            if not set(x) <= set(text):
                assert all(w is None for _, w in scan_windows(ev, x))
                continue
            got = dict(scan_windows(ev, x))
            assert got == {t: width(ev, x, t) for t, i in ev if i in x}
            total = sum(got.values())
            assert scan_windows(ev, x, total) is not None
            assert scan_windows(ev, x, total - 1) is None or total - 1 < 0 or sum(w for _, w in scan_windows(ev, x, total - 1)) == total


def test_traced_sequence():
    ev = events("aabccccacb")
    assert [w for _, w in sorted(scan_windows(ev, "abc"))] == [4, 3, 3, 3, 4, 5, 4, 3, 3, 3]
    rows = scan_trace(ev, "abc")
    assert rows[0][3] == 2 and rows[-1][2] == 3 and rows[-1][3] is None
    final = {t for t, w in rows[7][5].items()}
    assert {4, 5} <= final


def test_local_search_equals_definition():
    for text in texts(25, 4, "abcde", 5, 12):
        for m in (2, 3, None):
            for c in (Fraction(1, 2), Fraction(4, 5), Fraction(1)):
                got = {tuple(x): (n, s) for x, n, s in search_local(events(text), 1, c, m)}
                assert got == mine(events(text), 1, c, m)


def test_bad_parameters():
    for bad in ({"min_sup": 0}, {"min_coh": 0}, {"min_coh": 1.5}, {"max_size": 1}, {"item_order": "x"}, {"max_size": None, "prune": False}):
        with pytest.raises(ValueError):
            MineSpec.of(**({"min_sup": 1, "min_coh": 0.5} | bad))


def test_published_stems():
    pairs = "caresses caress ponies poni feed feed agreed agre plastered plaster motoring motor hopping hop filing file happy happi relational relat vietnamization vietnam adjustment adjust controll control roll roll"
    words = pairs.split()
    assert [stem(w) for w in words[::2]] == words[1::2]
