"""Pairs in long sequences are told by their sums over all stretches; the first patterns by high thresholds first."""

import random
from fractions import Fraction

from nearset.operators import miner, stretches
from nearset.plans import workloads
from reference import mine


def chance(n=1200, f=60, seed=3):
    """Rare items that meet by chance, and a planted pair."""
    r = random.Random(seed)
    items = [f"i{r.randrange(f):02}" for _ in range(n)]
    for i in range(5, n - 1, 97):
        items[i : i + 2] = ["p", "q"]
    return [(t, i) for t, i in enumerate(items, 1)]


def sequence(spark, events):
    return spark.createDataFrame([("", t, i) for t, i in events], "seq_id string, t long, item string")


def test_chance_meetings_in_one_stretch_are_no_candidates(spark, monkeypatch):
    monkeypatch.setattr(miner, "SENT", 0)
    monkeypatch.setattr(stretches, "LARGE", 40)
    events = chance()
    search = miner.Search(sequence(spark, events), miner.MineSpec.of(8, Fraction(2, 3), 2))
    level = search.first_level(search.spec.min_coh).collect()
    names = {r["rank"]: r["item"] for r in search.freq.collect()}
    assert {("p", "q")} <= {tuple(sorted(names[i] for i in r["x"])) for r in level}
    assert search._tested.count() < 20


def test_many_occurrences_of_sets_are_summed_by_stretches(spark, monkeypatch):
    r = random.Random(8)
    events = [(t, "abcdef"[r.randrange(6)]) for t in range(1, 61)]
    want = mine(events, 1, Fraction(1, 2), 3)
    monkeypatch.setattr(miner, "SENT", 200)  # more than the events, fewer than the occurrences of the triples
    stamps, sizes = miner.stamps_around, []
    monkeypatch.setattr(miner, "stamps_around", lambda occ, cand, k, *a: sizes.append(k) or stamps(occ, cand, k, *a))
    got = {tuple(p["items"]): (p["n_occ"], int(p["sum_w"])) for p in miner.mine_cohesive(sequence(spark, events), 1, Fraction(1, 2), 3).collect()}
    assert got == want and any(len(x) == 3 for x in want) and not sizes


def test_first_patterns_are_looked_for_at_high_thresholds_first(spark, monkeypatch):
    events, tried = chance(400, 12), []
    levels = miner.Search.levels
    monkeypatch.setattr(miner.Search, "levels", lambda self, feedback=None: tried.append(self.spec.min_coh) or levels(self, feedback))
    whole = miner.mine_cohesive(sequence(spark, events), 3, Fraction(1, 4), 2).collect()
    every = sorted((-Fraction(2 * p["n_occ"], int(p["sum_w"])), tuple(p["items"])) for p in whole)
    assert every[0][0] == -1 and every[4][0] > -Fraction(3, 5)
    for n, rounds in ((1, 1), (5, 3)):
        tried.clear()
        got = {tuple(p["items"]) for p in miner.top_cohesive(sequence(spark, events), n, 3, Fraction(1, 4), 2).collect()}
        assert got == {x for v, x in every if v <= every[n - 1][0]}
        assert tried == [Fraction(9, 10), Fraction(3, 5), Fraction(1, 4)][:rounds]


def test_first_sets_by_windows_are_asked_for_as_such(spark, monkeypatch):
    asked = []
    monkeypatch.setattr(workloads, "seq_of", lambda *a: None)
    monkeypatch.setattr(workloads.baselines, "mine_windows", lambda *a, top=None: asked.append(top) or spark.createDataFrame([], "seq_id string, method string, items array<string>, size int, value double, sup_sum long"))
    workloads.Q["top5_window_freq"](spark, "")
    assert asked == [5]
