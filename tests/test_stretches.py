"""Long sequences stretch by stretch: what a stretch leaves out must not be missing."""

import random
from fractions import Fraction

import pytest
from nearset.operators import baselines, miner, stretches
from reference import mine


def sequences(r):
    rows = []
    for key, (n, f, step) in {"a": (60, 9, 1), "b": (45, 5, 3), "c": (70, 25, 2)}.items():
        rows += [(key, 5 + (i + 1) * step, f"i{min(r.randrange(f), r.randrange(f)):02}") for i in range(n)]
    return rows


@pytest.mark.parametrize("length, dense", [(40, 64), (25, 64)])
def test_search_over_many_stretches(spark, monkeypatch, length, dense):
    monkeypatch.setattr(miner, "SENT", 0)
    monkeypatch.setattr(stretches, "LARGE", length)
    monkeypatch.setattr(stretches, "SMALL", length)
    monkeypatch.setattr(stretches, "DENSE", dense)  # the workers have their own; the driver's says how long a stretch is
    rows = sequences(random.Random(length))
    want = {}
    for key in "abc":
        own = [(t, i) for k, t, i in rows if k == key]
        want |= {(key, *x): v for x, v in mine(own, 2, Fraction(2, 5), 3).items()}
    s = spark.createDataFrame(rows, "seq_id string, t long, item string")
    got = {(p["seq_id"], *p["items"]): (p["n_occ"], int(p["sum_w"])) for p in miner.mine_cohesive(s, 2, Fraction(2, 5), 3).collect()}
    assert got == want and len(want) > 10


def test_sparse_and_dense_sums_agree(monkeypatch):
    import numpy as np
    import pyarrow as pa

    r = np.random.default_rng(4)
    t = np.arange(1, 400)
    rank = np.minimum(r.integers(1, 9, 399), r.integers(1, 9, 399))
    table = pa.table({"t": pa.array(t), "rank": pa.array(rank.astype(np.int32))})
    x = np.array([(a, b, c) for a in range(1, 9) for b in range(a + 1, 9) for c in range(b + 1, 9)], np.int32)

    class Known:
        value = {"": x}

    key = (pa.scalar(""), pa.scalar(1))
    found = []
    for dense in (64, 0):
        monkeypatch.setattr(stretches, "DENSE", dense)
        found.append(stretches._sum(key, table, Known, 200, 3, 12.0).select(["x", "n", "parts"]).to_pylist())
    assert found[0] == found[1] and len(found[0]) == len(x)


@pytest.mark.parametrize("method, least", [("window_freq", 9), ("disjoint_freq", 4), ("weighted_freq", 1.5)])
def test_windows_over_many_stretches(spark, monkeypatch, method, least):
    rows = sequences(random.Random(11))
    s = spark.createDataFrame(rows, "seq_id string, t long, item string").cache()
    for edges in ("inside", "overhang"):
        every = []
        for stretch, length in ((1 << 18, 1 << 21), (4, 60)):
            monkeypatch.setattr(baselines, "STRETCH", stretch)
            monkeypatch.setattr(stretches, "LARGE", length)
            got = baselines.mine_windows(s, method, 6, least, 4, edges, 1).collect()
            every.append({(p["seq_id"], *p["items"]): (round(p["value"], 9), p["sup_sum"], p["size"]) for p in got})
        assert every[0] == every[1] and max(len(x) for x in every[0]) > 3


def test_near_pairs_of_all_cohesive_sets_are_found_in_some_stretch():
    import itertools

    import numpy as np
    import pyarrow as pa

    for seed, size, length in itertools.product(range(2), (2, 3), (7, 12)):
        r = random.Random(seed)
        events = [(t, r.randrange(1, 8)) for t in range(1, 29)]
        c = Fraction(2, 5)
        reach = size / float(c)
        radius, found = 2 * int(reach), set()
        for b in range(28 // length + 1):
            near = [(t, i) for t, i in events if b * length - radius <= t < (b + 1) * length + radius]
            table = pa.table({"t": pa.array([t for t, _ in near], pa.int64()), "rank": pa.array([i for _, i in near], pa.int32())})
            rows = stretches._near((pa.scalar(""), pa.scalar(b)), table, length, reach, radius, size, size - 2, 8).to_pylist()
            found |= {(p["a"], p["b"]) for p in rows if p["b"] is not None}
        want = mine([(t, f"{i:02}") for t, i in events], 2, c, size)
        assert want
        for x in want:
            assert set(itertools.combinations(sorted(map(int, x)), 2)) <= found
    assert np.isfinite(reach)


def test_pairs_by_windows_send_no_candidates_to_the_driver(spark, monkeypatch):
    from reference import window_freq

    rows = [(t, i) for k, t, i in sequences(random.Random(5)) if k == "a"]
    s = spark.createDataFrame([("a", t, i) for t, i in rows], "seq_id string, t long, item string")
    monkeypatch.setattr(baselines, "STRETCH", 4)
    monkeypatch.setattr(stretches, "LARGE", 25)
    monkeypatch.setattr(stretches, "collected", None)
    got = {tuple(p["items"]): p["value"] for p in baselines.mine_windows(s, "window_freq", 6, 9, 2).collect()}
    items = sorted({i for _, i in rows})
    want = {(a, b): window_freq(rows, {a, b}, 6, "inside") for a in items for b in items if a < b}
    assert got == {x: v for x, v in want.items() if v >= 9} and len(got) > 3


def test_windows_of_a_pair_are_not_taken_for_another_ones():
    import numpy as np
    import pyarrow as pa

    class Known:
        value = {"": np.array([(1, 7)], np.int32)}

    # the stretch has ranks up to 4: code 1 * 5 + 7 would be that of 2 and 2, 1 * 4 + 7 that of 2 and 3
    table = pa.table({"t": pa.array([1, 2, 3], pa.int64()), "rank": pa.array([2, 3, 3], pa.int32())})
    found = stretches._windows((pa.scalar(""), pa.scalar(0)), table, Known, 2, 10, "weighted_freq", 3, limits={"": (1, 3)}, edges="inside", keep=True)
    assert found.num_rows == 0
    table = pa.table({"t": pa.array([1, 2], pa.int64()), "rank": pa.array([2, 4], pa.int32())})
    Known.value = {"": np.array([(1, 9)], np.int32)}  # 1 * 5 + 9 is 2 * 5 + 4
    found = stretches._windows((pa.scalar(""), pa.scalar(0)), table, Known, 2, 10, "weighted_freq", 3, limits={"": (1, 2)}, edges="inside", keep=True)
    assert found.num_rows == 0


def test_a_stretch_is_gone_through_once(monkeypatch):
    """Blocks of a stretch give the sums of all pairs that one block gives, and no block looks at the whole stretch again."""
    import numpy as np
    import pyarrow as pa

    r = np.random.default_rng(3)
    t = np.cumsum(r.integers(1, 3, 900))
    rank = np.minimum(r.integers(1, 40, 900), r.integers(1, 40, 900))
    table = pa.table({"t": pa.array(t), "rank": pa.array(rank.astype(np.int32))}).take(pa.array(r.permutation(900)))
    seen, one = [], stretches._block_sums
    monkeypatch.setattr(stretches, "_block_sums", lambda t, *more: seen.append(len(t)) or one(t, *more))

    def found(method, alphabet, edges):
        rows = stretches._pair_sums((pa.scalar("a"), pa.scalar(1)), table, alphabet, 4, 500, method, 6, {"a": (1, 1400)}, edges).to_pylist()
        got = {}
        for p in rows:
            for c, x in zip(np.cumsum(stretches._unpacked(p["steps"], p["n"])).tolist(), stretches._unpacked(p["sums"], p["n"]).tolist()):
                assert divmod(c, alphabet) not in got
                got[divmod(c, alphabet)] = x
        return got

    for method in stretches.UNITS:
        for edges in ("inside", "overhang"):
            want = found(method, 40, edges)
            with monkeypatch.context() as m:
                m.setattr(stretches, "BLOCK", 60)
                seen.clear()
                assert found(method, 40, edges) == want and len(want) > 300
                assert len(seen) > 5 and sum(seen) < 900
            assert found(method, 1 << 28, edges) == want  # codes too large to be packed with rows


@pytest.mark.parametrize("method, least", [("disjoint_freq", 2), ("weighted_freq", 0.5)])
def test_first_sets_are_those_of_the_whole_search(spark, monkeypatch, method, least):
    from nearset.operators import compare

    s = spark.createDataFrame([x for x in sequences(random.Random(11)) if x[0] != "c"], "seq_id string, t long, item string").cache()
    monkeypatch.setattr(baselines, "STRETCH", 4)
    monkeypatch.setattr(stretches, "LARGE", 60)
    monkeypatch.setattr(baselines, "FIRST_ITEMS", 5)
    whole = baselines.mine_windows(s, method, 6, least, 3).localCheckpoint()
    some = baselines.mine_windows(s, method, 6, least, 3, top=5).localCheckpoint()
    want, got = (compare.rank_patterns(x, top=5).orderBy("rank").collect() for x in (whole, some))
    assert got == want and len(want) == 5 and some.count() < whole.count()
