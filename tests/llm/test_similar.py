import itertools
import random

import corpus_pipeline
import numpy as np
import pyarrow as pa
import pytest
from nearset.llm import common, similar, toxicity


def plain(text):
    w = (text or "").lower().split()
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()


def components_by_force(texts):
    """Smallest index reachable over pairs of likeness 4/5."""
    sets, label = [plain(t) for t in texts], list(range(len(texts)))
    near = [(i, j) for i, j in itertools.combinations(range(len(texts)), 2) if sets[i] == sets[j] or 5 * len(sets[i] & sets[j]) >= 4 * len(sets[i] | sets[j])]
    while True:
        old = list(label)
        for i, j in near:
            label[i] = label[j] = min(label[i], label[j])
        if label == old:
            return label


def frame(spark, texts, ids=None):
    return spark.createDataFrame(list(zip(ids or range(len(texts)), texts)), "doc_id long, text string")


def edited(r, words, share):
    return " ".join(f"n{r.randrange(10**6)}" if r.random() < share else w for w in words)


def test_components_are_those_of_all_like_pairs(spark):
    r = random.Random(3)
    bases = [[f"w{r.randrange(400)}" for _ in range(n)] for n in (6, 30, 120, 400)]
    texts = [edited(r, b, s) for b in bases for s in (0, 0.005, 0.01, 0.02, 0.03, 0.05) for _ in range(5)]
    texts += [" ".join(bases[2] + bases[1]), " ".join(bases[2][:100]), "A b c d", "a  b c D", "a b c", "", None, " "]
    want = components_by_force(texts)
    got = {x.doc_id: x.component_id for x in similar.near_copies(frame(spark, texts)).collect()}
    assert [got[i] for i in range(len(texts))] == want
    assert len(set(want)) > 20 and len(want) - len(set(want)) > 20


def test_odd_sketches_never_differ_more_than_the_sets():
    r = np.random.default_rng(5)
    for n in (0, 1, 50, 700, 30_000):
        a = np.unique(r.integers(-(2**62), 2**62, n))
        b = np.unique(np.concatenate((a[: n * 9 // 10], r.integers(-(2**62), 2**62, n // 5))))
        for bits in (512, 8192):
            x, y = (similar._odd(v, bits) for v in (a, b))
            apart, differ = len(np.setxor1d(a, b)), int(np.bitwise_count(x ^ y).sum())
            assert differ <= apart and len(x) == bits // 8
            assert similar._may(len(a) + len(b), differ) or 9 * len(np.intersect1d(a, b)) < 4 * (len(a) + len(b))


def test_prefixes_of_like_sets_meet():
    r = np.random.default_rng(1)
    for n in range(1, 60):
        whole = r.permutation(1000)[: n + 20]
        for gone in range(n + 1):
            a, b = set(whole[:n].tolist()), set(whole[gone : n].tolist())
            if b and 5 * len(b) >= 4 * n:
                assert set(sorted(a)[: similar.prefix_length(n)]) & set(sorted(b)[: similar.prefix_length(len(b))])


def test_pipeline_drops_copies_with_one_word_in_a_hundred_changed(spark):
    """Likeness is about 0.9; fingerprints of such pairs mostly differ in over 3 bits."""
    r = random.Random(8)
    texts = []
    for _ in range(30):
        words = [f"w{r.randrange(5000)}" for _ in range(200)]
        again = list(words)
        for at in (50, 150):
            again[at] = "changed"
        texts += [" ".join(words), " ".join(again)]
    kept = corpus_pipeline.drop_near_copies(spark, frame(spark, texts), "").collect()
    assert sorted(x.doc_id for x in kept) == list(range(0, 60, 2))


def test_batches_without_rows():
    import pyarrow as pa

    kinds = {"a": pa.int64(), "b": pa.int64(), "n": pa.int64(), "x": pa.binary(), "y": pa.binary()}
    batch = pa.RecordBatch.from_arrays([pa.array([], k) for k in kinds.values()], names=list(kinds))
    assert [b.num_rows for b in similar._possible([batch])] == [0]


def test_near_fingerprints_come_first(spark):
    """Pairs of near five-word fingerprints meet in the index of positional bytes; those that are no copies are told apart."""
    r = random.Random(8)
    base = [f"w{r.randrange(5000)}" for _ in range(400)]
    texts = [" ".join(base)] + [" ".join([*base[:i], f"n{i}", *base[i + 1 :]]) for i in (3, 90, 200, 399)] + [" ".join(f"v{r.randrange(5000)}" for _ in range(300)) for _ in range(20)]
    sets = [similar.shingles(t) for t in texts]
    prints = [similar._fingerprint(s) for s in sets]
    for s, fp in zip(sets, prints):
        want = sum(1 << i for i in range(64) if 2 * sum(int(h) >> i & 1 for h in s) > len(s))
        assert fp & (1 << 64) - 1 == want
    near = {(i, j) for i, j in itertools.combinations(range(len(texts)), 2) if ((prints[i] ^ prints[j]) & (1 << 64) - 1).bit_count() <= 3}
    ids = [similar._identity(s) for s in sets]
    distinct = spark.createDataFrame([(h, fp) for h, fp in zip(ids, prints)], "set_id long, fp long")
    got = {tuple(sorted((ids.index(p.a), ids.index(p.b)))) for p in similar._near_fingerprints(distinct).collect()}
    assert near and {i for p in got for i in p} == {i for p in near for i in p}


def test_workers_hash_and_send_few_texts_at_once():
    import pyarrow as pa

    n = 3 * similar.ROWS + 7
    texts = [f"a b c d e f{i}" for i in range(n)]
    batch = pa.RecordBatch.from_arrays([pa.array(range(n), pa.int64()), pa.array(texts)], names=["doc_id", "text"])
    none = np.empty(0, np.int64)
    for found in (similar._marks([batch]), similar._whole([batch]), similar._prefixes([batch], none, none)):
        found = list(found)
        assert max(b.num_rows for b in found) <= similar.ROWS and sum(b.num_rows for b in found) == n


def test_whole_sketches_tell_long_texts_apart():
    """Sketches of one size for all sets are full for long ones and let every pair of these through."""
    r = np.random.default_rng(6)
    for n, m in ((40, 44), (3_000, 3_300), (30_000, 34_000), (60_000, 66_000)):
        a, b = (np.unique(r.integers(-(2**62), 2**62, k)) for k in (n, m))
        c = np.unique(np.concatenate((a[: n * 19 // 20], b[: n // 20])))
        for x, y, like in ((a, b, False), (a, c, True)):
            differ = similar._differ(*(similar._odd(s, similar._bits(len(s))).tobytes() for s in (x, y)))
            assert differ <= len(np.setxor1d(x, y)) and bool(similar._may(len(x) + len(y), differ)) is like


def test_folded_sketches_are_those_of_fewer_buckets():
    s = np.unique(np.random.default_rng(7).integers(-(2**62), 2**62, 5_000))
    for bits in (512, 2048):
        assert similar._folded(similar._odd(s, 8192).tobytes(), bits // 8) == similar._odd(s, bits).tobytes()


def test_near_copies_keep_the_session_s_batch_size(spark):
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(key)
    similar.near_copies(frame(spark, ["a b c", None])).collect()
    assert spark.conf.get(key) == before


def _full_collections(spark):
    beans = spark._jvm.java.lang.management.ManagementFactory.getGarbageCollectorMXBeans()
    return sum(b.getCollectionCount() for b in beans if any(x in b.getName() for x in ("Old", "MarkSweep")))


def test_executors_collect_their_garbage(spark):
    before = _full_collections(spark)  # on a local master the driver is the executor
    common.collect_executors(spark)
    assert _full_collections(spark) > before


def test_release_reaches_the_executors(spark):
    before = _full_collections(spark)
    common.release(spark)
    assert _full_collections(spark) >= before + 2  # the driver's, and the executor's by a task


@pytest.mark.parametrize("stage", [s for _, s in corpus_pipeline.STAGES])
def test_stages_begin_with_emptied_executors(monkeypatch, stage):
    class EmptiedError(Exception):
        pass

    def emptied(spark):
        raise EmptiedError

    class Docs:
        sparkSession = None

    monkeypatch.setattr(common, "release", emptied)
    with pytest.raises(EmptiedError):
        stage(None, Docs(), "")


def test_toxicity_holds_few_rows_at_once(monkeypatch):
    seen, chain = [], toxicity.predict_chain
    monkeypatch.setattr(toxicity, "predict_chain", lambda models, x: seen.append(len(x)) or chain(models, x))
    n = 2 * toxicity.ROWS + 1
    batch = pa.RecordBatch.from_arrays([pa.array(range(n)), pa.array(["bad" if k % 7 == 0 else "good" for k in range(n)])], names=["doc_id", "text"])
    models = {name: np.array([9.0] + [0.0] * k + [-3.0]) for k, name in enumerate(toxicity.CATEGORIES)}
    out = list(toxicity._score([batch], terms={"bad": 0}, models=models, threshold=0.5))
    assert max(seen) <= toxicity.ROWS and sum(seen) == n
    assert [x for b in out for x in b.column(0).to_pylist()] == list(range(n))
    assert [x for b in out for x in b.column(4).to_pylist()] == [k % 7 == 0 for k in range(n)]
