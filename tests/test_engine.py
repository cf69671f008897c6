import os
import random
from fractions import Fraction

import pytest
from nearset.functions.cluster import global_rank
from nearset.operators import baselines, compare, measures, miner, sequence, support, textprep, windows
from nearset.sources import tables
from nearset.streaming import stream
from pyspark.sql import functions as F
from reference import disjoint, events, mine, minimal_windows, width, window_freq

TEXTS = ["abcxacbybac", "axbcdayb", "axyzbcd", "aabccccacb"]


def cand(spark, *sets):
    return spark.createDataFrame([(list(x),) for x in sets], "x array<string>")


def patterns(df):
    return {tuple(r["items"]): (r["n_occ"], int(r["sum_w"])) for r in df.collect()}


@pytest.fixture(scope="module")
def four(spark):
    rows = [(text, t, i) for text in TEXTS for t, i in events(text)]
    return spark.createDataFrame(rows, "seq_id string, t long, item string")


@pytest.mark.parametrize("bucket", [None, 3])
@pytest.mark.parametrize("x", ["ab", "abc"])
def test_windows_equal_definition(spark, four, x, bucket):
    got = {}
    for r in windows.min_occurrences(four, cand(spark, x), len(x), bucket=bucket).collect():
        got.setdefault(r["seq_id"], {})[r["t"]] = r["w"]
    wins = {}
    for r in windows.minimal_windows(four, cand(spark, x), len(x), bucket=bucket).collect():
        wins.setdefault(r["seq_id"], []).append((r["s"], r["e"]))
    for text in TEXTS:
        ev = events(text)
        assert got.get(text, {}) == {t: width(ev, x, t) for t, i in ev if i in x}
        assert sorted(wins.get(text, [])) == minimal_windows(ev, x)


def test_window_measures_equal_definition(spark, four):
    for w in (3, 5):
        for edges in ("inside", "overhang"):
            got = {r["seq_id"]: r["value"] for r in measures.window_freq(four, cand(spark, "ab"), 2, w, edges).collect()}
            for text in TEXTS:
                assert got.get(text, 0) == window_freq(events(text), "ab", w, edges)
            stretches = {r["seq_id"]: r["value"] for r in measures.window_freq(four, cand(spark, "ab"), 2, w, edges, bucket=3).collect()}
            assert stretches == got
        for bucket in (None, 3):
            got = {r["seq_id"]: r for r in measures.disjoint_measures(four, cand(spark, "ab"), 2, w, bucket=bucket).collect()}
            for text in TEXTS:
                n, s = disjoint(events(text), "ab", w)
                assert (got[text]["disjoint"] if text in got else 0) == n
                assert (got[text]["weighted"] if text in got else 0) == float(s)


def test_graph_cohesion(spark):
    s = sequence.letters(spark, "abcd")
    assert [measures.graph_cohesion(s, cand(spark, x), len(x)).first()["value"] for x in ("ab", "abc", "abcd")] == [1, 0.75, 0.6]


def test_coverage_grows_with_items(spark):
    s = sequence.letters(spark, "abcacbcab")
    a, b = (measures.coverage_interest(s, cand(spark, x), len(x)).first()["coverage"] for x in ("ab", "abc"))
    assert a < b == 1


def test_miner_equals_definition_whatever_the_switches(spark):
    r = random.Random(9)
    text = "".join(r.choice("abcde") for _ in range(16))
    want = mine(events(text), 2, Fraction(3, 5), 4)
    s = sequence.letters(spark, text)
    for switches in ({}, {"prune": False}, {"early_stop": False}, {"item_order": "lexical"}):
        assert patterns(miner.mine_cohesive(s, 2, 0.6, 4, **switches)) == want
    assert patterns(miner.mine_local(s, 2, 0.6, 4)) == want


def test_unbounded_miner_and_top(spark):
    s = sequence.letters(spark, "abcxacbybac")
    assert patterns(miner.mine_cohesive(s, 3, 0.9, None)) == {("a", "b", "c"): (9, 27)}
    assert patterns(miner.mine_cohesive(s, 3, 0.9, 2)) == {}
    assert set(patterns(miner.top_cohesive(s, 1, 3, 0.5, 3))) == {("a", "b", "c")}


def test_keyed_sequences_are_searched_side_by_side(spark, four):
    rows = miner.mine_cohesive(four, 2, 0.6, 3).collect()
    for text in TEXTS:
        got = {tuple(r["items"]): (r["n_occ"], int(r["sum_w"])) for r in rows if r["seq_id"] == text}
        assert got == mine(events(text), 2, Fraction(3, 5), 3)


def test_empty_and_tiny_sequences(spark):
    none = spark.createDataFrame([], "seq_id string, t long, item string")
    assert miner.mine_cohesive(none, 1, 0.5).count() == 0
    assert miner.mine_cohesive(sequence.letters(spark, "a"), 1, 0.5).count() == 0
    assert miner.mine_cohesive(sequence.letters(spark, "abab"), 9, 0.5).count() == 0


@pytest.mark.parametrize("sent, near", [(miner.SENT, 4), (0, 4), (0, 1)])
def test_what_is_near_finds_all_cohesive_sets(spark, monkeypatch, sent, near):
    """Sequences sent to the tasks, all pairs summed, and pairs found by a join."""
    monkeypatch.setattr(miner, "SENT", sent)
    monkeypatch.setattr(miner, "NEAR", near)
    r = random.Random(3)
    rows, want = [], {}
    for key, (n, f, stretch) in {"a": (26, 7, 1), "b": (18, 5, 3), "c": (40, 20, 2)}.items():
        ev = [((i + 1) * stretch, f"i{min(r.randrange(f), r.randrange(f)):02}") for i in range(n)]
        rows += [(key, t, i) for t, i in ev]
        want |= {(key, *x): v for x, v in mine(ev, 2, Fraction(1, 3), 3 if key == "c" else 4).items()}
    s = spark.createDataFrame(rows, "seq_id string, t long, item string")
    got = {(p["seq_id"], *p["items"]): (p["n_occ"], int(p["sum_w"])) for p in miner.mine_cohesive(s, 2, Fraction(1, 3), 4).collect()}
    assert {k: v for k, v in got.items() if k[0] != "c" or len(k) < 5} == want and len(want) > 20


def test_sequences_and_ranks(spark):
    df = spark.createDataFrame([(3, "b", 1), (1, "a", 1), (2, None, 1), (9, "c", 2), (4, "d", 2)], "o int, i string, k int")
    assert [(r.t, r.item) for r in sequence.to_sequence(df, "i", ["o"]).orderBy("t").collect()] == [(1, "a"), (2, "b"), (3, "d"), (4, "c")]
    keyed = sequence.to_sequence(df, "i", ["o"], seq_id="k").orderBy("seq_id", "t").collect()
    assert [(r.seq_id, r.t, r.item) for r in keyed] == [("1", 1, "a"), ("1", 2, "b"), ("2", 1, "d"), ("2", 2, "c")]
    with pytest.raises(ValueError):
        sequence.to_sequence(df.union(df), "i", clock="stamp", t="o")
    many = spark.range(1000).select((F.col("id") * 7919 % 1000).alias("v")).repartition(7)
    assert [r.t for r in global_rank(many, ["v"]).orderBy("v").collect()] == list(range(1, 1001))


def test_text_and_supports(spark):
    docs = spark.createDataFrame([(2, "The cats RAN, the cat"), (1, "running dogs"), (3, None), (4, "")], "doc_id int, text string")
    seq = textprep.corpus_sequence(docs, doc_gap=5).orderBy("t").collect()
    assert [(r.t, r.item) for r in seq] == [(1, "running"), (2, "dogs"), (8, "cats"), (9, "ran"), (10, "cat")]
    stems = textprep.corpus_sequence(docs, stems=True)
    assert {r.item: r.sup for r in support.item_support(stems).collect()} == {"run": 1, "dog": 1, "cat": 2, "ran": 1}
    f = support.frequent_items(stems, 1, "support_asc").orderBy("rank").collect()
    assert f[-1]["item"] == "cat"
    html = spark.createDataFrame([("<p>a<script>x<y</script> b</p><!-- c -->",)], "h string")
    assert html.select(textprep.strip_tags(F.col("h"))).first()[0] == "a b"


def test_level_wise_miners(spark):
    r = random.Random(5)
    text = "".join(r.choice("abcd") for _ in range(30))
    s = sequence.letters(spark, text)
    ours = {tuple(x["items"]): x["value"] for x in baselines.mine_windows(s, "window_freq", 4, 5, 3).collect()}
    theirs = {tuple(x["items"]): x["value"] for x in baselines.fp_growth_windows(s, 4, 5, 3).collect()}
    assert ours == theirs and ours
    for x, v in ours.items():
        assert v == window_freq(events(text), x, 4, "inside")
    with pytest.raises(ValueError):
        baselines.mine_windows(s, "other", 4, 5)


def test_comparison(spark):
    base = spark.createDataFrame([("", "m", ["a", "b"], 2, 1.0, 4), ("", "m", ["a", "b", "c"], 3, 1.0, 9), ("", "m", ["c", "d"], 2, 0.5, 4)], baselines.BASE)
    ranked = compare.rank_patterns(base, sup_sum=True)
    assert [tuple(r["items"]) for r in ranked.orderBy("rank").collect()] == [("a", "b", "c"), ("a", "b"), ("c", "d")]
    assert compare.rank_patterns(base, top=1).first()["items"] == ["a", "b", "c"]
    o = {r["k"]: r["common"] for r in compare.overlap(ranked, ranked, (1, 3)).collect()}
    assert o == {1: 1, 3: 3}
    assert compare.missed_by(ranked, ranked.where("rank < 3"), 3, 2).count() == 1


def test_stored_patterns_and_logs(spark, tmp_path):
    p = miner.mine_cohesive(sequence.letters(spark, "abcxacbybac"), 3, 0.8, 3)
    tables.save_patterns(p, f"{tmp_path}/p")
    assert tables.resume(spark, f"{tmp_path}/p", 2).count() == 3
    with open(f"{tmp_path}/log.csv", "w") as f:
        f.write("s,1,a,2020-01-01 00:00:00\n")
    assert tables.read_events(spark, f"{tmp_path}/log.csv", "csv").first()["item"] == "a"


def test_watch_equals_definition():
    text = "abcxacbybac"
    w = stream.Watch("abc")
    for t, i in events(text):
        w.add(t, i)
        w = stream.Watch("abc", w.saved())
    assert w.result()[:2] == (9, 27) and w.result()[3] == 1


def test_stream_equals_batch(spark, tmp_path):
    text = "abcxacbybac" * 3
    rows = [("", t, i, f"2020-01-01 00:{t // 60:02d}:{t % 60:02d}") for t, i in events(text)]
    rows.append(("z", 1, "a", "2020-01-02 00:00:00"))  # moves the watermark on
    schema = "seq_id string, t long, item string, ts timestamp"
    for k in range(0, len(rows), 9):
        part = spark.createDataFrame(rows[k : k + 9], "seq_id string, t long, item string, ts string").withColumn("ts", F.to_timestamp("ts"))
        part.coalesce(1).write.mode("append").parquet(f"{tmp_path}/in/{k:03d}")
    src = tables.stream_events(spark, f"{tmp_path}/in/*", schema)
    q = stream.stream_cohesion(src, [["a", "b", "c"]], "1 minutes").writeStream.format("memory").queryName("watched").outputMode("update").option("checkpointLocation", f"{tmp_path}/cp").trigger(availableNow=True).start()
    q.awaitTermination(120)
    last = max((r for r in spark.table("watched").collect() if r["seq_id"] == ""), key=lambda r: r["n"])
    assert (last["n"], last["sum_w"]) == mine(events(text), 1, Fraction(1, 100), 3)[("a", "b", "c")]
    assert os.path.isdir(f"{tmp_path}/cp")
