import hashlib
import itertools
import math
import os
import random
import re
import zlib

import numpy as np
import pytest
from nearset.llm import components, forest, langid, linefreq, packing, pagelabels, pages, pieces, sharding, simhash, toxicity, weighted
from pyspark.sql import functions as F

public = pytest.importorskip("nearset._tokenizer_assets")

ODD = [None, "", " ", "\n", "a", "  a\n\n b ", "é́x 日本語 🎉", "<s> </s> <|endoftext|>", "▁ x", "x" * 3000, "the cat. " * 400, "it's  we'll\t'x", "\x1c \x85 \xa0z"]


def docs(spark, texts, ids=None):
    ids = ids if ids is not None else range(len(texts))
    return spark.createDataFrame([(i, t, "en", "s0", 7, "extra") for i, t in zip(ids, texts)], "doc_id long, text string, lang string, source string, n_chars long, fp string")


@pytest.fixture(scope="module")
def odd(spark):
    return docs(spark, ODD)


def rows(df, key="doc_id"):
    return {r[key]: r for r in df.collect()}


# --- 1

def test_pieces_equal_the_library(spark, odd):
    import sentencepiece

    path = public.path("piece_bpe_32k.model")
    library = sentencepiece.SentencePieceProcessor(model_file=path)
    got = rows(pieces.encode_pieces(odd, path, check="texts"))
    for i, t in enumerate(ODD):
        ids = library.encode(t or "")
        assert got[i]["ids_text"] == ",".join(map(str, ids)) and got[i]["n_tokens"] == len(ids) and got[i]["decoded"] == library.decode(ids)
    assert pieces.encode_pieces(odd.limit(0), path).count() == 0
    long = docs(spark, ["ab\n\ncd " * 3000, " " * 9000, "\n" * 9000, "x" * 20000, "\n é\n日 \n"])
    for r in pieces.encode_pieces(long.select("doc_id", "text"), path, check="chunks").join(long.select("doc_id", "text"), "doc_id").collect():
        assert r["ids_text"] == ",".join(map(str, library.encode(r["text"]))) and r["decoded"] == library.decode(library.encode(r["text"]))
    model = pieces.PieceModel(open(path, "rb").read())
    known = pieces._Table(model, 100)
    for bad in ((1, "5", "x"), (len(model.encode_chunk("cd")), ",".join(map(str, model.encode_chunk("cd"))), "zz")):
        known["cd"], known.fresh = bad, ["cd"]
        with pytest.raises(ValueError):
            pieces._verify_chunks(known, library, "chunks")
    assert all(model.decode(model.encode(t)) == library.decode(library.encode(t)) for t in ODD if t)


# --- 2

def plain_fingerprint(text):
    words = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    import xxhash

    if not words:
        return 0
    shingles = [" ".join(words[i : i + 3]) for i in range(max(1, len(words) - 2))]
    h = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum((2 * sum(x >> b & 1 for x in h) > len(h)) << b for b in range(64))


def test_fingerprints(spark, odd):
    got = rows(simhash.near_duplicates(odd))
    assert {i: got[i]["fp"] & (1 << 64) - 1 for i in got} == {i: plain_fingerprint(t) for i, t in enumerate(ODD)}
    assert {got[i]["component_id"] for i in (0, 1, 2, 3)} == {0}


def components_by_force(values):
    label = np.arange(len(values))
    near = np.bitwise_count(values[:, None] ^ values[None, :]) <= 3
    while True:
        new = np.where(near, label[None, :], len(values)).min(axis=1)
        if (new == label).all():
            return label
        label = new


def test_links_give_the_components_of_all_near_pairs(spark):
    r = np.random.default_rng(4)
    centres = r.integers(0, 2**63, 12, dtype=np.uint64)
    values = np.unique(np.array([int(c) ^ sum(1 << int(b) for b in r.choice(64, int(r.integers(0, 5)), replace=False)) for c in centres for _ in range(25)], dtype=np.uint64))
    want = components_by_force(values)
    df = spark.createDataFrame([(int(v.astype(np.int64)), i) for i, v in enumerate(values)], "fp long, id long")
    got = {r.node: r.component for r in components.connected_components(simhash.fingerprint_links(df)).collect()}
    assert [got.get(i, i) for i in range(len(values))] == want.tolist()
    big = np.unique(values[0] ^ r.integers(0, 2**20, 400).astype(np.uint64))
    pairs = simhash._parts(big.copy())
    old, simhash.LONG = simhash.LONG, 1
    try:
        assert (simhash._parts(big.copy()) == pairs).all() and (pairs == components_by_force(big)).all()
    finally:
        simhash.LONG = old


def test_posting_lists_meet_and_long_ones_are_split(monkeypatch):
    """Every pair that shares five positional bytes shares a first key, and a longer one wherever a list is split."""
    import pyarrow as pa

    for shared in itertools.combinations(range(8), 5):
        mask = sum(1 << p for p in shared)
        first = [sum(1 << p for p in c) for half in (range(4), range(4, 8)) for c in itertools.combinations(half, 3)]
        met = [m for m in first if m & mask == m]
        assert met
        for m in met:
            more = [n for n in simhash._longer(m) if n & mask == n]
            assert more and all(any(o & mask == o for o in simhash._longer(n)) for n in more)
    r = np.random.default_rng(9)
    values = np.unique(np.uint64(77) ^ (r.integers(0, 2**16, 300).astype(np.uint64) << np.uint64(30)) ^ r.integers(0, 4, 300).astype(np.uint64))
    want = components_by_force(values)
    monkeypatch.setattr(simhash, "LONG", 20)
    fp = values.view(np.int64)
    rows = [(int(k), int(f), i) for i, f in enumerate(fp) for m in (7, 11, 13, 14, 112, 176, 208, 224) for k in simhash._key(m, np.array([f]))]
    found, rounds = [], 0
    while rows:
        rounds += 1
        rows.sort()
        batches = [pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows[at : at + 37])], names=["key", "fp", "id"]) for at in range(0, len(rows), 37)]
        out = [r for b in simhash._walk(iter(batches)) for r in b.to_pylist()]
        found += [(r["u"], r["v"]) for r in out if r["u"] is not None]
        rows = list({(r["key"], r["fp"], r["id"]) for r in out if r["key"] is not None})
    label = list(range(len(values)))
    for _ in range(len(values)):
        for u, v in found:
            label[u] = label[v] = min(label[u], label[v])
    assert rounds == 3 and label == want.tolist()


def test_long_chains_are_one_component(spark):
    links = spark.createDataFrame([(i, i + 1) for i in range(60)] + [(100, 101), (101, 100), (7, 7)], "u long, v long")
    got = {r.node: r.component for r in components.connected_components(links).collect()}
    assert got == {**{i: 0 for i in range(61)}, 100: 100, 101: 100}


def test_one_of_each_group_stays(spark):
    text = " ".join(f"w{i}" for i in range(80))
    d = docs(spark, [text, text, "other words here", text], [5, 3, 9, None])
    assert sorted((r.doc_id is None, r.doc_id or 0) for r in simhash.keep_one(d).collect()) == [(False, 3), (False, 9), (True, 0)]


# --- 3

def test_toxicity_chain(spark):
    r = np.random.default_rng(1)
    words = [f"w{i}" for i in range(50)]
    texts = [" ".join(r.choice(words, 30)) + (" vilex awfuly" if i % 3 == 0 else "") for i in range(150)]
    d = docs(spark, texts + [None, ""])
    labels = spark.createDataFrame([(i, 1 if i % 3 == 0 else 0) for i in range(120)] + [(0, 1), (None, 1)], "doc_id long, toxic int")
    model = toxicity.fit(d, labels)
    got = rows(toxicity.score(d, model))
    assert all(got[i]["toxic"] == (i % 3 == 0) for i in range(120, 150)) and not got[150]["toxic"] and not got[151]["toxic"]
    kept = toxicity.filter_documents(d, model)
    assert kept.columns == d.columns and {r.doc_id for r in kept.collect()} == {i for i in range(152) if i >= 150 or i % 3}
    assert toxicity.score(d, toxicity.fit(d, labels.where("toxic = 1"))).where("toxic").count() == 0
    named, marks = d.withColumn("doc_id", F.concat(F.lit("d"), "doc_id")), labels.withColumn("doc_id", F.concat(F.lit("d"), "doc_id"))
    again = rows(toxicity.score(named.unionByName(named), toxicity.fit(named.unionByName(named), marks)))
    assert {k for k, g in again.items() if g["toxic"]} == {f"d{i}" for i in range(150) if i % 3 == 0}
    assert toxicity.score(d.limit(0), toxicity.fit(d.limit(0), labels)).count() == 0


def test_chain_learns_from_unseen_predictions():
    r = np.random.default_rng(2)
    x = (r.random((300, 6)) < 0.5).astype(np.float32)
    a, b = x[:, 0], x[:, 0] * x[:, 1]
    models = toxicity.fit_chain(x, {"first": a, "second": b}, np.arange(300) % 5)
    p = toxicity.predict_chain(models, x)
    assert len(models["second"]) == len(models["first"]) + 1
    assert ((p["first"] > 0.5) == (a > 0)).all() and ((p["second"] > 0.5) == (b > 0)).all()


# --- 4

def jump(key, n):
    key, b, j = key % 2**64, -1, 0
    while j < n:
        b, key = j, (key * 2862933555777941757 + 1) % 2**64
        j = int((b + 1) * (float(1 << 31) / float((key >> 33) + 1)))
    return b


def test_jump_hash_and_slots(spark, odd):
    keys = [0, 1, -1, 2**63 - 1, -(2**63), None, *range(200)]
    df = spark.createDataFrame([(k,) for k in keys], "k long")
    for n in (1, 8, 9, 50):
        assert all(r.s == jump(r.k or 0, n) for r in df.select("k", sharding.jump_shard(F.col("k"), n).alias("s")).collect())
    many = docs(spark, ["a"] * 300 + [None], [7] * 300 + [None]).unionByName(odd)
    out = sharding.shard_documents(many, 8).toPandas()
    assert len(out) == 301 + len(ODD)
    assert all(sorted(g) == list(range(len(g))) for _, g in out.groupby("shard")["slot"])
    one = rows(sharding.shard_documents(odd, 8))
    for i, t in enumerate(ODD):
        data = (t or "").encode()
        assert (one[i]["size"], one[i]["text_crc32"]) == (len(data) + 1, zlib.crc32(data))
        assert one[i]["grown_shard"] in (one[i]["shard"], 8)


# --- 5

def test_forest_on_ties_and_bad_vectors(spark):
    r = np.random.default_rng(0)
    x = r.standard_normal((300, 16)).astype(np.float32)
    x[50:90] = x[40]
    data = [(i, [float(v) for v in row]) for i, row in enumerate(x)]
    data += [(1000, None), (1020, [0.0] * 16), (1040, [None] + [1.0] * 15), (1060, [float("nan")] * 16), (1080, [float("inf")] * 16), (1100, [1.0, 2.0]), (None, [1.0] * 16)]
    df = spark.createDataFrame(data, "vec_id long, embedding array<float>")
    got = {}
    for row in forest.nearest(df, F.col("vec_id") % 20 == 0, 20).orderBy("query_id", "rank").collect():
        got.setdefault(row.query_id, []).append((row.vec_id, row.score))
    y = x.astype(np.float64)
    assert set(got) == set(range(0, 300, 20))
    for q, found in got.items():
        s = (y * y[q]).sum(axis=1)
        s[q] = -np.inf
        best = np.lexsort((np.arange(300), -s))[:20]
        assert [v for v, _ in found] == best.tolist() and np.allclose([w for _, w in found], s[best])
    assert forest.nearest(df.limit(0), F.col("vec_id") % 20 == 0, 20).count() == 0


def test_forest_recall_on_hard_vectors():
    r = np.random.default_rng(5)
    x = r.standard_normal((4000, 64))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    ids = np.arange(4000)
    found = list(forest.Forest(x).search(x[:40], ids[:40], ids, 20, forest.SHARE))
    s = x[:40] @ x.T
    s[ids[:40], ids[:40]] = -9
    hits = sum(len(set(np.argsort(-s[i])[:20]) & set(v.tolist())) for i, (_, v, _) in enumerate(found))
    assert hits / 800 >= 0.9


# --- 6

def test_packing(spark, odd):
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(public.path("byte_bpe_50k.json"))
    out = packing.pack_documents(odd.unionByName(docs(spark, [" ".join(f"word{i}" for i in range(3000))], [99]))).toPandas()
    texts = dict(enumerate(ODD)) | {99: " ".join(f"word{i}" for i in range(3000))}
    for i, g in out.sort_values("piece").groupby("doc_id"):
        ids = [*library.encode(texts[i] or "", add_special_tokens=False).ids, 2]
        assert list(g["start"]) == [0, *itertools.accumulate(g["length"])][:-1] and g["length"].sum() == len(ids)
        assert all(n == 1024 for n in g["length"][1:]) and list(g["piece"]) == list(range(len(g)))
        for s, n, c in zip(g["start"], g["length"], g["ids_crc32"]):
            assert c == zlib.crc32(np.array(ids[s : s + n], dtype="<u4").tobytes())
    for text in (" " * 1_000_000, "\n" * 800_000 + "a"):
        found = packing.token_pieces(docs(spark, [text]), public.path("byte_bpe_50k.json"), public.path("byte_bpe_50k.tiktoken"), public.PATTERN).toPandas()
        assert found["length"].sum() == len(library.encode(text, add_special_tokens=False).ids) + 1
    for _, g in out.sort_values("offset").groupby("sequence_id"):
        assert list(g["offset"]) == [0, *itertools.accumulate(g["length"])][:-1] and g["length"].sum() <= 1024


def test_fullest_combination_and_plan():
    r = np.random.default_rng(3)
    for _ in range(60):
        items = r.integers(1, 30, 7).tolist()
        counts = {s: items.count(s) for s in set(items)}
        best = max(s for k in range(8) for c in itertools.combinations(items, k) if (s := sum(c)) <= 40)
        chosen = packing.fullest(counts, 40)
        assert sum(s * n for s, n in chosen.items()) == best and all(n <= counts[s] for s, n in chosen.items())
    counts = {int(s): int(n) for s, n in enumerate(r.integers(0, 40, 200), 1) if n}
    plan = packing.plan_bins(counts, 200)
    used = {}
    for c, n in plan:
        assert sum(s * k for s, k in c.items()) <= 200
        for s, k in c.items():
            used[s] = used.get(s, 0) + k * n
    assert used == counts and sum(n for _, n in plan) <= 1.02 * math.ceil(sum(s * n for s, n in counts.items()) / 200) + 1


# --- 7

def test_viterbi_and_marginals_by_force():
    r = np.random.default_rng(6)
    for n in range(1, 6):
        scores, steps = r.standard_normal(n).tolist(), r.standard_normal(4).tolist()

        def value(y):
            return sum(s for s, k in zip(scores, y) if k) + sum(steps[2 * a + b] for a, b in itertools.pairwise(y))

        every = list(itertools.product((0, 1), repeat=n))
        assert tuple(pages.viterbi(scores, steps)) == max(every, key=value)
        z = sum(math.exp(value(y)) for y in every)
        ones, counts = pages._marginals(scores, steps)
        assert np.allclose(ones, [sum(math.exp(value(y)) for y in every if y[i]) / z for i in range(n)])
        assert np.allclose(counts, [sum(math.exp(value(y)) * sum(2 * a + b == k for a, b in itertools.pairwise(y)) for y in every) / z for k in range(4)])


def test_pages(spark):
    model = pages.trained()
    errors = total = 0
    for page, labels in pagelabels.labelled_pages(60, seed=77):
        found = pages.blocks(page)
        assert len(found) == len(labels)
        errors += sum(a != b for a, b in zip(pages.viterbi(pages._potentials(model["weights"], [f for _, f in found]), model["steps"]), labels))
        total += len(labels)
    assert errors / total < 0.02
    page = '<html><head><title>t</title></head><body><nav><ul><li><a href="/x">Home</a></li></ul></nav><div class="ad">Buy now and save.</div><article><h1>A &amp; B</h1><p>One  two<br>three.<p>Four <b>five</b>six, seven.</p><script>x</script></article><footer>&copy; me</footer></body></html>'
    df = spark.createDataFrame([(1, "u", page), (2, None, None), (3, "u", ""), (4, "u", "<p" * 50), (5, "u", "<div>" * 3000 + "deep")], "page_id long, url string, html string")
    got = rows(pages.extract_pages(df, model), "page_id")
    assert got[1]["text"] == "A & B\nOne two three.\nFour fivesix, seven." and got[1]["n_chars"] == len(got[1]["text"])
    assert got[2]["text"] == got[3]["text"] == ""
    odd = {"<p>a</p><![foo[bar]]><p>b</p>": ["a", "b"], "<head><title>t</title><meta x><body><p>c</p>": ["c"], "<head><script>s</script><p>d": ["d"], f'<p class="{"k " * 3000}x">e</p>': ["e"], "<![CDATA[x]]><p>f": ["f"]}
    assert {p: [t for t, _ in pages.blocks(p)] for p in odd} == odd
    assert "name:last" in pages.blocks(f'<p class="{"kk " * 300}last">e</p>')[0][1]


# --- 8

def test_collision_rate_is_generalised_jaccard():
    r = np.random.default_rng(8)
    t = r.integers(0, 2**63, 30, dtype=np.uint64)
    none = np.empty(0, np.uint64), np.empty(0, np.int64)

    def sign(w):
        return weighted.signatures((none, (np.array(list(w), dtype=np.uint64), np.array(list(w.values()))), none), 4096)[0]

    a, b = ({int(x): int(r.integers(1, 9)) for x in part} for part in (t[:22], t[8:]))
    j = sum(min(a.get(int(x), 0), b.get(int(x), 0)) for x in t) / sum(max(a.get(int(x), 0), b.get(int(x), 0)) for x in t)
    assert abs((sign(a) == sign(b)).mean() - j) < 0.04


@pytest.mark.parametrize("first_id", [0, None])
def test_edited_neighbours(spark, first_id):
    texts = [*ODD, *[" ".join(f"w{(i * j) % 97}" for j in range(60)) for i in range(30)]]
    ids = [first_id, *range(1, len(texts))]
    out = weighted.fingerprint_edits(docs(spark, texts, ids))
    got = rows(out)
    assert len(got) == len(texts)
    for k, i in enumerate(ids):
        text, after = texts[k] or "", texts[(k + 1) % len(texts)] or ""
        new = weighted.edited(text, after)
        s, e = weighted.signature(text), weighted.signature(new)
        g = got[i]
        assert (g["n_chars"], g["edited_sha256"]) == (len(text), hashlib.sha256(new.encode()).hexdigest())
        assert (g["fingerprint"], g["edited_fingerprint"]) == (s.tobytes().hex(), e.tobytes().hex())
        assert g["near_edited"] == weighted.likeness(s, e) and g["near_next"] == weighted.likeness(s, weighted.signature(after))
    assert weighted.fingerprint_edits(docs(spark, ["a b c d"])).first()["near_next"] == 1.0
    assert weighted.fingerprint_edits(docs(spark, ["x"]).limit(0)).count() == 0


def test_edited_neighbours_of_named_repeated_and_null_ids(spark, monkeypatch):
    """Ids of any type; an id of half the rows is split by text; ranges are many."""
    monkeypatch.setattr(weighted, "RANGE_BYTES", 300)
    texts = [" ".join(f"w{(i * j) % 89}" for j in range(20 + i)) for i in range(40)]
    ids = ["hot" if i % 2 else None if i % 10 == 0 else f"d{i}" for i in range(40)]
    df = spark.createDataFrame(list(zip(ids, texts)), "doc_id string, text string")
    order = sorted(range(40), key=lambda i: (ids[i] is not None, ids[i] or "", texts[i]))
    want = sorted((str(ids[i]), hashlib.sha256(weighted.edited(texts[i], texts[order[(k + 1) % 40]]).encode()).hexdigest()) for k, i in enumerate(order))
    assert sorted((str(r.doc_id), r.edited_sha256) for r in weighted.fingerprint_edits(df).collect()) == want


# --- 9

def test_boilerplate_lines(spark):
    texts = [f"head\n\nown {i}\nfoot" for i in range(12)] + [None, ""]
    d = docs(spark, texts).unionByName(docs(spark, ["head\nx"], [50]).withColumn("source", F.lit("other"))).unionByName(docs(spark, ["head"], [60]).withColumn("source", F.lit(None).cast("string")))
    got = rows(linefreq.drop_boilerplate(d))
    assert got[3]["text"] == "\nown 3" and got[3]["lines_dropped"] == 2 and got[12]["text"] is None and got[13]["text"] == ""
    assert got[50]["text"] == "head\nx" and got[60]["text"] == "head" and got[3]["fp"] == "extra"
    assert linefreq.drop_boilerplate(d.limit(0)).count() == 0
    with pytest.raises(ValueError):
        linefreq.drop_boilerplate(d, dropped="FP")


@pytest.mark.parametrize("few", [True, False])
def test_lines_of_small_hosts_white_space_and_clashing_names(spark, few, monkeypatch):
    if not few:
        monkeypatch.setattr(linefreq, "BROADCAST_LINES", 0)
    texts = ["same\n\t\nown a", "same\n\t\nown b", "same\n\t\nown c\nown c", "\t \r\n" + "x" * 50_000]
    d = docs(spark, texts, [1, 2, 3, None]).withColumns({"_host": F.lit(1), "_often": F.lit(2), "_salt": F.lit(3), "values": F.lit(4)})
    got = {r.doc_id: r for r in linefreq.drop_boilerplate(d, ratio=0.5).collect()}
    assert [got[i]["text"] for i in (1, 2, 3, None)] == ["\t\nown a", "\t\nown b", "\t\nown c\nown c", texts[3]]
    assert got[1].asDict().items() >= {"_host": 1, "_often": 2, "_salt": 3, "values": 4}.items()


def test_lines_with_equal_marks_are_told_apart(spark, monkeypatch):
    monkeypatch.setattr(linefreq, "_mark", lambda line: F.struct(F.lit(7).cast("long").alias("h"), F.length(line).alias("n")))
    got = rows(linefreq.drop_boilerplate(docs(spark, [f"head\nrow{i:03}" for i in range(30)])))
    assert {g["text"] for g in got.values()} == {f"row{i:03}" for i in range(30)}


# --- 10

def test_language_id(spark):
    r = np.random.default_rng(3)
    vocabulary = {"aa": ["kalo", "mira", "tosa"], "bb": ["wexq", "zurg", "blik"]}
    data = [(i, " ".join(r.choice(vocabulary[lang], 20)), lang) for i in range(200) for lang in ["aa" if i % 2 else "bb"]]
    data += [(900, None, "aa"), (901, "12 %% 3", "aa"), (902, "", None), (903, "kalo mira", None)]
    df = spark.createDataFrame(data, "doc_id long, text string, lang string")
    model = langid.fit(langid.training_rows(df))
    got = rows(langid.identify(df, model))
    assert all(got[i]["lang_pred"] == ("aa" if i % 2 else "bb") for i in range(200))
    assert [got[i]["lang_pred"] for i in (900, 901, 902, 903)] == ["und", "und", "und", "aa"]
    assert all(0 <= g["score"] <= 1 for g in got.values())
    kept = {r.doc_id for r in langid.filter_documents(df, model).collect()}
    assert kept == {*range(200), 903}
    held = {r.doc_id: r.h for r in df.select("doc_id", langid.held_out(F.col("doc_id")).alias("h")).collect()}
    assert all(held[i] == (zlib.crc32(str(i).encode()) % 3 == 1) for i in held)
    far = spark.createDataFrame([(1, "qjxv hhgg ffpp ddqq " * 8), (1, "qjxv hhgg ffpp ddqq " * 8), (2, "kalo tosa mira " * 300)], "doc_id long, text string")
    assert {r.doc_id: r.accepted for r in langid.identify(far, model).collect()} == {1: False, 2: True}
    assert langid.identify(df.limit(0), langid.fit(langid.training_rows(df.limit(0)))).count() == 0
    nothing = langid.fit([])
    assert {r.lang_pred for r in langid.identify(df, nothing).collect()} == {"und"}


# --- pipeline

def test_pipeline_stages(spark):
    corpus_pipeline = pytest.importorskip("corpus_pipeline")
    sf = "/root/testdata/sf0.001"
    if not os.path.isdir(sf):
        pytest.skip("no tables")
    d = spark.read.parquet(f"{sf}/documents.parquet")
    columns, n = d.columns, d.count()
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        d = stage(spark, d, sf)
        if k < len(corpus_pipeline.STAGES) - 1:
            assert d.columns == columns and 0 < d.count() <= n
            n = d.count()
    assert d.select("doc_id").distinct().count() == n


def test_toxicity_association_is_the_likelihood_ratio(spark):
    rows = [(5, 0), (3, 7), (0, 5), (10, 90), (10, 0)]
    all_toxic, all_other = 10, 90
    got = spark.createDataFrame(rows, "a long, b long").select("a", "b", toxicity.association(F.col("a"), F.col("b"), all_toxic, all_other).alias("g")).collect()
    for r in got:
        want, n = 0.0, all_toxic + all_other
        for has in (True, False):
            t, o = (r["a"], r["b"]) if has else (all_toxic - r["a"], all_other - r["b"])
            for seen, whole in ((t, all_toxic), (o, all_other)):
                if seen:
                    want += 2 * seen * math.log(seen * n / ((t + o) * whole))
        assert abs(r["g"] - want) < 1e-9


def test_toxicity_of_held_out_rows_from_a_small_sample(spark):
    """Rows with a planted term are found and chance words bring in no others."""
    rng = random.Random(4)
    vocabulary = [f"wort{i}" for i in range(400)]
    rows, marks = [], []
    for i in range(400):
        words = rng.choices(vocabulary, k=rng.choice([10, 80, 400]))
        bad = i % 8 == 0
        if bad:
            words[::6] = rng.choices(["vile", "dreck", "odious"], k=len(words[::6]))
        rows.append((i, " ".join(words)))
        marks.append((i, int(bad)))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    model = toxicity.fit(docs, spark.createDataFrame([m for m in marks if m[0] % 3], "doc_id long, toxic int"))
    found = {r["doc_id"]: r["toxic"] for r in toxicity.score(docs, model).collect()}
    assert [i for i, bad in marks if i % 3 == 0 and found[i] != bool(bad)] == []
