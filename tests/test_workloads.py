from nearset.plans.workloads import Q


def documents(spark, folder, texts):
    """A folder of tables with ``texts``, (lang, text) of doc_id 0, 1, ..., as documents; its path."""
    rows = [(i, text, lang) for i, (lang, text) in enumerate(texts)]
    spark.createDataFrame(rows, "doc_id long, text string, lang string").write.parquet(f"{folder}/documents.parquet")
    return str(folder)


def test_planted_pairs_of_many_copies_stay(spark, tmp_path):
    sf = documents(spark, tmp_path, [("en", f"zebra quartz filler{chr(97 + i % 26)}{chr(97 + i // 26)}") for i in range(40)])
    found = {r["items"]: (r["n_occ"], r["cohesion"]) for r in Q["planted_patterns"](spark, sf).collect()}
    assert found == {"quartz|zebra": (80, 1.0)}


def test_documents_of_all_languages_take_part(spark, tmp_path):
    sf = documents(spark, tmp_path, [("en", "the zebra"), ("de", "und zebra"), (None, "und the"), ("xx", "quartz")])
    found = {r["item"]: r["sup"] for r in Q["item_support_all"](spark, sf).collect()}
    assert found == {"zebra": 2, "und": 1, "the": 1, "quartz": 1}
    assert Q["corpus_stats_all"](spark, sf).first()["length"] == 5 == Q["corpus_stats_stemmed"](spark, sf).first()["length"]


def test_worked_examples_of_the_other_measures(spark):
    from nearset.operators import sequence
    from nearset.plans import workloads

    for text, x, measure, w, a, b in workloads.GOLDEN_MEASURES:
        cand = spark.createDataFrame([(list(x),)], "x array<string>")
        got = workloads.measured(sequence.letters(spark, text), cand, len(x), measure, w, 1 if text == "acb" else 3).collect()
        assert [round(r["value"], 9) for r in got] == [round(a / b, 9)], (text, x, measure)


def test_golden_measures_read_conversations(spark, tmp_path):
    roles = ["system", "user", "user", "assistant", "user"]
    rows = [(7, turn, role) for turn, role in enumerate(roles)] + [(8, 0, "user")]
    spark.createDataFrame(rows, "conv_id long, turn int, role string").write.parquet(f"{tmp_path}/conversations.parquet")
    got = {(r["seq_id"], r["measure"]): r["value"] for r in Q["golden_measures"](spark, str(tmp_path)).collect()}
    # turns 1 to 5; widths 3, 2, 2 and 2 at turns 2 to 5
    assert got == {("7", "window_freq"): 2.0, ("7", "disjoint_freq"): 1.0, ("7", "weighted_freq"): 0.5, ("7", "graph_cohesion"): 0.8, ("7", "bound"): 1.25}
