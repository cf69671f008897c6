"""Documents run together: tokens get the stamps that a sort of all tokens gives them."""

from nearset.functions.cluster import global_rank
from nearset.operators import textprep

DOCS = [(7, "The cat and the dog", "en"), (2, "Der Hund und the cat", "de"), (5, None, "en"), (9, "the and", "en"), (4, "the mat", None), (11, "Le chat, the DOG", "fr"), (1, "x y x", "xx")]


def stamps(seq):
    return sorted((r["t"], r["item"]) for r in seq.collect())


def by_rows(toks):
    return sorted((r["t"], r["token"]) for r in global_rank(toks, ["doc", "pos"]).collect())


def test_only_documents_are_sorted(spark, monkeypatch):
    docs = spark.createDataFrame(DOCS, "doc_id long, text string, lang string")
    want, english = by_rows(textprep.every_token(docs)), by_rows(textprep.corpus_tokens(docs))
    monkeypatch.setattr(textprep, "global_rank", None)
    assert stamps(textprep.every_sequence(docs)) == want and len(want) == 13
    assert stamps(textprep.corpus_sequence(docs)) == english


def test_repeated_ids_are_ranked_by_rows(spark):
    docs = spark.createDataFrame([*DOCS, (7, "red green blue", "en")], "doc_id long, text string, lang string")
    got, want = stamps(textprep.every_sequence(docs)), by_rows(textprep.every_token(docs))
    assert [t for t, _ in got] == [t for t, _ in want] and sorted(i for _, i in got) == sorted(i for _, i in want)
