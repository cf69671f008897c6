"""Text to events: tokens, stop words, stems, documents run together."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.cluster import cut, few, global_before, global_rank, written
from ..functions.stemming import stem
from .sequence import WHOLE

LETTERS = r"\p{L}+"


def token_array(text: Column) -> Column:
    return F.regexp_extract_all(F.lower(text), F.lit(LETTERS), F.lit(0))


def tokens(df: DataFrame, text: str, id_column: str) -> DataFrame:
    """(doc, pos, token): runs of letters in lower case, positions from 0."""
    return df.select(F.col(id_column).alias("doc"), F.posexplode(token_array(F.col(text))).alias("pos", "token"))


def stop_words(language: str = "english") -> list[str]:
    """The public stop-word list that ships with Spark, cut into the same tokens as the texts."""
    import glob
    import os
    import re
    import zipfile

    import pyspark

    jar = glob.glob(os.path.join(os.environ.get("SPARK_HOME") or os.path.dirname(pyspark.__file__), "jars", "spark-mllib_*.jar"))
    jar = jar or glob.glob(os.path.join(os.path.dirname(pyspark.__file__), "jars", "spark-mllib_*.jar"))
    with zipfile.ZipFile(jar[0]) as z:
        words = z.read(f"org/apache/spark/ml/feature/stopwords/{language}.txt").decode("utf-8").split()
    return sorted({part for w in words for part in re.findall(r"[^\W\d_]+", w.lower())})


def drop_stop_words(toks: DataFrame, language: str = "english") -> DataFrame:
    """``toks`` without stop words; positions stay, stamps are given after removal. The list has under 200 words."""
    spark = toks.sparkSession
    listed = spark.createDataFrame([(w,) for w in stop_words(language)], "token string")
    return toks.join(F.broadcast(listed), "token", "left_anti").select("doc", "pos", "token")


#: Languages with a stop-word list.
LANGUAGES = {"da": "danish", "de": "german", "en": "english", "es": "spanish", "fi": "finnish", "fr": "french", "hu": "hungarian", "it": "italian", "nl": "dutch", "no": "norwegian", "pt": "portuguese", "ru": "russian", "sv": "swedish", "tr": "turkish"}


def every_token(docs: DataFrame, stops: bool = True) -> DataFrame:
    """(doc, pos, token) of all documents, without the stop words of each one's lang; where it is null or has no list, all stay."""
    toks = docs.select(F.col("doc_id").alias("doc"), "lang", F.posexplode(token_array(F.col("text"))).alias("pos", "token"))
    if stops:
        listed = toks.sparkSession.createDataFrame([(code, w) for code, name in LANGUAGES.items() for w in stop_words(name)], "lang string, token string")
        toks = toks.join(F.broadcast(listed), ["lang", "token"], "left_anti")
    return toks.select("doc", "pos", "token")


def _listed(words: list[str]):
    return lambda w: ~w.isin(words)


def _running(docs: DataFrame, toks: DataFrame, id_column: str, kept: Column) -> DataFrame:
    """(seq_id, t, item): the arrays ``kept`` of all documents one after another in the order of their ids.

    Only documents are sorted: a token's stamp is its place plus the tokens of the documents before. ``toks`` (doc, pos, token),
    which is sorted token by token, serves where ids are not all there and different.
    """
    lists = written(docs.select(F.col(id_column).alias("doc"), kept.alias("tokens")), "tokens")
    sizes = cut(lists.select("doc", F.greatest(F.coalesce(F.size("tokens"), F.lit(0)), F.lit(0)).cast("long").alias("_n")))
    if not sizes.groupBy("doc").agg(F.count(F.lit(1)).alias("n")).where((F.col("n") > 1) | F.col("doc").isNull()).isEmpty():
        ranked = global_rank(toks, ["doc", "pos"])
        return ranked.select(F.lit(WHOLE).alias("seq_id"), "t", F.col("token").alias("item"))
    before = few(global_before(sizes.where(F.col("_n") > 0), "doc", "_n", "_before").select("doc", "_before"))
    each = lists.join(before, "doc").select("_before", F.posexplode("tokens").alias("_pos", "item"))
    return each.select(F.lit(WHOLE).alias("seq_id"), (F.col("_before") + F.col("_pos") + 1).alias("t"), "item")


def every_sequence(docs: DataFrame, stems: bool = False) -> DataFrame:
    """All documents of all languages as one running sequence in the order of their ids."""
    toks = every_token(docs)
    if not stems:
        words = token_array(F.col("text"))
        kept = words
        for code, name in LANGUAGES.items():
            kept = F.when(F.col("lang") == code, F.filter(words, _listed(stop_words(name)))).otherwise(kept)
        return _running(docs, toks, "doc_id", kept)
    ranked = global_rank(stemmed(toks), ["doc", "pos"])
    return ranked.select(F.lit(WHOLE).alias("seq_id"), "t", F.col("token").alias("item"))


def stem_udf():
    import pandas as pd

    def stems(words):
        return words.map(lambda w: None if w is None else stem(w))

    stems.__annotations__ = {"words": pd.Series, "return": pd.Series}
    return F.pandas_udf(stems, "string")


def stem_vocabulary(toks: DataFrame) -> DataFrame:
    """(token, stem) of the distinct tokens: each is stemmed once, however often it occurs."""
    return toks.select("token").distinct().withColumn("stem", stem_udf()("token"))


def stemmed(toks: DataFrame) -> DataFrame:
    """``toks`` with stems for tokens, joined back from the vocabulary; Spark chooses how, by its size."""
    return toks.join(stem_vocabulary(toks), "token").select("doc", "pos", F.col("stem").alias("token"))


def corpus_tokens(docs: DataFrame, text: str = "text", id_column: str = "doc_id", language: str | None = "english", stems: bool = False) -> DataFrame:
    toks = tokens(docs, text, id_column)
    if language:
        toks = drop_stop_words(toks, language)
    return stemmed(toks) if stems else toks


def corpus_sequence(docs: DataFrame, text: str = "text", id_column: str = "doc_id", language: str | None = "english", stems: bool = False, doc_gap: int = 0) -> DataFrame:
    """All documents as one running sequence in the order of their ids; ``doc_gap`` stamps lie between documents."""
    toks = corpus_tokens(docs, text, id_column, language, stems)
    if not stems and not doc_gap:
        words = token_array(F.col(text))
        return _running(docs, toks, id_column, F.filter(words, _listed(stop_words(language))) if language else words)
    ranked = global_rank(toks, ["doc", "pos"])
    if doc_gap:
        nth = global_rank(ranked.select("doc").distinct(), ["doc"], "_nth")
        ranked = ranked.join(nth, "doc").withColumn("t", F.col("t") + (F.col("_nth") - 1) * F.lit(doc_gap))
    return ranked.select(F.lit(WHOLE).alias("seq_id"), "t", F.col("token").alias("item"))


def strip_tags(html: Column) -> Column:
    """Markup to text by patterns: scripts, styles and tags become spaces, white space one space."""
    text = F.regexp_replace(html, r"(?is)<(script|style)\b.*?</\1\s*>", " ")
    text = F.regexp_replace(text, r"(?s)<!--.*?-->|<[^>]*>", " ")
    return F.trim(F.regexp_replace(text, r"\s+", " "))


def item_from_props(df: DataFrame, name: str = "event_type", props: str = "props") -> DataFrame:
    """``df`` with item = type and the number k of the JSON properties."""
    parsed = F.from_json(F.col(props), "k int")
    return df.withColumn("item", F.concat_ws("-", F.col(name), parsed["k"].cast("string")))
