"""The corpus pipeline: toxicity, language ID, line dedup, near-dedup, best-fit packing.

Each stage takes (spark, docs, sf_dir) and works on all that its predecessor kept. All but the last return
the columns of documents: the filters drop rows, line dedup replaces texts (and n_chars with them).
"""

from __future__ import annotations

import functools
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nearset.llm import common, langid, linefreq, packing, similar, toxicity

#: Models are fitted and rows are judged by Python code: SQL cannot express the stages.
ORACLE_SQL = None


def _emptied(stage):
    """``stage``, begun with executors that have given back the memory of what ran before."""

    @functools.wraps(stage)
    def run_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
        common.release(spark)
        return stage(spark, docs, sf_dir)

    return run_stage


@_emptied
def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier chain does not find toxic."""
    model = toxicity.fit(docs, common.table(spark, sf_dir, "labels"))
    return toxicity.filter_documents(docs, model)


@_emptied
def keep_languages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language is told with a score that is not rejected."""
    return langid.filter_documents(docs, langid.fit(langid.training_rows(docs)))


@_emptied
def drop_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents without their hosts' boilerplate lines; n_chars is that of the new text."""
    gone = common.own_name(docs, "lines_dropped")
    out = linefreq.drop_boilerplate(docs, dropped=gone)
    n = F.when(F.col(gone) > 0, F.length("text").cast("long")).otherwise(F.col("n_chars"))
    return out.select(*(n.alias(c) if c == "n_chars" else F.col(f"`{c}`") for c in docs.columns))


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group whose five-word shingles are alike to 0.8 or more: the one with the smallest doc_id."""
    return similar.keep_one(docs)


@_emptied
def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of all documents and their places in sequences."""
    return packing.pack_documents(docs)


STAGES = [
    ("toxicity", drop_toxic),
    ("language_id", keep_languages),
    ("line_dedup", drop_lines),
    ("near_dedup", drop_near_copies),
    ("packing", pack_sequences),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The last stage's rows; what earlier stages keep is written to the shared checkpoint folder and read again."""
    common.ensure_checkpoint_dir(spark)
    folder = f"{spark.sparkContext.getCheckpointDir()}/pipeline-{uuid.uuid4().hex}"
    docs = common.table(spark, sf_dir, "documents")
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs.write.parquet(f"{folder}/{k}-{name}")
            docs = spark.read.parquet(f"{folder}/{k}-{name}")
            if k:  # the stage before has been read for the last time
                common.delete(spark, f"{folder}/{k - 1}-{STAGES[k - 1][0]}")
    return docs
