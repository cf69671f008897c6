"""Toxicity by a classifier chain of logistic regressions.

Categories are predicted in a fixed order; each model sees the text's features and the probabilities of the
categories before it. In training those are out-of-fold predictions, so that a later model learns from
errors of the size it will meet. Features are words and word beginnings (for words the training rows do not
hold whole), present or not.

The labels table has one toxicity label. The chain's first two categories are derived from it and the terms
that the training rows show to be abusive (found in toxic rows almost only): ``abusive`` has such a term,
``severe`` several different ones; the last category, ``toxic``, is the label itself and decides.

Fitted on a bounded sample of labelled rows (at most about ``MAX_TOXIC`` toxic and ``MAX_OTHER`` other ones,
chosen by a hash of the id); feature statistics are those of the sample. A feature is used only if its
association with the label (likelihood ratio statistic) exceeds what the strongest of as many unrelated features
would show, so that small samples do not bring chance words in. Predictions read whole texts.

Defined results: texts without any term of the model, null and empty ones too, have probability 0; unlabelled rows are not trained on;
a repeated label counts once, as toxic if any says so; without rows of both kinds nothing is toxic.
"""

from __future__ import annotations

import math
import re

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import common

CATEGORIES = ("abusive", "severe", "toxic")
MAX_TOXIC, MAX_OTHER, FEATURES, FOLDS = 4000, 6000, 600, 5
BEGINNINGS = (3, 4, 5, 6)
THRESHOLD = 0.5
#: A term is abusive if so large a share of the rows with it is toxic; that many different ones are severe.
ABUSIVE_SHARE, SEVERE_TERMS = 0.95, 4
#: Rarer features are not considered.
LEAST_ROWS = 5
#: Rows whose features a worker holds at once: a float for each row and feature, and copies of them.
ROWS = 1_000

_words = re.compile(r"\w+").findall


def features(text: str | None) -> set[str]:
    """Words, and beginnings of words marked by a trailing hyphen."""
    words = set(_words((text or "").lower()))
    return words.union(*({w[:n] + "-" for w in words if len(w) > n} for n in BEGINNINGS))


def _tally(batches):
    """Toxic and other rows in which each feature occurs, summed over the batches of a task as far as memory allows."""
    import pyarrow as pa

    held: dict[str, list[int]] = {}

    def out():
        names = list(held)
        batch = pa.RecordBatch.from_arrays([pa.array(names, pa.string()), *(pa.array([held[k][i] for k in names], pa.int64()) for i in (0, 1))], names=["term", "toxic", "other"])
        held.clear()
        return batch

    for batch in batches:
        for text, toxic in zip(batch.column(0), batch.column(1).to_pylist(), strict=True):
            for f in features(text.as_py()):
                held.setdefault(f, [0, 0])[0 if toxic else 1] += 1
            if len(held) > 300_000:
                yield out()
    yield out()


def _present(batches, terms: dict[str, int]):
    """Indices of the model's terms in each text."""
    import pyarrow as pa

    for batch in batches:
        found = [[terms[f] for f in sorted(features(t.as_py()) & terms.keys())] for t in batch.column(1)]
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(found, pa.list_(pa.int32())), batch.column(2)], names=["doc_id", "terms", "toxic"])


def _logistic(x, y, rounds: int = 300, l2: float = 1e-5):
    """Weights (the last one the constant) by full-batch steps scaled per coordinate."""
    import numpy as np

    w, square = np.zeros(x.shape[1], dtype=np.float64), np.full(x.shape[1], 1e-8)
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ w.astype(x.dtype), -30, 30)))
        g = x.T @ (p - y).astype(x.dtype) / len(y) + l2 * w
        square += g * g
        w -= 0.5 * g / np.sqrt(square)
    return w


def _probability(x, w):
    import numpy as np

    return 1 / (1 + np.exp(-np.clip(x @ w.astype(x.dtype), -30, 30)))


def fit_chain(x, labels: dict, folds) -> dict:
    """Weights of each category's model over (features, probabilities of earlier categories, 1).

    ``x``: rows by features; ``labels``: category -> 0/1 per row; ``folds``: a fold number per row.
    """
    import numpy as np

    chained = x
    models = {}
    for name, y in labels.items():
        full = np.hstack([chained, np.ones((len(x), 1), x.dtype)])
        models[name] = _logistic(full, y)
        unseen = np.zeros(len(x))
        for k in np.unique(folds):
            inside = folds != k
            w = _logistic(full[inside], y[inside]) if inside.any() else np.zeros(full.shape[1])
            unseen[~inside] = _probability(full[~inside], w)
        chained = np.hstack([chained, unseen[:, None].astype(x.dtype)])
    return models


def predict_chain(models: dict, x) -> dict:
    import numpy as np

    out = {}
    for name, w in models.items():
        out[name] = _probability(np.hstack([x, np.ones((len(x), 1), x.dtype)]), w)
        x = np.hstack([x, out[name][:, None].astype(x.dtype)])
    return out


def _score(batches, terms: dict[str, int], models: dict, threshold: float, text: str = "text", keep: bool = False):
    """doc_id and results of each row; with ``keep`` the rows that are not toxic, as they are, instead."""
    import numpy as np
    import pyarrow as pa

    for batch in common.slices(batches, ROWS):
        x = np.zeros((batch.num_rows, len(terms)), dtype=np.float32)
        if models:
            for row, t in zip(x, batch.column(batch.schema.get_field_index(text)), strict=True):
                row[[terms[f] for f in features(t.as_py()) & terms.keys()]] = 1
            p = predict_chain(models, x)
            known = x.any(axis=1)  # a text without any term of the model is no evidence
            p = {name: np.where(known, v, 0.0) for name, v in p.items()}
        else:
            p = {name: np.zeros(batch.num_rows) for name in CATEGORIES}
        if keep:
            yield batch.filter(pa.array(p[CATEGORIES[-1]] < threshold))
            continue
        columns = [batch.column(0), *(pa.array(p[name], pa.float64()) for name in CATEGORIES), pa.array(p[CATEGORIES[-1]] >= threshold)]
        yield pa.RecordBatch.from_arrays(columns, names=["doc_id", *(f"p_{name}" for name in CATEGORIES), "toxic"])


def association(toxic: Column, other: Column, all_toxic: int, all_other: int) -> Column:
    """Likelihood ratio statistic of a feature in ``toxic`` and ``other`` rows against independence of the label."""
    both, rows = toxic + other, all_toxic + all_other
    cells = ((toxic, both * all_toxic), (other, both * all_other), (F.lit(all_toxic) - toxic, (F.lit(rows) - both) * all_toxic), (F.lit(all_other) - other, (F.lit(rows) - both) * all_other))
    return sum((F.when(seen > 0, 2 * seen * F.log(seen * rows / expected)).otherwise(F.lit(0.0)) for seen, expected in cells), F.lit(0.0))


def fit(docs: DataFrame, labels: DataFrame) -> dict:
    """terms and models, from labelled rows of ``docs``."""
    import numpy as np

    marked = labels.where(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.max(F.col("toxic").cast("int")).alias("toxic"))
    shares = {r["toxic"]: min(1.0, (MAX_TOXIC if r["toxic"] else MAX_OTHER) / r["n"]) for r in marked.groupBy("toxic").agg(F.count(F.lit(1)).alias("n")).collect()}
    if not (shares.get(0) and shares.get(1)):
        return {"terms": {}, "models": {}}
    draw = F.pmod(F.xxhash64(F.lit("toxicity"), "doc_id"), F.lit(1 << 20)) / F.lit(float(1 << 20))
    chosen = marked.where(draw < F.when(F.col("toxic") == 1, F.lit(shares[1])).otherwise(F.lit(shares[0])))
    # at most about MAX_TOXIC + MAX_OTHER ids and flags are broadcast
    rows = common.cut(docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id"))
    terms = rows.select("text", "toxic").mapInArrow(common.on_workers(__name__, "_tally"), "term string, toxic long, other long")
    n = {r["toxic"]: r["n"] for r in rows.groupBy("toxic").agg(F.count(F.lit(1)).alias("n")).collect()}
    if not (n.get(0) and n.get(1)):
        return {"terms": {}, "models": {}}
    summed = common.cut(terms.groupBy("term").agg(F.sum("toxic").alias("toxic"), F.sum("other").alias("other")).where(F.col("toxic") + F.col("other") >= LEAST_ROWS))
    chance = 2 * math.log(max(summed.count(), 1))
    marked_terms = summed.withColumn("gain", F.round(association(F.col("toxic"), F.col("other"), n[1], n[0]), 6))
    top = marked_terms.where(F.col("gain") > chance).orderBy(F.desc("gain"), "term").limit(FEATURES).collect()
    index = {r["term"]: i for i, r in enumerate(top)}
    abusive = {index[r["term"]] for r in top if r["toxic"] >= LEAST_ROWS and r["toxic"] >= ABUSIVE_SHARE * (r["toxic"] + r["other"])}
    kind = rows.schema["doc_id"].dataType.simpleString()
    present = rows.mapInArrow(common.on_workers(__name__, "_present", terms=index), f"doc_id {kind}, terms array<int>, toxic int").collect()
    present.sort(key=lambda r: (r["doc_id"], r["terms"]))
    x = np.zeros((len(present), len(index)), dtype=np.float32)
    y = {name: np.zeros(len(present)) for name in CATEGORIES}
    for k, r in enumerate(present):
        x[k, r["terms"]] = 1
        several = len(abusive.intersection(r["terms"]))
        for name, value in zip(CATEGORIES, (several > 0, several >= SEVERE_TERMS, True), strict=True):
            y[name][k] = float(bool(r["toxic"]) and value)
    folds = np.arange(len(present)) % FOLDS
    return {"terms": index, "models": fit_chain(x, y, folds)}


def score(df: DataFrame, model: dict, threshold: float = THRESHOLD, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """doc_id, a probability for each category, and toxic (the last one reaches ``threshold``)."""
    rows = df.select(F.col(id_column).alias("doc_id"), F.col(text_column).alias("text"))
    kind = rows.schema["doc_id"].dataType.simpleString()
    run = common.on_workers(__name__, "_score", terms=model["terms"], models=model["models"], threshold=threshold)
    return rows.mapInArrow(run, f"doc_id {kind}, {', '.join(f'p_{name} double' for name in CATEGORIES)}, toxic boolean")


def filter_documents(df: DataFrame, model: dict, threshold: float = THRESHOLD, text_column: str = "text") -> DataFrame:
    """The rows of ``df`` that are not toxic, with all their columns."""
    run = common.on_workers(__name__, "_score", terms=model["terms"], models=model["models"], threshold=threshold, text=text_column, keep=True)
    return df.mapInArrow(run, df.schema)


def op3_toxicity(spark, sf_dir: str) -> DataFrame:
    docs = common.table(spark, sf_dir, "documents")
    return score(docs, fit(docs, common.table(spark, sf_dir, "labels")))
