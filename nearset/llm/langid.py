"""Language identification by the nearest of several centroids per language.

A text becomes a vector of hashed byte trigrams of its lower-cased letters (runs of anything else in ASCII are
one space), weighted by (1 + ln tf) x idf and of length one. Each language's training vectors are clustered
by spherical k-means; a text gets the language of the centroid with the largest cosine. A text is rejected if that
cosine is below a share of what nearly all training texts of the language reach that have about as many distinct
trigrams: short texts lie far from any centroid, whatever their language.

The classifier (trigram weights, centroids and bounds) is fitted on a bounded sample: about ``per_language`` rows of
each of the ``LANGUAGES`` most frequent values of lang, ``MOST_ROWS`` in all, chosen by a hash of the id; the driver
gets their trigram counts, not their texts. Predictions read nothing but the text, and all of it.

Defined results: null texts and texts without a letter get ``und`` with score 0; so does any text when there
is nothing to learn from. Equal texts get equal results; of equally near languages the first in order wins.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import common

UNDETERMINED = "und"
SIZE_BITS, CENTROIDS, PER_LANGUAGE = 13, 4, 800
#: Bounds of the sample: values of lang, and rows of all of them together.
LANGUAGES, MOST_ROWS = 256, 12_800
#: Rejected below this share of the cosine that all but so large a part of like training texts reach.
MARGIN, ODD_PART = 0.6, 0.005

_lower = bytes(c if c >= 128 or chr(c).isalpha() else 32 for c in range(256))


def trigrams(text: str):
    """Counts of the hashed trigrams of ``text``."""
    import numpy as np

    raw = np.frombuffer(f" {text.lower()} ".encode().translate(_lower), dtype=np.uint8)
    space = raw == 32
    raw = raw[~(space & np.concatenate(([False], space[:-1])))].astype(np.uint32)
    h = raw[:-2] * np.uint32(0x01000193) + raw[1:-1] * np.uint32(0x0003F1F1) + raw[2:] * np.uint32(0x9E3B)
    h *= np.uint32(0x9E3779B1)
    return np.bincount(h >> np.uint32(32 - SIZE_BITS), minlength=1 << SIZE_BITS)


def grams(text: str):
    """Distinct hashed trigrams of ``text`` and their counts."""
    import numpy as np

    n = trigrams(text)
    on = np.flatnonzero(n)
    return on, n[on]


def vectors(counted: list, idf):
    """Vectors of texts given by ``grams``."""
    import numpy as np

    x = np.zeros((len(counted), 1 << SIZE_BITS), dtype=np.float32)
    for row, (on, n) in zip(x, counted, strict=True):
        row[on] = (1 + np.log(n)) * idf[on]
        row /= max(np.sqrt((row * row).sum()), 1e-12)
    return x


def _size(counted) -> int:
    """Class of a text's number of distinct trigrams: its binary digits."""
    return len(counted[0]).bit_length()


def _has_letter(text: str | None) -> bool:
    return any(c.isalpha() for c in text or "")


def _clusters(x, k: int, rounds: int = 10):
    """Spherical k-means from centres far from each other; empty clusters go."""
    import numpy as np

    centres = [x.mean(axis=0)]
    centres[0] /= max(np.linalg.norm(centres[0]), 1e-12)
    nearest = x @ centres[0]
    while len(centres) < min(k, len(x)):
        centres.append(x[int(nearest.argmin())])
        nearest = np.maximum(nearest, x @ centres[-1])
    c = np.stack(centres)
    for _ in range(rounds):
        own = (x @ c.T).argmax(axis=1)
        c = np.stack([x[own == i].sum(axis=0) for i in range(len(c)) if (own == i).any()])
        c /= np.maximum(np.linalg.norm(c, axis=1, keepdims=True), 1e-12)
    return c


def fit(rows: list[tuple], centroids: int = CENTROIDS) -> dict:
    """(lang, grams of a text) rows -> idf, centroids, their languages and the least accepted scores of each language and size."""
    import numpy as np

    rows = sorted(rows, key=lambda r: (r[0], r[1][0].tobytes(), r[1][1].tobytes()))
    langs = sorted({lang for lang, _ in rows})
    seen = np.zeros(1 << SIZE_BITS, dtype=np.int64)
    for _, (on, _) in rows:
        seen[on] += 1
    idf = np.log((1 + len(rows)) / (1 + seen)).astype(np.float32) + np.float32(1)
    found, owner, least = [np.zeros((0, 1 << SIZE_BITS), dtype=np.float32)], [], []
    for i, lang in enumerate(langs):
        own = [g for name, g in rows if name == lang]
        x = vectors(own, idf)
        c = _clusters(x, centroids)
        found.append(c)
        owner += [i] * len(c)
        nearest, sizes = (x @ c.T).max(axis=1), np.array([_size(g) for g in own])
        bounds = np.zeros(SIZE_BITS + 2)
        for size in range(1, len(bounds)):
            like = nearest[sizes == size]
            # a size that the sample lacks takes the bound of the next smaller one
            bounds[size] = MARGIN * np.quantile(like, ODD_PART) if len(like) else bounds[size - 1]
        least.append(bounds.tolist())
    return {"idf": idf, "centroids": np.concatenate(found), "owner": owner, "langs": langs, "least": least}


def _predict(batches, model: dict, text: str = "text", keep: bool = False):
    """doc_id and results of each row; with ``keep`` the accepted rows as they are instead."""
    import numpy as np
    import pyarrow as pa

    langs, owner = model["langs"], np.array(model["owner"], dtype=np.int64)
    for batch in batches:
        preds, scores, accepted = [], [], []
        for at in range(0, batch.num_rows, 256):
            texts = batch.column(batch.schema.get_field_index(text)).slice(at, 256).to_pylist()
            known = [bool(langs) and _has_letter(t) for t in texts]
            counted = [grams(t) if k else None for t, k in zip(texts, known, strict=True)]
            cosine = iter(vectors([g for g in counted if g], model["idf"]) @ model["centroids"].T)
            for k, g in zip(known, counted, strict=True):
                if not k:
                    preds.append(UNDETERMINED)
                    scores.append(0.0)
                    accepted.append(False)
                    continue
                c = next(cosine)
                best = int(c.argmax())
                preds.append(langs[owner[best]])
                scores.append(min(1.0, max(0.0, float(c[best]))))
                accepted.append(scores[-1] >= model["least"][owner[best]][_size(g)])
        if keep:
            yield batch.filter(pa.array(accepted, pa.bool_()))
            continue
        columns = [batch.column(0), pa.array(preds, pa.string()), pa.array(scores, pa.float64()), pa.array(accepted, pa.bool_())]
        yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "lang_pred", "score", "accepted"])


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string")) % 3 == 1, F.lit(False))


def _counted(batches):
    import pyarrow as pa

    for batch in batches:
        found = [(lang.as_py(), *grams(t.as_py())) for lang, t in zip(batch.column(0), batch.column(1), strict=True) if _has_letter(t.as_py())]
        langs, on, n = zip(*found, strict=True) if found else ((), (), ())
        numbers = pa.list_(pa.int64())
        yield pa.RecordBatch.from_arrays([pa.array(langs, pa.string()), pa.array(on, numbers), pa.array(n, numbers)], names=["lang", "grams", "n"])


def training_rows(df: DataFrame, per_language: int = PER_LANGUAGE) -> list[tuple]:
    """(lang, grams) of about ``per_language`` rows of each language, by a hash of the id; held-out rows never."""
    import numpy as np

    rows = df.where(~held_out(F.col("doc_id")) & F.col("lang").isNotNull() & F.col("doc_id").isNotNull()).select("doc_id", "lang", "text")
    sizes = rows.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "lang").limit(LANGUAGES).collect()
    if not sizes:
        return []
    each = min(per_language, MOST_ROWS // len(sizes))
    shares = [(r["lang"], min(1.0, each / r["n"])) for r in sizes]
    share = F.coalesce(*(F.when(F.col("lang") == name, F.lit(s)) for name, s in shares))
    draw = F.pmod(F.xxhash64(F.lit("langid"), "doc_id"), F.lit(1 << 20)) / F.lit(float(1 << 20))
    drawn = rows.where(draw < share).select("lang", "text").mapInArrow(common.on_workers(__name__, "_counted"), "lang string, grams array<long>, n array<long>")
    return [(r["lang"], (np.array(r["grams"], np.int64), np.array(r["n"], np.int64))) for r in drawn.collect()]


def identify(df: DataFrame, model: dict, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """doc_id, lang_pred, score and accepted of each row."""
    rows = df.select(F.col(id_column).alias("doc_id"), F.col(text_column).alias("text"))
    kind = rows.schema["doc_id"].dataType.simpleString()
    return rows.mapInArrow(common.on_workers(__name__, "_predict", model=model), f"doc_id {kind}, lang_pred string, score double, accepted boolean")


def filter_documents(df: DataFrame, model: dict, text_column: str = "text") -> DataFrame:
    """The rows of ``df`` whose language is told and not rejected, with all their columns."""
    return df.mapInArrow(common.on_workers(__name__, "_predict", model=model, text=text_column, keep=True), df.schema)


def op10_language_id(spark, sf_dir: str) -> DataFrame:
    docs = common.table(spark, sf_dir, "documents")
    out = identify(docs, fit(training_rows(docs)))
    return out.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score", "accepted")
