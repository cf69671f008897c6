"""Consistent weighted sampling of documents' weighted terms.

For each of ``samples`` independent draws, every term of weight S gets gamma-distributed r and c and a uniform
b from its own hash; t = floor(ln S / r + b), and the term with the least ln a = ln c - r (t - b + 1) is the
draw's sample, together with t. Two texts agree in a draw with probability equal to the generalised Jaccard
similarity of their weights (sum of minima over sum of maxima).

A term is a word with up to four words before it (so that texts of a few words have terms too), its weight
the number of times it occurs. Words are maximal runs without ASCII white space, A-Z in lower case.

Defined results: a null text counts as empty; a text without words has a signature of its own, equal only to
itself; equal texts have equal signatures. Documents are ordered by doc_id (of any type with an order; null
first), then text; the last one is followed by the first, and a single one by itself.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common

SAMPLES, WORDS, SEED = 64, 5, 20
#: Texts' bytes of a range; rows sampled for the ranges' bounds (about), and for each range at least; code points of texts in bounds.
RANGE_BYTES, SAMPLE, EACH, HEAD = 1 << 26, 8192, 8, 32
#: Terms whose draws are made at a time; the table fits a core's cache.
BLOCK = 512

_upper = bytes.maketrans(bytes(range(65, 91)), bytes(range(97, 123)))
_words = re.compile(rb"[^\x20\x09-\x0D]+").findall
_tables: dict = {}


def _constants(samples: int):
    """Odd multipliers of the draws, and the quantiles of the gamma distribution of shape 2 at 2**16 points, plain and in logarithm."""
    import numpy as np

    if samples not in _tables:
        odd = np.random.default_rng(SEED).integers(0, 2**63, size=samples, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
        p = (np.arange(1 << 16) + 0.5) / (1 << 16)
        low, high = np.zeros_like(p), np.full_like(p, 64.0)
        for _ in range(80):  # 1 - (1 + x) exp(-x) = p, by halving
            x = (low + high) / 2
            under = -np.expm1(-x) - x * np.exp(-x) < p
            low, high = np.where(under, x, low), np.where(under, high, x)
        x = (low + high) / 2
        _tables[samples] = odd, x.astype(np.float32), np.log(x).astype(np.float32)
    return _tables[samples]


def word_hashes(text: str):
    import numpy as np
    import xxhash

    h = xxhash.xxh64_intdigest
    return np.array([h(w, SEED) for w in _words(text.encode("utf-8").translate(_upper))], dtype=np.uint64)


def edited_word_hashes(text: str, own, new: str):
    """word_hashes(new) for ``new`` = edited(text, ...): words before the last white space that both share are not hashed again."""
    import numpy as np

    kept = text[: len(text) - len(text) // 4]
    at = max(kept.rfind(c) for c in " \t\n\v\f\r") + 1
    same = len(own) - len(_words(text[at:].encode("utf-8")))
    return np.concatenate((own[:same], word_hashes(new[at:])))


def term_hashes(own, words: int = WORDS):
    """A 64-bit hash for each word and its up to ``words`` - 1 predecessors, from the words' hashes."""
    import numpy as np

    out = own.copy()
    factor = 0x9E3779B97F4A7C15
    for k in range(1, words):
        if len(own) > k:
            out[k:] += own[:-k] * np.uint64(pow(factor, k, 1 << 64))
    out ^= out >> np.uint64(31)
    out *= np.uint64(0xD6E8FEB86659FD93)
    return out ^ (out >> np.uint64(32))


def weights(hashes):
    """Distinct terms and the times they occur."""
    import numpy as np

    return np.unique(hashes, return_counts=True)


def _draws(terms, counts, samples: int):
    """ln a and t of each term (rows) in each draw."""
    import numpy as np

    odd, gamma, log_gamma = _constants(samples)
    x = terms[:, None] * odd
    x ^= x >> np.uint64(32)
    x *= np.uint64(0xD6E8FEB86659FD93)
    x ^= x >> np.uint64(29)
    lanes = x.view(np.uint16).reshape(len(terms), samples, 4)
    r, log_c = gamma[lanes[:, :, 1]], log_gamma[lanes[:, :, 2]]
    b = lanes[:, :, 3] * np.float32(1 / 65536)
    heavy = np.flatnonzero(counts > 1)
    t = np.floor(np.log(counts[heavy]).astype(np.float32)[:, None] / r[heavy] + b[heavy])
    b -= np.float32(1)
    b[heavy] -= t
    b *= r
    b += log_c
    return b, heavy, t


def _digest(terms, counts, at, samples: int):
    """16 bits, never zero, of the sampled term and its t in each draw."""
    import numpy as np

    steps = np.zeros(samples, dtype=np.int64)
    heavy = np.flatnonzero(counts[at] > 1)
    if len(heavy):
        _, _, t = _draws(terms[at[heavy]], counts[at[heavy]], samples)
        steps[heavy] = t[np.arange(len(heavy)), heavy]
    x = terms[at] + steps.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    x ^= x >> np.uint64(32)
    x *= np.uint64(0xD6E8FEB86659FD93)
    return ((x >> np.uint64(48)) | np.uint64(1)).astype(">u2")


def signatures(parts, samples: int = SAMPLES):
    """Signatures of two weightings given as three lists of (terms, counts): the first's alone, shared, the second's alone."""
    import numpy as np

    best = [[np.full(samples, np.inf, dtype=np.float32), np.zeros(samples, dtype=np.int64)] for _ in range(2)]
    terms, counts = (np.concatenate([p[i] for p in parts]) for i in range(2))
    a, b = len(parts[0][0]), len(parts[0][0]) + len(parts[1][0])
    for s in sorted({*range(0, len(terms), BLOCK), *(x for x in (a, b) if x < len(terms))}):
        e = min([x for x in (s - s % BLOCK + BLOCK, a, b, len(terms)) if x > s])
        value, _, _ = _draws(terms[s:e], counts[s:e], samples)
        at = value.argmin(axis=0)
        least = value[at, np.arange(samples)]
        for own in ([0] if s < a else [0, 1] if s < b else [1]):
            top = best[own]
            # of equal values the smaller term wins, whatever the order
            better = (least < top[0]) | ((least == top[0]) & (terms[s + at] < terms[top[1]]))
            top[0][better], top[1][better] = least[better], (at + s)[better]
    empty = np.zeros(samples, dtype=">u2")
    return [_digest(terms, counts, best[k][1], samples) if size else empty for k, size in ((0, b), (1, len(terms) - a))]


def signature(text: str | None, samples: int = SAMPLES, words: int = WORDS):
    import numpy as np

    none = np.empty(0, dtype=np.uint64), np.empty(0, dtype=np.int64)
    return signatures((none, weights(term_hashes(word_hashes(text or ""), words)), none), samples)[0]


def likeness(one, other) -> float:
    return float((one == other).mean())


def edited(text: str, after: str) -> str:
    """``text`` with its last quarter of code points replaced by the beginning of ``after``."""
    n = len(text) // 4
    return text[: len(text) - n] + after[:n]


def _split(one, other):
    """Two (terms, counts) -> those of the first alone, of both with equal counts, of the second alone."""
    import numpy as np

    (a, n), (b, m) = one, other
    _, i, j = np.intersect1d(a, b, assume_unique=True, return_indices=True)
    same = n[i] == m[j]
    i, j = i[same], j[same]
    left, right = np.ones(len(a), bool), np.ones(len(b), bool)
    left[i], right[j] = False, False
    return (a[left], n[left]), (a[i], n[i]), (b[right], m[right])


def _stream(batches, samples: int, words: int):
    """Rows sorted by group, late, doc_id, text -> results of the rows that are not late."""
    import hashlib

    import pyarrow as pa

    names = ["doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"]
    group, before, waiting, closed = None, None, None, False
    for batch in batches:
        out: list[list] = [[] for _ in names]

        def finish(own, out=out):
            if waiting is not None:
                for c, v in zip(out, (*waiting[:-1], likeness(waiting[-1], own)), strict=True):
                    c.append(v)

        for g, late, doc_id, text in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            if g != group:
                group, before, waiting, closed = g, None, None, False
            if closed:
                continue
            hashed = word_hashes(text)
            terms = weights(term_hashes(hashed, words))
            if before is not None:
                last_id, last, last_hashed, last_terms = before
                new = edited(last, text)
                changed = weights(term_hashes(edited_word_hashes(last, last_hashed, new), words))
                own, other = signatures(_split(last_terms, changed), samples)
                finish(own)
                waiting = (last_id, len(last), hashlib.sha256(new.encode("utf-8")).hexdigest(), own.tobytes().hex(), other.tobytes().hex(), likeness(own, other), own)
            before = doc_id, text, hashed, terms
            if late:
                import numpy as np

                none = np.empty(0, dtype=np.uint64), np.empty(0, dtype=np.int64)
                finish(signatures((none, terms, none), samples)[0])
                closed, waiting = True, None
        kinds = [batch.schema.field(2).type, pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64()]
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out, kinds, strict=True)], names=names)


def _edges(sample: list, n: int, first) -> list:
    """At most n - 1 keys that cut the sample's (key, size) rows into parts of about equal size; none is ``first``."""
    sample.sort()
    whole, seen, edges = sum(size for _, size in sample), 0, []
    for key, size in sample:
        if seen * n >= whole * (len(edges) + 1) and key != first and (not edges or key > edges[-1]):
            edges.append(key)
        seen += size
    return edges


def fingerprint_edits(df: DataFrame, samples: int = SAMPLES, words: int = WORDS, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited and near_next of each row.

    Rows are dealt to ranges of (doc_id, text), each of about RANGE_BYTES of texts or less, whose bounds come from
    a sample of the rows (ids, lengths and beginnings of texts); the first row of a range goes to the range before
    it too, so that each row meets the next one after a single shuffle of the texts.
    """
    import pandas as pd

    spark = df.sparkSession
    rows = df.select(F.col(id_column).alias("doc_id"), F.coalesce(F.col(text_column), F.lit("")).alias("text"))
    kind = rows.schema["doc_id"].dataType.simpleString()
    known = F.col("doc_id").isNotNull()
    # the key without nulls: Arrow would make floats of longs with nulls
    key = (known.cast("int").alias("known"), F.coalesce("doc_id", F.lit(0).cast(kind)).alias("id"), F.substring("text", 1, HEAD).alias("head"))
    found = rows.agg(F.min(F.struct(*key)).alias("first"), F.count(F.lit(1)).alias("n"), F.sum(F.octet_length("text").cast("long")).alias("bytes")).first()
    first = tuple(found["first"]) if found["n"] else None
    n = max(2 * max(4, int(spark.conf.get("spark.sql.shuffle.partitions"))), -(-(found["bytes"] or 0) // RANGE_BYTES))
    share = max(SAMPLE, EACH * n) / max(1, found["n"])
    draw = F.pmod(F.xxhash64("known", "id", "head", F.monotonically_increasing_id()), F.lit(1 << 30))
    sample = rows.select(*key, (F.octet_length("text") + 1).alias("size")).where(draw < F.lit(min(1.0, share) * (1 << 30))).collect()
    edges = _edges([((r["known"], r["id"], r["head"]), r["size"]) for r in sample], n, first)

    def targets(known, ids, heads):
        from bisect import bisect_right

        import pandas as pd

        def of(key):
            at = bisect_right(edges, key)
            # a row's own range, the one it also closes (as 1 + range, negated), and the last range for the first row
            return [at] + ([-at] if at and edges[at - 1] == key else []) + ([-len(edges) - 1] if key == first else [])

        return pd.Series([of(key) for key in zip(known.tolist(), ids.tolist(), heads.tolist(), strict=True)])

    targets.__annotations__ = {"known": pd.Series, "ids": pd.Series, "heads": pd.Series, "return": pd.Series}
    dealt = rows.withColumn("to", F.explode(F.pandas_udf(targets, "array<int>")(*key)))
    late = F.col("to") < 0
    placed = dealt.select(F.when(late, -F.col("to") - 1).otherwise(F.col("to")).alias("part"), late.alias("late"), "doc_id", "text")
    ordered = placed.repartition("part").sortWithinPartitions("part", "late", "doc_id", "text")
    schema = f"doc_id {kind}, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"
    return ordered.mapInArrow(common.on_workers(__name__, "_stream", samples=samples, words=words), schema)


def op8_weighted_sampling(spark, sf_dir: str) -> DataFrame:
    return fingerprint_edits(common.table(spark, sf_dir, "documents"))
