"""SimHash near-duplicates through an inverted index of positional bytes with count filtering.

Two 64-bit fingerprints that differ in at most 3 bits differ in at most 3 of their 8 bytes, so they share at
least 5 positional bytes: that is the guaranteed minimum. Of 5 positions 3 lie in the same half of the 8, so every
such pair meets in a posting list of 3 positional bytes of one half; there are 4 choices of them in each half, 8
postings a fingerprint. In a list, shared positional bytes are tallied per pair over all 8 positions; pairs that
reach the minimum are verified by the number of differing bits.

A list of over LONG members is not compared: its members share 3 bytes and need 2 more of the other 5, so one
of any 4 of these, and are dealt to lists of one byte more for each of 4 positions, and once again if those are
long. What shares 5 bytes has 24 bits left, so that such a list cannot exceed 2**24 members whatever the corpus;
a long one looks up all values within 3 bits of each member. Only links that join two parts not yet joined leave
a list, one per member at most.

Defined results: a text without words, or null, has fingerprint zero and links like any other; equal texts
have equal fingerprints; a null doc_id is no node: it gets its fingerprint and a null component; repeated
doc_ids share their component; an empty table gives no rows.
"""

from __future__ import annotations

import itertools
import re

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common
from .components import connected_components

BITS, DISTANCE, WORDS, SEED = 64, 3, 3, 42
POSITIONS = BITS // 8
SHARED = POSITIONS - DISTANCE
#: Longer lists are split by another byte.
LONG = 4096

_upper = bytes.maketrans(bytes(range(65, 91)), bytes(range(97, 123)))
_words = re.compile(rb"[^\x20\x09-\x0D]+").findall


def fingerprint(text: str | None, shingle: int = WORDS) -> int:
    """Bits set in over half of the shingles' hashes; zero for a text without words."""
    import numpy as np
    import xxhash

    words = _words((text or "").encode("utf-8").translate(_upper))
    if not words:
        return 0
    n = max(1, len(words) - shingle + 1)
    h = xxhash.xxh64_intdigest
    if n == 1:
        return h(b" ".join(words), SEED)
    line = b" ".join(words)
    ends = list(itertools.accumulate([len(w) + 1 for w in words]))
    starts = [0, *ends]
    counts = np.zeros(BITS, dtype=np.int64)
    for at in range(0, n, 8192):
        hashes = np.array([h(line[a : b - 1], SEED) for a, b in zip(starts[at : min(n, at + 8192)], ends[at + shingle - 1 :], strict=False)], dtype=np.uint64)
        bits = np.unpackbits(hashes.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        counts += bits.sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(counts * 2 > n, bitorder="little").tobytes(), "little")


def _fingerprints(batches, text: str, shingle: int):
    import numpy as np
    import pyarrow as pa

    for batch in batches:
        at = batch.schema.get_field_index(text)
        values = np.array([fingerprint(t.as_py(), shingle) for t in batch.column(at)], dtype=np.uint64).view(np.int64)
        keep = [i for i in range(batch.num_columns) if i != at]
        yield pa.RecordBatch.from_arrays([*(batch.column(i) for i in keep), pa.array(values, pa.int64())], names=[*(batch.schema.names[i] for i in keep), "fp"])


def fingerprints(df: DataFrame, id_column: str = "doc_id", text_column: str = "text", shingle: int = WORDS) -> DataFrame:
    """doc_id and fp, the fingerprint as a signed long."""
    rows = df.select(F.col(id_column).alias("doc_id"), F.col(text_column).alias("text"))
    kind = rows.schema["doc_id"].dataType.simpleString()
    return rows.mapInArrow(common.on_workers(__name__, "_fingerprints", text="text", shingle=shingle), f"doc_id {kind}, fp long")


def _parts(block):
    """Smallest index of each member's part, when members at most DISTANCE bits apart are joined."""
    import numpy as np

    n = len(block)
    part = np.arange(n)

    def join(a, b):
        """Hook the roots of linked members onto the smaller one, until all agree."""
        while True:
            ra, rb = part[a], part[b]
            differ = ra != rb
            if not differ.any():
                return
            low, high = np.minimum(ra, rb)[differ], np.maximum(ra, rb)[differ]
            np.minimum.at(part, high, low)
            while True:
                up = part[part]
                if (up == part).all():
                    break
                part[:] = up

    if n <= LONG:
        columns = np.ascontiguousarray(block.view(np.uint8).reshape(n, POSITIONS).T)
        rows = max(1, 4_000_000 // n)
        for i in range(0, n, rows):
            tally = np.zeros((min(rows, n - i), n - i), dtype=np.uint8)
            for c in columns:
                tally += c[i : i + rows, None] == c[None, i:]
            a, b = np.nonzero(tally >= SHARED)
            a, b = a[a < b] + i, b[a < b] + i
            near = np.bitwise_count(block[a] ^ block[b]) <= DISTANCE
            join(a[near], b[near])
        return part
    order = np.argsort(block)
    ordered = block[order]
    varying = np.bitwise_or.reduce(block ^ block[0])
    bits = [np.uint64(1) << np.uint64(i) for i in range(BITS) if int(varying) >> i & 1]
    for k in range(1, DISTANCE + 1):
        for chosen in itertools.combinations(bits, k):
            want = block ^ np.bitwise_or.reduce(np.array(chosen, dtype=np.uint64))
            at = np.minimum(np.searchsorted(ordered, want), n - 1)
            hit = np.nonzero(ordered[at] == want)[0]
            join(hit, order[at[hit]])
    return part


def _key(mask: int, fp):
    """The positions of ``mask`` in bits 40 to 47, under them the fingerprints' bytes at these (5 at most)."""
    import numpy as np

    part = np.zeros(len(fp), dtype=np.int64)
    for p in range(POSITIONS):
        if mask >> p & 1:
            part = part << 8 | (fp >> np.int64(8 * p) & 255)
    return part | np.int64(mask << 40)


def _longer(mask: int) -> list[int]:
    """``mask`` with one more position, for as many of the others as leave no pair with the minimum apart."""
    others = [p for p in range(POSITIONS) if not mask >> p & 1]
    return [mask | 1 << p for p in others[: len(others) - (SHARED - mask.bit_count()) + 1]]


def _walk(batches):
    """Sorted (key, fp, id) rows -> links (u, v) of ids that join the parts of each list, and the members (key, fp,
    id) of the longer keys that a long list is split by."""
    import numpy as np
    import pyarrow as pa

    names = ["u", "v", "key", "fp", "id"]

    def links(key, fp, node):
        starts = np.concatenate(([0], np.flatnonzero(np.diff(key)) + 1))
        sizes = np.diff(np.concatenate((starts, [len(key)])))
        two = starts[sizes == 2]
        bits = fp[two] ^ fp[two + 1]
        tally = (bits.view(np.uint8).reshape(-1, POSITIONS) == 0).sum(axis=1)
        two = two[(tally >= SHARED) & (np.bitwise_count(bits.view(np.uint64)) <= DISTANCE)]
        out = [np.stack((node[two], node[two + 1]), axis=1)]
        for s, n in zip(starts[sizes > 2], sizes[sizes > 2], strict=True):
            part = _parts(np.ascontiguousarray(fp[s : s + n]).view(np.uint64))
            member = np.flatnonzero(part != np.arange(n))
            out.append(np.stack((node[s + member], node[s + part[member]]), axis=1))
        found = np.concatenate(out)
        none = pa.nulls(len(found), pa.int64())
        return pa.RecordBatch.from_arrays([pa.array(found[:, 0]), pa.array(found[:, 1]), none, none, none], names=names)

    left, splitting = [np.empty(0, np.int64)] * 3, -1  # the list that may go on, or the key of the one being split
    for batch in batches:
        rows = [np.concatenate((a, c.to_numpy(zero_copy_only=False))) for a, c in zip(left, batch.columns, strict=True)]
        key = rows[0]
        if not len(key):
            continue
        bounds = np.concatenate(([0], np.flatnonzero(np.diff(key)) + 1, [len(key)]))
        firsts = key[bounds[:-1]]
        long = ((np.diff(bounds) > LONG) & (np.bitwise_count((firsts >> 40).view(np.uint64)) < SHARED)) | (firsts == splitting)
        whole = np.ones(len(key), dtype=bool)
        for s, e in zip(bounds[:-1][long], bounds[1:][long], strict=True):
            whole[s:e] = False
            for mask in _longer(int(key[s]) >> 40):
                none = pa.nulls(e - s, pa.int64())
                yield pa.RecordBatch.from_arrays([none, none, pa.array(_key(mask, rows[1][s:e])), pa.array(rows[1][s:e]), pa.array(rows[2][s:e])], names=names)
        splitting = int(firsts[-1]) if long[-1] else -1
        done = whole.copy()
        done[bounds[-2] :] = False  # the last list may go on in the next batch
        if done.any():
            yield links(*(r[done] for r in rows))
        left = [r[bounds[-2] :][whole[bounds[-2] :]] for r in rows]
    if len(left[0]):
        yield links(*left)


def _keys(fp: str):
    """The keys of each choice of three positions of one half."""
    keys = []
    for chosen in (c for half in (range(4), range(4, POSITIONS)) for c in itertools.combinations(half, 3)):
        part = F.lit(0).cast("long")
        for p in chosen:
            part = F.shiftleft(part, 8).bitwiseOR(F.shiftright(F.col(fp), 8 * p).bitwiseAND(F.lit(255)))
        keys.append(part.bitwiseOR(F.lit(sum(1 << p for p in chosen) << 40)))
    return F.array(*keys)


def fingerprint_links(distinct: DataFrame) -> DataFrame:
    """(fp, id) of distinct fingerprints -> links (u, v) of ids whose components are those of all near pairs."""
    lists = distinct.select(F.explode(_keys("fp")).alias("key"), "fp", "id")
    found = None
    for shared in range(3, SHARED + 1):
        walked = lists.repartition("key").sortWithinPartitions("key").mapInArrow(common.on_workers(__name__, "_walk"), "u long, v long, key long, fp long, id long")
        walked = common.cut(walked)
        links = walked.where(F.col("u").isNotNull()).select("u", "v")
        found = links if found is None else found.unionByName(links)
        # members of two long lists may meet in one of the longer keys
        lists = walked.where(F.col("key").isNotNull()).select("key", "fp", "id").distinct()
        if shared == SHARED or lists.isEmpty():
            break
    return found.distinct()


def near_duplicates(df: DataFrame, id_column: str = "doc_id", text_column: str = "text", shingle: int = WORDS) -> DataFrame:
    """doc_id, fp and component_id, the smallest doc_id reachable over near fingerprints (itself included)."""
    marked = common.cut(fingerprints(df, id_column, text_column, shingle))
    distinct = marked.where(F.col("doc_id").isNotNull()).groupBy("fp").agg(F.min("doc_id").alias("id"))
    distinct = common.cut(distinct)
    found = connected_components(fingerprint_links(distinct))
    of_fp = distinct.join(found, F.col("id") == F.col("node"), "left").select(F.col("fp").alias("_fp"), F.coalesce("component", "id").alias("component_id"))
    joined = marked.join(of_fp, F.col("fp") == F.col("_fp"), "left")
    return joined.select("doc_id", "fp", F.when(F.col("doc_id").isNotNull(), F.col("component_id")).alias("component_id"))


def keep_one(df: DataFrame, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """The rows of ``df`` but for those with a near-duplicate of a smaller id; rows with a null id stay."""
    gone = near_duplicates(df, id_column, text_column).where(F.col("component_id") < F.col("doc_id")).select(F.col("doc_id").alias("_gone")).distinct()
    return df.join(gone, F.col(id_column) == F.col("_gone"), "left_anti")


def op2_simhash(spark, sf_dir: str) -> DataFrame:
    out = near_duplicates(common.table(spark, sf_dir, "documents"))
    return out.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
