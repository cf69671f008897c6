"""Near copies by the exact likeness of their shingles: a shared part of at least SHARE of all of two texts' shingles.

Texts that reach it share at least SHARE of either one's shingles. So whatever the order of shingles, both
have a common one among the first n - ceil(SHARE n) + 1 of their n: only pairs that meet there are compared,
and each by its whole sets, but for those that odd sketches, as long as the sets ask for, tell to differ too much. The order puts shingles
first that are rare in a sample of the texts, which keeps the lists short; it has no say in the result. Equal
sets are one node. First come the pairs whose 64-bit fingerprints over the same shingles are near: they meet in the
inverted index of positional bytes and share enough of them (``simhash.fingerprint_links``), and are verified. What
these leave is found by the lists: in a list, members are compared with its first one and with some of the next in
size; then all pairs are, of members whose parts are not joined yet.

Shingles are WORDS words (a shorter text is one shingle) as 64-bit hashes. Texts without words are equal.
"""

from __future__ import annotations

import itertools

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common
from .components import connected_components
from .simhash import SEED, _upper, _words, fingerprint_links

#: Likeness of 4 / 5.
SHARE, WORDS = (4, 5), 5
#: The order's sample: about so many texts; shingles in ORDER_LEAST of them at least, the most frequent ORDER_MOST.
ORDER_TEXTS, ORDER_LEAST, ORDER_MOST = 2_000, 2, 200_000
#: Longs of the small odd sketch that goes with the set into the lists. An odd sketch has a bit for each bucket: whether it
#: holds an odd number of the set's hashes. Two sets differ in as many hashes at least as their sketches in bits, so
#: no pair that reaches the likeness is told apart. A set's whole sketch has a bit for each hash or more (``_bits``).
LONGS = 8
#: Bits that tell which texts are worth hashing again; up to so many pairs are broadcast.
MARKS, BROADCAST_PAIRS = 1 << 22, 200_000
#: Pairs of a list that are looked at at once.
PAIRS_BLOCK = 1 << 16
#: Rows that a worker hashes and sends back at once.
ROWS = 1_000
#: Places in a list from a member to those that it is compared with first.
STEPS = (1, 2, 4, 8)


COUNTS = [f"c{i}" for i in range(LONGS)]


def shingles(text: str | None):
    """The distinct hashes of the text's shingles, sorted, as signed longs."""
    import numpy as np
    import xxhash

    words = _words((text or "").encode("utf-8").translate(_upper))
    if not words:
        return np.empty(0, np.int64)
    line = b" ".join(words)
    ends = list(itertools.accumulate([len(w) + 1 for w in words]))
    h = xxhash.xxh64_intdigest
    if len(words) < WORDS:
        found = [h(line, SEED)]
    else:
        found = [h(line[a : b - 1], SEED) for a, b in zip([0, *ends], ends[WORDS - 1 :], strict=False)]
    return np.unique(np.array(found, dtype=np.uint64).view(np.int64))


def prefix_length(n: int) -> int:
    return n - -(-SHARE[0] * n // SHARE[1]) + 1 if n else 0


def _identity(hashes) -> int:
    import xxhash

    d = xxhash.xxh64_intdigest(hashes.tobytes(), SEED)
    return d - (1 << 64) if d >> 63 else d


def _some(batches):
    return common.slices(batches, ROWS)


def _whole(batches, marks=None):
    """(mark, text) -> (set_id, hashes) of the texts whose mark is set, or of all."""
    import pyarrow as pa

    for batch in _some(batches):
        at = [m.as_py() for m in batch.column(0)]
        sets = [shingles(t.as_py()) for m, t in zip(at, batch.column(1), strict=True) if marks is None or marks[m >> 3] >> (m & 7) & 1]
        yield pa.RecordBatch.from_arrays([pa.array([_identity(s) for s in sets], pa.int64()), pa.array(sets, pa.list_(pa.int64()))], names=["set_id", "hashes"])


def _odd(hashes, bits: int):
    """The odd sketch of a set of hashes, as bytes."""
    import numpy as np

    return np.packbits(np.bincount(hashes & (bits - 1), minlength=bits) & 1)


def _bits(n: int) -> int:
    """Bits of the whole sketch of ``n`` hashes: a power of two, and no less than the small sketch's."""
    return max(64 * LONGS, 1 << max(n - 1, 0).bit_length())


def _folded(sketch: bytes, size: int) -> bytes:
    """The odd sketch of the same set in ``size`` bytes: buckets that fall together are added up."""
    import numpy as np

    return sketch if len(sketch) == size else np.bitwise_xor.reduce(np.frombuffer(sketch, np.uint8).reshape(-1, size), axis=0).tobytes()


def _differ(x: bytes, y: bytes) -> int:
    """Bits in which two odd sketches differ, the longer one folded to the other's size."""
    size = min(len(x), len(y))
    return (int.from_bytes(_folded(x, size), "little") ^ int.from_bytes(_folded(y, size), "little")).bit_count()


def _may(n, differ):
    """Whether sets of ``n`` hashes together that differ in ``differ`` or more can reach the likeness."""
    most = (n - differ) // 2
    return most * SHARE[1] >= (n - most) * SHARE[0]


def _possible(batches):
    """(a, b, n, x, y) with the sum n of the sizes and sketches x and y -> (a, b) that may reach the likeness."""
    import numpy as np
    import pyarrow as pa

    for batch in _some(batches):
        differ = np.array([_differ(x.as_py(), y.as_py()) for x, y in zip(batch.column(3), batch.column(4), strict=True)], np.int64)
        keep = pa.array(_may(batch.column(2).to_numpy(), differ), pa.bool_())
        yield pa.RecordBatch.from_arrays([batch.column(c).filter(keep) for c in (0, 1)], names=["a", "b"])


def _fingerprint(hashes) -> int:
    """Bits set in over half of the hashes, as a signed long; zero for none."""
    import numpy as np

    bits = np.unpackbits(hashes.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
    return int(np.packbits(bits.sum(axis=0, dtype=np.int64) * 2 > len(hashes), bitorder="little").view(np.int64)[0])


def _marks(batches):
    """(doc_id, text) -> (doc_id, set_id, n, fp, sketch, c0, c1, ...)."""
    import numpy as np
    import pyarrow as pa

    for batch in _some(batches):
        ids, sizes, prints, whole, small = [], [], [], [], np.zeros((batch.num_rows, LONGS), np.int64)
        for row, t in zip(small, batch.column(1), strict=True):
            s = shingles(t.as_py())
            whole.append(_odd(s, _bits(len(s))).tobytes())
            row[:] = np.frombuffer(_folded(whole[-1], 8 * LONGS), np.int64)
            ids.append(_identity(s))
            sizes.append(len(s))
            prints.append(_fingerprint(s))
        yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, pa.int64()) for c in (ids, sizes, prints)), pa.array(whole, pa.binary()), *(pa.array(c) for c in small.T)], names=["doc_id", "set_id", "n", "fp", "sketch", *COUNTS])


def _prefixes(batches, common_hashes, counts):
    """(mark, text) -> (set_id, prefix), once in a task for each set."""
    import numpy as np
    import pyarrow as pa

    seen: set[int] = set()
    for batch in _some(batches):
        ids, heads = [], []
        for t in batch.column(1):
            s = shingles(t.as_py())
            own = _identity(s)
            if own in seen:
                continue
            seen.add(own)
            weight = np.zeros(len(s), np.int64)
            if len(common_hashes) and len(s):
                at = np.minimum(np.searchsorted(common_hashes, s), len(common_hashes) - 1)
                weight = np.where(common_hashes[at] == s, counts[at], 0)
            ids.append(own)
            heads.append(s[np.lexsort((s, weight))[: prefix_length(len(s))]])
        yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(heads, pa.list_(pa.int64()))], names=["set_id", "prefix"])


def _by_key(batches):
    """Batches of rows sorted by their first column -> lists of columns that end where a key ends."""
    import numpy as np

    left = None
    for batch in batches:
        if not batch.num_rows:
            continue
        rows = [c.to_numpy(zero_copy_only=False) for c in batch.columns]
        rows = rows if left is None else [np.concatenate(x) for x in zip(left, rows, strict=True)]
        last = int(np.searchsorted(rows[0], rows[0][-1]))
        left = [r[last:] for r in rows]
        if last:
            yield [r[:last] for r in rows]
    if left is not None:
        yield left


def _shared(batches):
    """Sorted (key, set_id) -> the different rows of keys with more than one."""
    import numpy as np
    import pyarrow as pa

    for key, node in _by_key(batches):
        new = np.concatenate(([True], (key[1:] != key[:-1]) | (node[1:] != node[:-1])))
        key, node = key[new], node[new]
        same = np.concatenate(([False], key[1:] == key[:-1]))
        more = same | np.concatenate((same[1:], [False]))
        yield pa.RecordBatch.from_arrays([pa.array(key[more]), pa.array(node[more])], names=["key", "set_id"])


def _ranges(low, high, most: int):
    """Index pairs (i, j) with low[i] <= j < high[i], in blocks of about ``most`` of them."""
    import numpy as np

    counts = np.maximum(high - low, 0)
    rows = np.flatnonzero(counts)
    block = np.cumsum(counts[rows]) // most
    for some in np.split(rows, np.flatnonzero(np.diff(block)) + 1):
        k = counts[some]
        yield np.repeat(some, k), np.repeat(low[some] - (np.cumsum(k) - k), k) + np.arange(k.sum())


def _pairs(batches, every: bool):
    """Sorted (key, set_id, n, part, counts) -> pairs (a, b) of each list in different parts whose sizes and small sketches allow the likeness.

    Pairs are made block by block, so memory does not grow with the square of a list.
    """
    import numpy as np
    import pyarrow as pa

    for key, node, n, part, *counts in _by_key(batches):
        order = np.lexsort((node, n, key))
        key, node, n, part = key[order], node[order], n[order], part[order]
        small = np.ascontiguousarray(np.stack(counts, axis=1)[order]).view(np.uint64)
        new = np.concatenate(([True], key[1:] != key[:-1]))
        of = np.cumsum(new) - 1
        first = np.flatnonzero(new)[of]
        here = np.arange(len(key))
        if every:
            differ = np.concatenate(([False], (part[1:] != part[:-1]) & ~new[1:]))
            mixed = np.add.reduceat(differ, np.flatnonzero(new), dtype=np.int64)[of] > 0
            # sizes ascend in a list: partners end where sets are too large
            end = np.searchsorted((of << 40) + n, (of << 40) + n * SHARE[1] // SHARE[0], "right")
            blocks = _ranges(here + 1, np.where(mixed, end, 0), PAIRS_BLOCK)
        else:
            later = here[~new]
            blocks = [(first[later], later), *((here[d:][of[d:] == of[:-d]] - d, here[d:][of[d:] == of[:-d]]) for d in STEPS)]
        for a, b in blocks:
            ok = np.asarray(part[a] != part[b], bool) & (n[a] * SHARE[1] >= n[b] * SHARE[0])
            a, b = a[ok], b[ok]
            ok = _may(n[a] + n[b], np.bitwise_count(small[a] ^ small[b]).sum(axis=1, dtype=np.int64))
            if ok.any():
                x, y = node[a[ok]], node[b[ok]]
                yield pa.RecordBatch.from_arrays([pa.array(np.minimum(x, y)), pa.array(np.maximum(x, y))], names=["a", "b"])


def _order(docs: DataFrame):
    """Sorted hashes and counts of shingles that are frequent in a sample of the texts."""
    import numpy as np

    n = docs.count()
    sample = docs.where(F.pmod(F.xxhash64("doc_id"), F.lit(max(1, n // ORDER_TEXTS))) == 0).select(F.lit(0).cast("long").alias("mark"), "text")
    hashes = sample.mapInArrow(common.on_workers(__name__, "_whole"), "set_id long, hashes array<long>").select(F.explode("hashes").alias("h"))
    top = hashes.groupBy("h").agg(F.count(F.lit(1)).alias("c")).where(F.col("c") >= ORDER_LEAST).orderBy(F.desc("c"), "h").limit(ORDER_MOST).collect()
    h, c = np.array([r["h"] for r in top], np.int64), np.array([r["c"] for r in top], np.int64)
    by = np.argsort(h)
    return h[by], c[by]


def _mark(column: str):
    return F.pmod(F.xxhash64(column), F.lit(MARKS))


def _sets_of(docs: DataFrame, wanted: DataFrame) -> DataFrame:
    """(set_id, hashes) of the sets ``wanted`` (set_id, id); texts are not shuffled for it."""
    import numpy as np

    bits = np.zeros(MARKS, np.uint8)
    for r in wanted.select(_mark("id").alias("m")).distinct().toLocalIterator():
        bits[r["m"]] = 1
    run = common.on_workers(__name__, "_whole", marks=np.packbits(bits, bitorder="little").tobytes())
    # other texts may have the same mark, and a repeated doc_id has texts that were not asked for
    return docs.select(_mark("doc_id").alias("mark"), "text").mapInArrow(run, "set_id long, hashes array<long>")


def _verified(pairs: DataFrame, docs: DataFrame, distinct: DataFrame, marked: DataFrame) -> DataFrame:
    """The pairs (a, b) of set_ids whose whole sets reach the likeness, as links (u, v) of the sets' ids.

    First by the whole sketches of ``marked``. Only the texts of the sets that these leave are hashed again, and only
    their sets are written, until the pairs are told.
    """
    spark = docs.sparkSession

    def ends_of(pairs: DataFrame, sets: DataFrame, key: list[str], *columns: str) -> DataFrame:
        """(a, b, s) of both ends' columns, s in any order."""
        ends = pairs.select("a", "b", F.explode(F.array("a", "b")).alias("set_id"))
        ends = ends.join(distinct.select("set_id", F.col("id").alias("doc_id")), "set_id") if "doc_id" in key else ends
        ends = F.broadcast(ends) if pairs.count() <= BROADCAST_PAIRS else ends
        two = sets.select(*key, *columns).join(ends, key).groupBy("a", "b")
        return two.agg(F.collect_set(F.struct("set_id", *columns)).alias("s")).where(F.size("s") == 2)

    one, other = F.col("s")[0], F.col("s")[1]
    # equal texts have equal sketches: that of the smallest doc_id serves
    sketches = ends_of(pairs, marked, ["set_id", "doc_id"], "n", "sketch").select("a", "b", (one["n"] + other["n"]).alias("n"), one["sketch"].alias("x"), other["sketch"].alias("y"))
    likely = common.cut(sketches.mapInArrow(common.on_workers(__name__, "_possible"), "a long, b long"))
    common.release(spark)  # the sketches' shuffle
    wanted = likely.select(F.explode(F.array("a", "b")).alias("set_id")).distinct().join(distinct, "set_id")
    sets, path = common.written(_sets_of(docs, wanted))
    x, y = one["hashes"], other["hashes"]
    both = ends_of(likely, sets, ["set_id"], "hashes").select("a", "b", F.size(F.array_intersect(x, y)).alias("_in"), (F.size(x) + F.size(y)).alias("_n"))
    like = common.cut(both.where(F.col("_in") * SHARE[1] >= (F.col("_n") - F.col("_in")) * SHARE[0]).select("a", "b"))
    common.delete(spark, path)
    common.release(spark)  # the sets' shuffle
    one, other = distinct.select(F.col("set_id").alias("a"), F.col("id").alias("u")), distinct.select(F.col("set_id").alias("b"), F.col("id").alias("v"))
    return like.join(one, "a").join(other, "b").select("u", "v")


def _near_fingerprints(distinct: DataFrame) -> DataFrame:
    """Pairs (a, b) of sets that join all whose fingerprints are near, by the index of positional bytes; equal ones to one of them."""
    least = common.cut(distinct.groupBy("fp").agg(F.min("set_id").alias("id")))
    links = fingerprint_links(least)
    same = distinct.select("set_id", "fp").join(least, "fp").where(F.col("set_id") != F.col("id")).select(F.col("id").alias("u"), F.col("set_id").alias("v"))
    return links.unionByName(same).select(F.least("u", "v").alias("a"), F.greatest("u", "v").alias("b")).distinct()


def _shared_lists(docs: DataFrame) -> DataFrame:
    """(key, set_id): shingles that are in the prefixes of two sets or more."""
    hashes, counts = _order(docs)
    run = common.on_workers(__name__, "_prefixes", common_hashes=hashes, counts=counts)
    heads = docs.select(F.lit(0).cast("long").alias("mark"), "text").mapInArrow(run, "set_id long, prefix array<long>")
    postings = heads.select(F.explode("prefix").alias("key"), "set_id").repartition("key").sortWithinPartitions("key", "set_id")
    return postings.mapInArrow(common.on_workers(__name__, "_shared"), "key long, set_id long")


def near_copies(df: DataFrame, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """doc_id and component_id, the smallest doc_id reachable over near copies (itself included); null ids have none."""
    common.release(df.sparkSession)  # what was done before has grown the executors' heaps
    with common.small_batches(df.sparkSession, ROWS):
        return _near_copies(df, id_column, text_column)


def _near_copies(df: DataFrame, id_column: str, text_column: str) -> DataFrame:
    docs = df.select(F.col(id_column).alias("doc_id"), F.col(text_column).alias("text"))
    kind = docs.schema["doc_id"].dataType.simpleString()
    marked, sketched = common.written(docs.mapInArrow(common.on_workers(__name__, "_marks"), f"doc_id {kind}, set_id long, n long, fp long, sketch binary, {', '.join(f'{c} long' for c in COUNTS)}"))
    known = marked.where(F.col("doc_id").isNotNull())
    distinct = common.cut(known.groupBy("set_id").agg(F.min("doc_id").alias("id"), F.first("n").alias("n"), F.first("fp").alias("fp"), *(F.first(c).alias(c) for c in COUNTS)))
    whole = docs.where(F.col("doc_id").isNotNull())
    near = common.cut(_near_fingerprints(distinct))
    links = _verified(near, whole, distinct, marked)
    shared, path = common.written(_shared_lists(whole))
    common.release(docs.sparkSession)  # the postings' shuffle

    def pairs_of(parts: DataFrame, every: bool) -> DataFrame:
        lists = shared.join(parts, "set_id").select("key", "set_id", "n", "part", *COUNTS).repartition("key").sortWithinPartitions("key")
        return lists.mapInArrow(common.on_workers(__name__, "_pairs", every=every), "a long, b long").distinct()

    def parts_of(links: DataFrame) -> DataFrame:
        found = connected_components(links)
        return distinct.join(found, F.col("id") == F.col("node"), "left").select("set_id", "n", F.coalesce("component", "id").alias("part"), *COUNTS)

    tried = near
    for every in (False, True):
        more = common.cut(pairs_of(parts_of(links), every).join(tried, ["a", "b"], "left_anti"))
        common.release(docs.sparkSession)  # the lists' shuffle
        links = links.unionByName(_verified(more, whole, distinct, marked))
        tried = tried.unionByName(more)
    common.delete(docs.sparkSession, path)
    parts = parts_of(links).select(F.col("set_id").alias("_set"), F.col("part").alias("component_id"))
    ids = common.cut(marked.select("doc_id", "set_id"))
    common.delete(docs.sparkSession, sketched)
    joined = ids.join(parts, F.col("set_id") == F.col("_set"), "left")
    return joined.select("doc_id", F.when(F.col("doc_id").isNotNull(), F.col("component_id")).alias("component_id"))


def keep_one(df: DataFrame, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """The rows of ``df`` but for those with a near copy of a smaller id; rows with a null id stay."""
    gone = near_copies(df, id_column, text_column).where(F.col("component_id") < F.col("doc_id")).select(F.col("doc_id").alias("_gone")).distinct()
    return df.join(gone, F.col(id_column) == F.col("_gone"), "left_anti")
