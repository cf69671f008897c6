"""Long sequences stretch by stretch: a task holds one stretch's stamps, so that no row of a pair or a set is shuffled.

What is summed over occurrences adds up over stretches, and so do bounds of it. A pair of a set whose mean width is at
most ``reach`` over the whole sequence is found by such a bound; what is found is then summed exactly over all stretches,
into which the stamps of the items before and after are carried. Windows of pairs are summed stretch by stretch for all pairs, and added up.

``occ``: (seq_id, t, rank), one event per stamp.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: Occurrences of a stretch, on average; of a stretch with dense tables of stamps, kept for alphabets of up to DENSE items.
LARGE, SMALL, DENSE = 1 << 19, 1 << 16, 64
#: Rows of candidates, or pairs of neighbours, that are gone through at once.
BLOCK = 1 << 18
#: Stands for a stamp that does not exist; sums and differences of two of them are whole numbers still.
NEVER = 1 << 60


def length_of(events: int, span: int, large: int | None = None) -> int:
    """Stamps of a stretch of ``large`` occurrences on average."""
    large = large or LARGE
    return max(large, -(-span * large // max(events, 1)))


def _grouped(rows: DataFrame, blocks: int):
    """``rows`` grouped by stretch, each in a task of its own but for chance."""
    return rows.repartition(min(2000, 4 * blocks + 16), "seq_id", "_b").groupBy("seq_id", "_b")


def _with_halo(occ: DataFrame, length: int, halo: int) -> DataFrame:
    """``occ`` with the stretch _b of each row, and once more for each stretch that begins or ends within ``halo`` stamps."""
    t = F.col("t")
    b = F.floor(t / F.lit(length)).cast("long")
    far = -(-halo // length)
    ways = [b + d for d in range(-far, far + 1)]
    near = [F.when((t >= w * length - halo) & (t < (w + 1) * length + halo), w) for w in ways]
    return occ.select("seq_id", "t", "rank", F.explode(F.array_compact(F.array(*near))).alias("_b"))


def _with_carry(occ: DataFrame, length: int, first: int, last: int) -> DataFrame:
    """``occ`` with _b, and for each stretch each item's last stamp before it and first one after it."""
    own = occ.select("seq_id", "t", "rank", F.floor(F.col("t") / F.lit(length)).cast("long").alias("_b"))
    low, high = first // length, last // length
    if low == high:
        return own
    ends = own.groupBy("seq_id", "rank", "_b").agg(F.min("t").alias("lo"), F.max("t").alias("hi"))
    order = Window.partitionBy("seq_id", "rank").orderBy("_b")
    ends = ends.withColumn("_to", F.coalesce(F.lead("_b").over(order), F.lit(high))).withColumn("_from", F.coalesce(F.lag("_b").over(order), F.lit(low)))
    none = F.array().cast("array<long>")
    later = F.when(F.col("_to") > F.col("_b"), F.sequence(F.col("_b") + 1, F.col("_to"))).otherwise(none)
    before = F.when(F.col("_from") < F.col("_b"), F.sequence(F.col("_from"), F.col("_b") - 1)).otherwise(none)
    carried = ends.select("seq_id", F.col("hi").alias("t"), "rank", F.explode(later).alias("_b"))
    carried = carried.unionByName(ends.select("seq_id", F.col("lo").alias("t"), "rank", F.explode(before).alias("_b")))
    return own.unionByName(carried)


class _Lists:
    """Stamps of a stretch's items, item by item; of each, those of the stretch itself are [own, end)."""

    def __init__(self, table, b: int, length: int, halo: int = 0):
        import numpy as np

        t, rank = (table[c].to_numpy() for c in ("t", "rank"))
        by = np.lexsort((t, rank))
        self.t = t[by].astype(np.int64)
        ranks = rank[by]
        new = np.concatenate(([True], ranks[1:] != ranks[:-1])) if len(ranks) else np.empty(0, bool)
        self.starts = np.flatnonzero(new)
        self.ranks = ranks[self.starts]
        self.stops = np.concatenate((self.starts[1:], [len(ranks)])).astype(np.int64)
        of = np.cumsum(new) - 1
        self.base, self.wide = (int(t.min()), int(t.max() - t.min()) + 2) if len(t) else (0, 1)
        self.keys = of * np.int64(self.wide) + (self.t - self.base)
        self.low, self.high = b * length - halo, (b + 1) * length
        inside = (self.t >= self.low) & (self.t < self.high)
        self.counts = np.bincount(of, inside, len(self.starts)).astype(np.int64)
        self.own = self.starts + np.bincount(of, self.t < self.low, len(self.starts)).astype(np.int64)

    def at(self, items):
        """Places of items among this stretch's, and whether they are there."""
        import numpy as np

        if not len(self.ranks):
            return np.zeros(items.shape, np.int64), np.zeros(items.shape, bool)
        at = np.minimum(np.searchsorted(self.ranks, items), len(self.ranks) - 1)
        return at, self.ranks[at] == items

    def around(self, item, t):
        """Last stamp before t and first one from t of the items at places ``item``."""
        import numpy as np

        pos = np.searchsorted(self.keys, item * np.int64(self.wide) + (t - self.base))
        after = np.where(pos < self.stops[item], self.t[np.minimum(pos, len(self.t) - 1)], NEVER)
        before = np.where(pos > self.starts[item], self.t[np.maximum(pos - 1, 0)], -NEVER)
        return before, after


def _blocks(sizes):
    """Index ranges of candidates whose rows together are about BLOCK."""
    import numpy as np

    if not len(sizes):
        return
    cuts = np.flatnonzero(np.diff(np.cumsum(sizes) // BLOCK)) + 1
    yield from zip([0, *cuts], [*cuts, len(sizes)], strict=True)


def _spread(starts, counts):
    """For ranges of rows: the number of the range, and the row."""
    import numpy as np

    of = np.repeat(np.arange(len(counts)), counts)
    return of, np.repeat(starts - (np.cumsum(counts) - counts), counts) + np.arange(counts.sum())


def _shortest(t, before, after):
    """``closedform.shortest`` of rows: t and, for each other item, its stamps before and after t."""
    import numpy as np

    best = None
    for s in [t, *before]:
        to = t
        for p, n in zip(before, after, strict=True):
            to = np.maximum(to, np.where(p >= s, t, n))
        best = to - s + 1 if best is None else np.minimum(best, to - s + 1)
    return best


def _dense_sums(lists: _Lists, at):
    """Widths at the own occurrences of each candidate's slots, by tables of all items' stamps: (candidate, slot, widths)."""
    import numpy as np

    by = np.argsort(lists.t, kind="stable")
    t = lists.t[by]
    item = np.searchsorted(lists.starts, np.arange(len(by)), side="right")[by] - 1
    inside = (t >= lists.low) & (t < lists.high)
    before, after = [], []
    for i in range(len(lists.starts)):
        is_own = item == i
        before.append(np.maximum.accumulate(np.where(is_own, t, -NEVER))[inside])
        after.append(np.minimum.accumulate(np.where(is_own, t, NEVER)[::-1])[::-1][inside])
    t, item = t[inside], item[inside]
    rows = [np.flatnonzero(item == i) for i in range(len(lists.starts))]
    for n, places in enumerate(at):
        for slot, i in enumerate(places):
            own = rows[i]
            others = [j for j in places if j != i]
            yield n, slot, _shortest(t[own], [before[j][own] for j in others], [after[j][own] for j in others])


def _sum(key, table, cands, length: int, largest: int, reach: float):
    """Occurrences and widths of the candidates in one stretch."""
    import numpy as np
    import pyarrow as pa

    seq_id, b = key[0].as_py(), key[1].as_py()
    x = cands.value.get(seq_id)
    lists = _Lists(table, b, length)
    if x is None or not len(x):
        x = np.empty((0, 2), np.int32)
    k = x.shape[1]
    at, there = lists.at(x)
    use = there.all(axis=1)
    x, at = x[use], at[use]
    counts = lists.counts[at] if len(x) else np.zeros((0, k), np.int64)
    sums, saved = np.zeros((len(x), k), np.int64), np.zeros((len(x), k))

    def save(w):
        return np.maximum(0.0, reach - np.maximum(w, largest))

    if len(lists.starts) <= DENSE:
        for n, slot, w in _dense_sums(lists, at):
            sums[n, slot], saved[n, slot] = w.sum(), save(w).sum()
    else:
        for slot in range(k):
            for s, e in _blocks(counts[:, slot]):
                of, rows = _spread(lists.own[at[s:e, slot]], counts[s:e, slot])
                t = lists.t[rows]
                pairs = [lists.around(at[s:e, j][of], t) for j in range(k) if j != slot]
                w = _shortest(t, [p for p, _ in pairs], [n for _, n in pairs])
                edges = np.concatenate(([0], np.cumsum(w)))
                ends = np.cumsum(counts[s:e, slot])
                sums[s:e, slot] = edges[ends] - edges[ends - counts[s:e, slot]]
                if k == 2:
                    saved[s:e, slot] = np.bincount(of, save(w), e - s)
    n = counts.sum(axis=1)
    some = n > 0
    width = pa.list_(pa.int64())
    return pa.Table.from_arrays(
        [
            pa.array([seq_id] * int(some.sum()), pa.string()),
            pa.array(list(x[some].astype(np.int32)), pa.list_(pa.int32())),
            pa.array(n[some], pa.int64()),
            pa.array(list(sums[some]), width),
            pa.array(list(saved[some]), pa.list_(pa.float64())),
        ],
        names=["seq_id", "x", "n", "parts", "saved"],
    )


def collected(cand: DataFrame, k: int) -> dict:
    """Candidates (seq_id, x) as an array of ranks for each sequence."""
    import numpy as np

    table = cand.select("seq_id", *(F.element_at("x", i + 1).alias(f"x{i}") for i in range(k))).toArrow()
    if not len(table):
        return {}
    x = np.stack([table[f"x{i}"].to_numpy() for i in range(k)], axis=1).astype(np.int32)
    names = table["seq_id"].combine_chunks().dictionary_encode()
    codes = names.indices.to_numpy(zero_copy_only=False)
    by = np.lexsort((*x.T[::-1], codes))
    cuts = np.flatnonzero(np.diff(codes[by])) + 1
    return {names.dictionary[int(codes[own[0]])].as_py(): x[own] for own in np.split(by, cuts)}


def sums(occ: DataFrame, cand: DataFrame, k: int, first: int, last: int, length: int, largest: int, reach: float) -> DataFrame:
    """(seq_id, x, n, s0, s1, .., g0, g1, ..) of candidates: occurrences, sums of widths and of what is saved, slot by slot."""
    known = collected(cand, k)
    sc = occ.sparkSession.sparkContext
    cands = sc.broadcast(known)
    used = occ.sparkSession.createDataFrame([(s, int(r)) for s, x in known.items() for r in set(x.ravel().tolist())], "seq_id string, rank int")
    rows = _with_carry(occ.join(F.broadcast(used), ["seq_id", "rank"]).select("seq_id", "t", "rank"), length, first, last)

    def run(key, table):
        return _sum(key, table, cands, length, largest, reach)

    each = _grouped(rows, last // length - first // length + 1).applyInArrow(run, "seq_id string, x array<int>, n long, parts array<long>, saved array<double>")
    own = [F.sum(F.element_at("parts", i + 1).cast("decimal(38,0)")).alias(f"s{i}") for i in range(k)]
    saved = [F.sum(F.element_at("saved", i + 1)).alias(f"g{i}") for i in range(k)]
    return each.groupBy("seq_id", "x").agg(F.sum("n").alias("n"), *own, *saved)


MET = "seq_id string, a int, b int, gain array<double>"
#: Of what a pair may be wider than the reach without a meeting, so much must be made up for in a stretch for its sum to be sent.
SHARE = 0.75
#: Meetings of a stretch, a quarter where items' gains are wanted, which take more memory; sums of what is saved travel as whole numbers of this part, rounded up.
MEETINGS, SAVED_UNITS = 1 << 23, 8


def _meetings(t, item, first: int, last: int, near, radius: int, directed: bool, alphabet: int, own, sups):
    """(code, w, whether the stamp is one of the stretch's) sorted by code: rows [first, last) and their nearest occurrence of each item within ``radius``.

    A code is the other item times ``alphabet`` plus the row's item, or the lesser times it plus the greater one.
    """
    import numpy as np

    n = len(t)
    same = np.argsort(item, kind="stable")
    follow = np.flatnonzero(item[same][1:] == item[same][:-1])
    # rows to the item's last occurrence and to its next one, and their stamps
    back, ahead = np.full(n, n), np.full(n, n)
    back[same[follow + 1]] = ahead[same[follow]] = same[follow + 1] - same[follow]
    rows = np.arange(n)
    before, after = np.where(back < n, t[np.maximum(rows - back, 0)], -NEVER), np.where(ahead < n, t[np.minimum(rows + ahead, n - 1)], NEVER)
    bits = int(radius).bit_length() + 1
    found = []

    def put(row, other, w):
        a, o = item[other], item[row]
        code = a * alphabet + o if directed else np.minimum(a, o) * alphabet + np.maximum(a, o)
        found.append(code << bits | w << 1 | own[row])

    for d in range(1, min(radius, n)):
        ok = t[d:] - t[:-d] < radius
        if sups is not None:
            ok &= (sups[d:] <= near * sups[:-d]) & (sups[:-d] <= near * sups[d:])
        i = np.flatnonzero(ok & (back[d:] > d))
        i = i[(i >= first) & (i < last)]
        put(i, i + d, np.minimum(t[i + d] - t[i], t[i] - before[i + d]) + 1)
        i = np.flatnonzero(ok & (ahead[:-d] > d))
        i = i[(i + d >= first) & (i + d < last)]
        i = i[after[i] - t[i + d] >= radius]  # else the row has been met from the other side
        put(i + d, i, t[i + d] - t[i] + 1)
    key = np.sort(np.concatenate(found)) if found else np.empty(0, np.int64)
    return key >> bits, key >> 1 & (1 << (bits - 1)) - 1, key & 1


def _near_sums(table, b: int, length: int, reach: float, radius: int, largest: int, room: int, gains: int, sups=None):
    """Of one stretch: items' ranks, their gains (sums of the 0, 1, .. largest), and pairs (x, y, value) of places among the ranks.

    Widths beyond ``radius`` count as just beyond. Where a set of a pair is no wider than ``reach`` on average over the whole
    sequence, its stretches' values add up to (1 - SHARE) * (radius + 1 - reach) for each occurrence of the pair at least;
    values that are not above 0 are left out, which makes no sum smaller.
    """
    import numpy as np

    t, rank = (table[c].to_numpy() for c in ("t", "rank"))
    by = np.argsort(t)
    t, rank = t[by].astype(np.int64), rank[by]
    del by
    # without a sort: a stretch's worker has little memory
    there = np.bincount(rank) > 0
    ranks, item = np.flatnonzero(there), (np.cumsum(there) - 1)[rank]
    del rank
    alphabet = len(ranks)
    low, high = b * length, (b + 1) * length
    inside = ((t >= low) & (t < high)).astype(np.int64)
    sizes = np.bincount(item, inside, alphabet)
    of = None if sups is None or room else sups[ranks].astype(np.float64)[item]
    # a set whose stamps lie near the edge may hold a pair that meets beyond it
    edge = int(reach) + 1 if room else 0
    start, stop = np.searchsorted(t, [low - edge, high + edge])
    step = max(1, 4 * BLOCK // radius)
    codes, values = [], []
    for i in range(start, stop, step):
        last = min(stop, i + step)
        lo, hi = np.searchsorted(t, [t[i] - radius, t[last - 1] + radius + 1])
        part = slice(lo, hi)
        code, w, own = _meetings(t[part], item[part], i - lo, last - lo, 4 * reach, radius, bool(room), alphabet, inside[part], None if of is None else of[part])
        new = np.flatnonzero(np.concatenate((np.ones(min(len(code), 1), bool), code[1:] != code[:-1])))
        if not len(new):
            continue
        columns = [np.where(own, radius + 1.0 - w, 0.0)]
        if room:
            columns += [w <= reach, np.where(own, np.maximum(0.0, reach - np.maximum(w, largest)), 0.0)]
        codes.append(code[new])
        values.append(np.stack([np.add.reduceat(c.astype(np.float64), new) for c in columns], axis=1))
    code, value = _added(codes, values) if codes else (np.empty(0, np.int64), np.empty((0, 3 if room else 1)))
    del codes, values
    gain = np.zeros((alphabet, gains + 2))
    if room:
        a, o = code // alphabet, code % alphabet
        by = np.lexsort((-value[:, 2], a))
        top, first = value[by, 2], np.searchsorted(a[by], np.arange(alphabet))
        nth = np.arange(len(by)) - first[a[by]]
        kept = nth < gains
        gain[a[by][kept], nth[kept] + 1] = top[kept]
        gain[:, : gains + 1] = np.cumsum(gain[:, : gains + 1], axis=1)
        gain[:, gains + 1] = np.bincount(a, value[:, 2], alphabet)
        code, value = _added([np.minimum(a, o) * alphabet + np.maximum(a, o)], [value[:, :2]])
    x, y = code // alphabet, code % alphabet
    value, close = value[:, 0], value[:, 1] > 0 if room else False
    limit = min(room, gains + 1)
    value = value + np.where(close, np.minimum(gain[x, limit], gain[y, limit]), 0.0) - SHARE * (radius + 1.0 - reach) * (sizes[x] + sizes[y])
    some = value > 0
    return ranks, gain, x[some], y[some], value[some]


def _near(key, table, length: int, reach: float, radius: int, largest: int, room: int, gains: int):
    """MET rows of one stretch: the pairs whose sums are sent, and each item's gains (b is null)."""
    import numpy as np
    import pyarrow as pa

    ranks, gain, x, y, _ = _near_sums(table, key[1].as_py(), length, reach, radius, largest, room, gains)
    n = len(ranks)
    return pa.Table.from_arrays(
        [
            pa.array([key[0].as_py()] * (n + len(x)), pa.string()),
            pa.array(np.concatenate((ranks, ranks[x])).astype(np.int32), pa.int32()),
            pa.array([*([None] * n), *ranks[y].tolist()], pa.int32()),
            pa.array([*gain.tolist(), *([None] * len(x))], pa.list_(pa.float64())),
        ],
        names=["seq_id", "a", "b", "gain"],
    )


EVENTS = "seq_id string, _b long, n long, steps binary, ranks binary"


def _packed_events(batches, length: int, halo: int):
    """(seq_id, t, rank) rows -> EVENTS rows: the events of each stretch, and those within ``halo`` stamps of it, packed."""
    import numpy as np
    import pyarrow as pa

    far = -(-halo // length)
    for batch in batches:
        out: list = []
        names = batch.column(0).dictionary_encode()
        codes = names.indices.to_numpy(zero_copy_only=False)
        t, rank = batch.column(1).to_numpy(zero_copy_only=False), batch.column(2).to_numpy(zero_copy_only=False)
        by = np.lexsort((t, codes))
        codes, t, rank = codes[by], t[by], rank[by]
        cuts = np.flatnonzero(np.diff(codes)) + 1
        for s, e in zip([0, *cuts], [*cuts, len(codes)], strict=True) if len(codes) else []:
            name = names.dictionary[int(codes[s])].as_py()
            own = np.unique(t[s:e] // length)
            for b in np.unique(np.concatenate([own + d for d in range(-far, far + 1)])).tolist():
                lo, hi = s + np.searchsorted(t[s:e], [b * length - halo, (b + 1) * length + halo])
                if lo < hi:
                    out.append((name, b, int(hi - lo), _packed(np.diff(t[lo:hi], prepend=0)), _packed(rank[lo:hi])))
        columns = list(zip(*out, strict=True)) if out else [[]] * 5
        kinds = [pa.string(), pa.int64(), pa.int64(), pa.binary(), pa.binary()]
        yield pa.RecordBatch.from_arrays([pa.array(c, kind) for c, kind in zip(columns, kinds, strict=True)], names=["seq_id", "_b", "n", "steps", "ranks"])


def _events_of(table):
    """The (t, rank) rows of EVENTS rows."""
    import numpy as np
    import pyarrow as pa

    n, steps, ranks = (table[c].to_pylist() for c in ("n", "steps", "ranks"))
    t = np.concatenate([np.cumsum(_unpacked(d, k)) for d, k in zip(steps, n, strict=True)])
    return pa.table({"t": t, "rank": np.concatenate([_unpacked(d, k) for d, k in zip(ranks, n, strict=True)])})


NEAR = "seq_id string, x array<int>, value double, gain array<double>"


def _near_packed(seq_id: str, found, alphabet: int, parts: int, columns: int):
    """PACKED rows: a stretch's values of pairs by parts, and its items' gains by parts below 0."""
    import numpy as np
    import pyarrow as pa

    ranks, gain, x, y, value = found
    out: list = []

    def put(of, code, value):
        by = np.argsort(of, kind="stable")
        cuts = np.flatnonzero(np.diff(of[by])) + 1
        for own in np.split(by, cuts) if len(by) else []:
            units = np.ceil(value[own] * SAVED_UNITS - 1e-6).astype(np.int64)
            out.append((seq_id, int(of[own[0]]), len(own), _packed(np.diff(code[own], prepend=0)), _packed(units.ravel())))

    put(ranks[x] % parts, ranks[x] * np.int64(alphabet) + ranks[y], value)
    if columns:
        some = gain[:, columns] > 0
        put(-1 - ranks[some] % 16, ranks[some].astype(np.int64), gain[some, 1 : columns + 1])
    rows = list(zip(*out, strict=True)) if out else [[]] * 5
    kinds = [pa.string(), pa.int32(), pa.int64(), pa.binary(), pa.binary()]
    return pa.Table.from_arrays([pa.array(c, kind) for c, kind in zip(rows, kinds, strict=True)], names=["seq_id", "part", "n", "steps", "sums"])


def _near_totals(key, table, alphabet: int, columns: int, least: float):
    """NEAR rows of a part: pairs whose values over all stretches reach ``least``, or items with their gains."""
    import numpy as np
    import pyarrow as pa

    if key[1].as_py() >= 0:
        pairs = _pair_totals(key, table, alphabet, SAVED_UNITS, least)
        return pairs.append_column("gain", pa.nulls(len(pairs), pa.list_(pa.float64())))
    n = table["n"].to_pylist()
    rank, gain = _added(
        [np.cumsum(_unpacked(d, k)) for d, k in zip(table["steps"].to_pylist(), n, strict=True)],
        [_unpacked(d, k * columns).reshape(k, columns) for d, k in zip(table["sums"].to_pylist(), n, strict=True)],
    )
    kinds = [pa.string(), pa.list_(pa.int32()), pa.float64(), pa.list_(pa.float64())]
    rows = [[key[0].as_py()] * len(rank), rank[:, None].tolist(), [None] * len(rank), (gain / SAVED_UNITS).tolist()]
    return pa.Table.from_arrays([pa.array(c, kind) for c, kind in zip(rows, kinds, strict=True)], names=["seq_id", "x", "value", "gain"])


def near_pairs(occ: DataFrame, events: int, first: int, last: int, alphabet: int, reach: float, radius: int, largest: int, room: int, gains: int, least: float, sups: dict | None = None) -> DataFrame:
    """NEAR rows: pairs of which all that are in cohesive sets are some, with their stretches' values added up, where these reach
    ``least``; and items (x of one rank) with what their 1, 2, .. ``room`` best others save. Ranks are below ``alphabet``.

    All that a stretch sends is packed, and nothing is decided before all stretches' sums are there. ``sups`` has the supports by rank.
    """
    length = length_of(events, last - first + 1, min(LARGE, max(1 << 12, MEETINGS // (2 * radius) // (4 if room else 1))))
    halo, columns = max(radius, 2 * (int(reach) + 1)), min(room, gains + 1)
    parts = min(4096, 1 << max(4, int(events * radius // (1 << 22)).bit_length()))
    known = occ.sparkSession.sparkContext.broadcast(sups)

    def pack(batches):
        yield from _packed_events(batches, length, halo)

    def one(key, table):
        own = known.value[key[0].as_py()] if known.value else None
        return _near_packed(key[0].as_py(), _near_sums(_events_of(table), key[1].as_py(), length, reach, radius, largest, room, gains, own), alphabet, parts, columns)

    def total(key, table):
        return _near_totals(key, table, alphabet, columns, least)

    events_of = occ.select("seq_id", "t", "rank").mapInArrow(pack, EVENTS)
    each = _grouped(events_of, last // length - first // length + 1).applyInArrow(one, PACKED)
    return each.repartition(parts, "seq_id", "part").groupBy("seq_id", "part").applyInArrow(total, NEAR)


# --- windows that hold all items of a set


def _values(method: str, w: int, s, e, before, ends):
    """What each minimal window adds to the measure, or to a number that the measure does not exceed."""
    import numpy as np

    if method == "disjoint_freq":
        return np.ones(len(s))
    if method == "weighted_freq":
        return 1.0 / (e - s + 1)
    first, last = np.maximum(e - w + 1, before + 1), s
    if ends is not None:
        first, last = np.maximum(first, ends[0]), np.minimum(last, ends[1] - w + 1)
    return np.maximum(last - first + 1, 0).astype(np.float64)


def _found(cand, s, e, own, method: str, w: int, ends, n: int):
    """Sums of values by candidate, from minimal windows of candidates in any order; those that end before the stretch only go before others."""
    import numpy as np

    by = np.lexsort((e, cand))
    cand, s, e, own = cand[by], s[by], e[by], own[by]
    before = np.full(len(s), -NEVER)
    same = np.flatnonzero(cand[1:] == cand[:-1]) + 1 if len(cand) else np.empty(0, np.int64)
    before[same] = s[same - 1]
    value = np.bincount(cand, np.where(own, _values(method, w, s, e, before, ends), 0.0), n)
    return value, cand[own], s[own], e[own]


def _neighbours(t, item, w: int, n: int, part: int, parts: int):
    """Minimal windows of pairs of items up to w long whose code lies in a part: (code, s, e)."""
    import numpy as np

    same = np.argsort(item, kind="stable")
    last, nxt = np.full(len(t), -1), np.full(len(t), len(t))
    follow = np.flatnonzero(item[same][1:] == item[same][:-1])
    last[same[follow + 1]] = same[follow]
    nxt[same[follow]] = same[follow + 1]
    found = []
    for d in range(1, w):
        if d >= len(t):
            break
        i = np.arange(len(t) - d)
        j = i + d
        ok = (t[j] - t[i] < w) & (last[j] < i) & (nxt[i] > j) & ((np.minimum(item[i], item[j]) % parts) == part)
        i = i[ok]
        a, b = item[i], item[i + d]
        found.append((np.minimum(a, b).astype(np.int64) * n + np.maximum(a, b), t[i], t[i + d]))
    return [np.concatenate(v) for v in zip(*found, strict=True)] if found else [np.empty(0, np.int64)] * 3


WINDOWS = "seq_id string, x array<int>, value double, s array<long>, e array<long>"


def _windows(key, table, cands, k: int, length: int, method: str, w: int, limits: dict, edges: str, keep: bool):
    """The sums of the candidates' windows in this stretch, or of all items', with the windows if they are wanted."""
    import numpy as np
    import pyarrow as pa

    seq_id, b = key[0].as_py(), key[1].as_py()
    ends = limits[seq_id] if edges == "inside" else None
    out: list = []

    def put(x, value, cand, s, e):
        cuts = np.searchsorted(cand, np.arange(len(x) + 1)) if keep else None
        for i in np.flatnonzero(value > 0):
            windows = (s[cuts[i] : cuts[i + 1]].tolist(), e[cuts[i] : cuts[i + 1]].tolist()) if keep else (None, None)
            out.append((seq_id, x[i].tolist(), float(value[i]), *windows))

    x = None if cands is None else cands.value.get(seq_id, np.empty((0, k), np.int32))
    if k == 2:
        t, rank = (table[c].to_numpy() for c in ("t", "rank"))
        by = np.argsort(t)
        t, rank = t[by].astype(np.int64), rank[by].astype(np.int64)
        n = int(rank.max()) + 1
        x = x[x[:, 1] < n]
        codes = np.sort(x[:, 0].astype(np.int64) * n + x[:, 1])
        parts = 1 + len(t) * (w - 1) // (4 * BLOCK)
        for part in range(parts):
            code, s, e = _neighbours(t, rank, w, n, part, parts)
            at = np.minimum(np.searchsorted(codes, code), len(codes) - 1) if len(codes) else np.zeros(0, np.int64)
            ok = codes[at] == code if len(codes) else np.zeros(len(code), bool)
            code, s, e = code[ok], s[ok], e[ok]
            known, cand = np.unique(code, return_inverse=True)
            own = (e >= b * length) & (e < (b + 1) * length)
            put(np.stack((known // n, known % n), axis=1), *_found(cand, s, e, own, method, w, ends, len(known)))
    else:
        lists = _Lists(table, b, length, w)
        if x is None:
            x = lists.ranks[:, None]
        at, there = lists.at(x)
        use = there.all(axis=1)
        x, at = x[use], at[use]
        size = lists.counts[at].sum(axis=1) if len(x) else np.zeros(0, np.int64)
        for start, stop in _blocks(size):
            found = []
            for slot in range(k):
                of, rows = _spread(lists.own[at[start:stop, slot]], lists.counts[at[start:stop, slot]])
                e, item = lists.t[rows], at[start:stop, slot][of]
                was = np.where(rows > lists.starts[item], lists.t[np.maximum(rows - 1, 0)], -NEVER)
                s = e
                for j in range(k):
                    if j != slot:
                        s = np.minimum(s, lists.around(at[start:stop, j][of], e)[0])
                ok = (s > was) & (e - s < w)
                found.append((of[ok], s[ok], e[ok]))
            cand, s, e = (np.concatenate(v) for v in zip(*found, strict=True))
            put(x[start:stop], *_found(cand, s, e, e >= b * length, method, w, ends, stop - start))
    columns = list(zip(*out, strict=True)) if out else [[]] * 5
    kinds = [pa.string(), pa.list_(pa.int32()), pa.float64(), pa.list_(pa.int64()), pa.list_(pa.int64())]
    return pa.Table.from_arrays([pa.array(c, kind) for c, kind in zip(columns, kinds, strict=True)], names=["seq_id", "x", "value", "s", "e"])


def windows(occ: DataFrame, cand: DataFrame | None, k: int, length: int, method: str, w: int, limits: dict, edges: str, keep: bool = False) -> DataFrame:
    """WINDOWS rows of each stretch: of all items (k = 1) or of the candidates, sums over the minimal windows that end there.

    With ``keep`` also the windows, up to ``w`` long, in order.
    """
    spark = occ.sparkSession
    cands = None if cand is None else spark.sparkContext.broadcast(collected(cand, k))
    used = occ
    if cand is not None:
        items = spark.createDataFrame([(s, int(r)) for s, x in cands.value.items() for r in set(x.ravel().tolist())], "seq_id string, rank int")
        used = occ.join(F.broadcast(items), ["seq_id", "rank"]).select("seq_id", "t", "rank")

    def run(key, table):
        return _windows(key, table, cands, k, length, method, w, limits, edges, keep)

    blocks = max(e // length - a // length + 1 for a, e in limits.values())
    return _grouped(_with_halo(used, length, 2 * w), blocks).applyInArrow(run, WINDOWS)


#: Values of pairs travel as whole numbers of this part, rounded up: exact for windows and counts, a bound for sums of 1 / length.
UNITS = {"window_freq": 1, "disjoint_freq": 1, "weighted_freq": 1 << 20}


def _packed(x) -> bytes:
    """Whole numbers byte by byte, compressed: most of the higher bytes are zeros."""
    import numpy as np
    import pyarrow as pa

    return pa.compress(np.ascontiguousarray(x.astype("<i8").view(np.uint8).reshape(-1, 8).T).tobytes(), codec="zstd", asbytes=True)


def _unpacked(data: bytes, n: int):
    import numpy as np
    import pyarrow as pa

    plain = np.frombuffer(pa.decompress(data, 8 * n, codec="zstd", asbytes=True), np.uint8)
    return np.ascontiguousarray(plain.reshape(8, n).T).view("<i8").ravel()


PACKED = "seq_id string, part int, n long, steps binary, sums binary"


def _block_sums(t, item, first: int, alphabet: int, method: str, w: int, ends):
    """Ascending codes of the pairs with minimal windows up to w long, and their sums over the windows that end at row ``first`` or later."""
    import numpy as np

    n = len(t)
    same = np.argsort(item, kind="stable")
    follow = np.flatnonzero(item[same][1:] == item[same][:-1])
    # rows to the item's last occurrence and to its next one
    back, ahead = np.full(n, n), np.full(n, n)
    back[same[follow + 1]] = ahead[same[follow]] = same[follow + 1] - same[follow]
    codes, rows, gaps = [], [], []
    for d in range(1, min(w, n)):
        i = np.flatnonzero((t[d:] - t[:-d] < w) & (back[d:] > d) & (ahead[:-d] > d))
        a, o = item[i], item[i + d]
        codes.append(np.minimum(a, o) * alphabet + np.maximum(a, o))
        rows.append(i + d)
        gaps.append(np.full(len(i), d))
    if not codes:
        return np.empty(0, np.int64), np.empty(0)
    code, row, gap = (np.concatenate(v) for v in (codes, rows, gaps))
    low, high = w.bit_length(), n.bit_length()
    if (alphabet * alphabet).bit_length() + high + low < 64:  # one sort of whole numbers, without an index
        code = np.sort(code << (high + low) | row << low | gap)
        row, gap, code = code >> low & (1 << high) - 1, code & (1 << low) - 1, code >> (high + low)
    else:
        by = np.lexsort((row, code))
        code, row, gap = code[by], row[by], gap[by]
    new = np.concatenate((np.ones(min(len(code), 1), bool), code[1:] != code[:-1]))
    s, e = t[row - gap], t[row]
    before = np.where(new, -NEVER, np.concatenate((s[:0] if not len(s) else [0], s[:-1])))
    value = np.where(row >= first, _values(method, w, s, e, before, ends), 0.0)
    starts = np.flatnonzero(new)
    value = np.add.reduceat(value, starts) if len(starts) else np.empty(0)
    return code[starts][value > 0], value[value > 0]


def _added(codes: list, values: list):
    """Ascending codes, and the sums of their values."""
    import numpy as np

    code, value = np.concatenate(codes), np.concatenate(values)
    by = np.argsort(code)
    code, value = code[by], value[by]
    first = np.flatnonzero(np.concatenate((np.ones(min(len(code), 1), bool), code[1:] != code[:-1])))
    return code[first], np.add.reduceat(value, first) if len(first) else value


def _pair_sums(key, table, alphabet: int, parts: int, length: int, method: str, w: int, limits: dict, edges: str):
    """Sums over the minimal windows of all pairs that end in this stretch: for each part, ascending codes' steps and the sums.

    The stretch is gone through in blocks, each with the stamps before it that its windows need, and their sums are added up.
    """
    import numpy as np
    import pyarrow as pa

    seq_id, b = key[0].as_py(), key[1].as_py()
    ends = limits[seq_id] if edges == "inside" else None
    t, rank = (table[c].to_numpy() for c in ("t", "rank"))
    by = np.argsort(t)
    t, rank = t[by].astype(np.int64), rank[by].astype(np.int64)
    del by
    low, high = np.searchsorted(t, [b * length, (b + 1) * length])
    step = max(1, 4 * BLOCK // w)
    known, sums = [], []
    for i in range(low, high, step):
        at, stop = np.searchsorted(t, t[i] - 2 * w), min(high, i + step)
        code, value = _block_sums(t[at:stop], rank[at:stop], i - at, alphabet, method, w, ends)
        known.append(code)
        sums.append(value)
    out: list = []
    # range by range of codes, as all at once would be held several times over
    longest = max(known, key=len, default=np.empty(0, np.int64))
    bounds = longest[:: max(1, -(-len(longest) // len(known)))][1:] if len(longest) else longest
    cuts = [np.concatenate(([0], np.searchsorted(c, bounds), [len(c)])) for c in known]
    for k in range(len(bounds) + 1 if known else 0):
        code, value = _added([c[x[k] : x[k + 1]] for c, x in zip(known, cuts, strict=True)], [v[x[k] : x[k + 1]] for v, x in zip(sums, cuts, strict=True)])
        value = np.ceil(value * UNITS[method] - 1e-6).astype(np.int64)
        of = code // alphabet % parts
        order = np.argsort(of, kind="stable")
        code, value, of = code[order], value[order], of[order]
        starts = np.flatnonzero(np.diff(of)) + 1
        for i, j in zip([0, *starts], [*starts, len(of)], strict=True) if len(of) else []:
            out.append((seq_id, int(of[i]), int(j - i), _packed(np.diff(code[i:j], prepend=0)), _packed(value[i:j])))
    columns = list(zip(*out, strict=True)) if out else [[]] * 5
    kinds = [pa.string(), pa.int32(), pa.int64(), pa.binary(), pa.binary()]
    return pa.Table.from_arrays([pa.array(c, kind) for c, kind in zip(columns, kinds, strict=True)], names=["seq_id", "part", "n", "steps", "sums"])


def _pair_totals(key, table, alphabet: int, unit: int, least: float):
    """The pairs of a part whose sums over all stretches reach ``least``."""
    import numpy as np
    import pyarrow as pa

    n = table["n"].to_pylist()
    code, value = _added([np.cumsum(_unpacked(d, k)) for d, k in zip(table["steps"].to_pylist(), n, strict=True)], [_unpacked(d, k) for d, k in zip(table["sums"].to_pylist(), n, strict=True)])
    value = value / unit
    some = value >= least
    code, value = code[some], value[some]
    x = np.stack((code // alphabet, code % alphabet), axis=1).astype(np.int32)
    pairs = pa.ListArray.from_arrays(np.arange(0, 2 * len(x) + 1, 2, dtype=np.int32), pa.array(x.ravel()))
    return pa.Table.from_arrays([pa.array([key[0].as_py()] * len(x), pa.string()), pairs, pa.array(value, pa.float64())], names=["seq_id", "x", "value"])


def pair_sums(occ: DataFrame, alphabet: int, events: int, length: int, method: str, w: int, limits: dict, edges: str, least: float) -> DataFrame:
    """(seq_id, x, value): all pairs whose sums over minimal windows reach ``least``; ranks are below ``alphabet``.

    A stretch sends the sums of all its pairs, packed, to the parts that add them up, so nothing is decided before all are there.
    """
    parts = min(4096, 1 << max(4, int(events * (w - 1) // (1 << 21)).bit_length()))

    def one(key, table):
        return _pair_sums(key, table, alphabet, parts, length, method, w, limits, edges)

    def total(key, table):
        return _pair_totals(key, table, alphabet, UNITS[method], least)

    blocks = max(e // length - a // length + 1 for a, e in limits.values())
    each = _grouped(_with_halo(occ, length, 2 * w), blocks).applyInArrow(one, PACKED)
    return each.repartition(parts, "seq_id", "part").groupBy("seq_id", "part").applyInArrow(total, "seq_id string, x array<int>, value double")
