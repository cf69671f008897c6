"""What lies near each item of sequences that are small enough to be sent to every task."""

from __future__ import annotations

from pyspark.sql import DataFrame

SCHEMA = "seq_id string, a int, gain array<double>, b int, sup_a long, sup_b long, s_a long, s_b long"


class Occurrences:
    """Stamps and ranks of each sequence in the order of time, and each item's stamps."""

    def __init__(self, occ: DataFrame):
        import numpy as np

        table = occ.select("seq_id", "t", "rank").toArrow().sort_by([("seq_id", "ascending"), ("t", "ascending")])
        names = table["seq_id"].combine_chunks().dictionary_encode()
        codes = names.indices.to_numpy(zero_copy_only=False) if len(table) else np.empty(0, np.int32)
        t, rank = (table[c].to_numpy() for c in ("t", "rank"))
        bounds = np.concatenate(([0], np.flatnonzero(np.diff(codes)) + 1, [len(codes)])) if len(codes) else [0]
        self.of = {}
        for s, e in zip(bounds[:-1], bounds[1:], strict=True):
            by = np.argsort(rank[s:e], kind="stable")
            sizes = np.bincount(rank[s:e])
            self.of[names.dictionary[int(codes[s])].as_py()] = (t[s:e], rank[s:e], t[s:e][by], np.cumsum(sizes) - sizes, sizes)


def nearest(stamps, of):
    """Length from each of the sorted or unsorted stamps ``of`` to the nearest of the sorted ``stamps``, both ends counted."""
    import numpy as np

    at = np.searchsorted(stamps, of)
    after = np.abs(stamps[np.minimum(at, len(stamps) - 1)] - of)
    before = np.abs(of - stamps[np.maximum(at - 1, 0)])
    return np.minimum(after, before) + 1


def meet(batches, known, reach: float, radius: int, largest: int, room: int, gains: int):
    """(seq_id, rank) rows -> SCHEMA rows: one of each item with its gains (b is null), and one of each pair a < b that
    may be cohesive or grow into a cohesive set, with exact sums of widths at the occurrences of a and of b.

    Only what lies within ``radius`` stamps of an occurrence of a is looked at; all else counts as just beyond.
    """
    import numpy as np
    import pyarrow as pa

    schema = pa.schema([("seq_id", pa.string()), ("a", pa.int32()), ("gain", pa.list_(pa.float64())), ("b", pa.int32()), *((c, pa.int64()) for c in ("sup_a", "sup_b", "s_a", "s_b"))])
    for batch in batches:
        rows: list[tuple] = []
        for seq_id, a in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            t, rank, lists, starts, sizes = known.value.of[seq_id]
            own = lists[starts[a] : starts[a] + sizes[a]]
            low, high = np.searchsorted(t, own - radius, side="right"), np.searchsorted(t, own + radius)
            if (high - low).sum() >= len(t):
                near, other = t, rank
            else:
                # each stretch begins where the one before has ended
                low = np.maximum(low, np.concatenate(([0], high[:-1])))
                length = np.maximum(high - low, 0)
                at = np.repeat(low - (np.cumsum(length) - length), length) + np.arange(length.sum())
                near, other = t[at], rank[at]
            w = nearest(own, near)
            saved = np.bincount(other, np.maximum(0.0, reach - np.maximum(w, largest)), len(sizes))
            saved[a] = 0.0
            top = np.sort(saved)[::-1][:gains]
            top = np.concatenate(([0.0], np.cumsum(top), [0.0] * (gains + 1)))[: gains + 1]
            gain = np.concatenate((np.maximum.accumulate(top), [saved.sum()]))
            rows.append((seq_id, a, gain.tolist(), None, None, None, None, None))
            hits = np.bincount(other, minlength=len(sizes))
            least = np.bincount(other, w, len(sizes)) + (sizes - hits) * (radius + 1.0) + 2.0 * sizes[a]
            worth = (hits > 0) & (least - reach * (sizes + sizes[a]) <= gain[min(room, gains + 1)] * (1 + 1e-9) + 1e-6)
            worth[: a + 1] = False
            for b in np.flatnonzero(worth).tolist():
                theirs = lists[starts[b] : starts[b] + sizes[b]]
                s_a, s_b = int(nearest(theirs, own).sum()), int(nearest(own, theirs).sum())
                if s_a + s_b - reach * (len(own) + len(theirs)) <= gain[min(room, gains + 1)] * (1 + 1e-9) + 1e-6:
                    rows.append((seq_id, a, None, b, len(own), len(theirs), s_a, s_b))
            if len(rows) > 10_000:
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), schema, strict=True)], schema=schema)
                rows = []
        if rows:
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), schema, strict=True)], schema=schema)
