"""Packing token pieces into sequences of a fixed capacity by minimum bin slack.

A bin starts with the longest piece left; a bitset dynamic program over the lengths left (a bit for each sum
that a sub-multiset reaches) finds the fullest combination that fits beside it, which is then removed. Which
pieces of a length go where is immaterial, so the search needs the number of pieces of each length only: at
most ``capacity`` numbers, whatever the corpus. A combination is taken as often as its lengths last, since
it stays the fullest until one of them runs out. Pieces then find their places by their rank among the
pieces of their length, through a small table of rank ranges.

Defined results: a null text counts as empty (the end id alone); repeated rows are pieces of their own; a
null doc_id is kept; an empty table gives no rows. Texts are never shortened: longer ones are cut into
pieces of ``capacity`` ids, of which the first may be shorter.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common

CAPACITY, END_ID = 1024, 2

_encoders: dict = {}


class Encoder:
    """Ids as the tokenizers library gives them for its byte-level BPE file.

    tiktoken merges over the same vocabulary's ranks at several times the speed, with the same ids; a text
    that holds the string of a special token, or that tiktoken gives up on, goes to the tokenizers library.
    """

    def __init__(self, path: str, ranks_path: str, pattern: str):
        import base64
        import json

        import tiktoken

        with open(ranks_path, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        self.fast = tiktoken.Encoding("ranks", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
        with open(path, encoding="utf-8") as f:
            self.special = [t["content"] for t in json.load(f)["added_tokens"]]
        self.path, self.library = path, None

    def ids(self, text: str) -> list[int]:
        if not any(s in text for s in self.special):
            try:
                return self.fast.encode_ordinary(text)
            except BaseException as e:  # its pattern engine gives up on very long runs, such as a million spaces
                if type(e).__name__ != "PanicException":
                    raise
        if self.library is None:
            from tokenizers import Tokenizer

            self.library = Tokenizer.from_file(self.path)
        return self.library.encode(text, add_special_tokens=False).ids


def _pieces(batches, path: str, ranks_path: str, pattern: str, capacity: int, end_id: int):
    import zlib

    import numpy as np
    import pyarrow as pa

    if path not in _encoders:
        _encoders[path] = Encoder(path, ranks_path, pattern)
    encode = _encoders[path].ids
    for batch in batches:
        row, piece, start, length, crc = [], [], [], [], []
        for k, t in enumerate(batch.column(1)):
            ids = encode(t.as_py() or "")
            ids.append(end_id)
            data = memoryview(np.array(ids, dtype="<u4").tobytes())
            n, at, i = len(ids), 0, 0
            while at < n:
                size = (n - at) % capacity or capacity
                row.append(k)
                piece.append(i)
                start.append(at)
                length.append(size)
                crc.append(zlib.crc32(data[4 * at : 4 * (at + size)]))
                at += size
                i += 1
        columns = [batch.column(0).take(pa.array(row, pa.int32())), pa.array(piece, pa.int32()), *(pa.array(c, pa.int64()) for c in (start, length, crc))]
        yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "piece", "start", "length", "ids_crc32"])


def token_pieces(df: DataFrame, path: str, ranks_path: str, pattern: str, id_column: str = "doc_id", text_column: str = "text", capacity: int = CAPACITY, end_id: int = END_ID) -> DataFrame:
    """doc_id, piece, start, length and ids_crc32 of each piece of each text."""
    rows = df.select(F.col(id_column).alias("doc_id"), F.col(text_column).alias("text"))
    kind = rows.schema["doc_id"].dataType.simpleString()
    run = common.on_workers(__name__, "_pieces", path=path, ranks_path=ranks_path, pattern=pattern, capacity=capacity, end_id=end_id)
    return rows.mapInArrow(run, f"doc_id {kind}, piece int, start long, length long, ids_crc32 long")


def fullest(counts: dict[int, int], room: int) -> dict[int, int]:
    """The combination of available lengths (length -> copies) with the largest sum up to ``room``; longer ones first among equals."""
    limit = (1 << (room + 1)) - 1
    reached, stages = 1, []
    for size in sorted((s for s in counts if s <= room), reverse=True):
        stages.append((size, reached))
        left, step = min(counts[size], room // size), 1
        while left:
            take = min(step, left)
            reached |= (reached << take * size) & limit
            left -= take
            step *= 2
        if reached >> room & 1:
            break
    target = reached.bit_length() - 1
    chosen: dict[int, int] = {}
    for size, before in reversed(stages):
        copies = 0
        while not before >> target & 1:
            target -= size
            copies += 1
        if copies:
            chosen[size] = copies
    return chosen


def plan_bins(counts: dict[int, int], capacity: int) -> list[tuple[dict[int, int], int]]:
    """(combination, times) in order, which together use up all ``counts``."""
    counts = {s: n for s, n in counts.items() if n}
    plan = []
    while counts:
        longest = max(counts)
        rest = dict(counts)
        rest[longest] -= 1
        combination = fullest({s: n for s, n in rest.items() if n}, capacity - longest)
        combination[longest] = combination.get(longest, 0) + 1
        times = min(counts[s] // n for s, n in combination.items())
        plan.append((combination, times))
        for s, n in combination.items():
            counts[s] -= n * times
            if not counts[s]:
                del counts[s]
    return plan


def pack(pieces: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """``pieces`` with sequence_id and offset; its columns doc_id, piece, start, length and ids_crc32 are kept.

    ``pieces`` is materialised, as its rows are counted, ranked and placed.
    """
    spark = pieces.sparkSession
    pieces = common.cut(pieces)
    counts = {r["length"]: r["n"] for r in pieces.groupBy("length").agg(F.count(F.lit(1)).alias("n")).collect()}
    given = dict.fromkeys(counts, 0)
    places, first = [], 0
    for combination, times in plan_bins(counts, capacity):
        offset = 0
        for size, copies in sorted(combination.items(), reverse=True):
            places.append((size, given[size], given[size] + copies * times, copies, first, offset))
            given[size] += copies * times
            offset += size * copies
        first += times
    ranges = spark.createDataFrame(places, "_length long, _from long, _to long, _copies long, _first long, _offset long")
    ranked = common.slots(pieces, "length", ["doc_id", "piece", "start", "ids_crc32"], "_rank")
    r = F.col("_rank") - F.col("_from")
    placed = ranked.join(F.broadcast(ranges), (F.col("length") == F.col("_length")) & (F.col("_rank") >= F.col("_from")) & (F.col("_rank") < F.col("_to")))
    return placed.select(
        *pieces.columns,
        (F.col("_first") + F.floor(r / F.col("_copies"))).cast("long").alias("sequence_id"),
        (F.col("_offset") + F.pmod(r, F.col("_copies")) * F.col("length")).cast("long").alias("offset"),
    )


def pack_documents(df: DataFrame) -> DataFrame:
    from nearset import _tokenizer_assets as public

    return pack(token_pieces(df, public.path("byte_bpe_50k.json"), public.path("byte_bpe_50k.tiktoken"), public.PATTERN))


def op6_packing(spark, sf_dir: str) -> DataFrame:
    return pack_documents(common.table(spark, sf_dir, "documents"))
