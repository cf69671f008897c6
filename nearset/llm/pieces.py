"""SentencePiece encoding and decoding of merge-type (BPE) vocabularies.

A chunk of text starts as single characters. All adjacent pairs whose concatenation is a piece wait in an
agenda ordered by score (ties: leftmost); the best is merged and its two new neighbours join the agenda,
until no pair is left. Characters outside the vocabulary become byte pieces. Results of chunks are kept in
a bounded table, since words repeat; whatever is newly merged in an Arrow batch is compared with the
sentencepiece library, ids and decoded text, before the batch is returned.

Defined results: a null text counts as empty; an empty text has no ids and decodes to the empty text;
repeated rows give repeated results; very long texts and texts without spaces are encoded whole.
"""

from __future__ import annotations

import heapq
import re
import struct

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common

SPACE = "▁"
#: Fixed values of the model file's format.
NORMAL, UNKNOWN, CONTROL, USER_DEFINED, UNUSED, BYTE = 1, 2, 3, 4, 5, 6
MERGE_MODEL = 2


def _fields(data: bytes):
    """(number, value) of the fields of a serialised message; values are ints, 4-byte or longer bytes."""
    at = 0

    def varint():
        nonlocal at
        shift = value = 0
        while True:
            byte = data[at]
            at += 1
            value |= (byte & 127) << shift
            if byte < 128:
                return value
            shift += 7

    while at < len(data):
        key = varint()
        kind = key & 7
        if kind == 0:
            value = varint()
        else:
            size = {1: 8, 5: 4}.get(kind) or varint()
            value = data[at : at + size]
            at += size
        yield key >> 3, value


class PieceModel:
    """Vocabulary, scores and flags of a model file; ``encode_chunk`` and ``decode`` are the two directions."""

    def __init__(self, data: bytes):
        self.pieces: list[str] = []
        self.kinds: list[int] = []
        self.score: dict[str, float] = {}
        self.ids: dict[str, int] = {}
        trainer, normalizer = {}, {}
        for number, value in _fields(data):
            if number == 1:
                piece, score, kind = "", 0.0, NORMAL
                for n, v in _fields(value):
                    if n == 1:
                        piece = v.decode("utf-8")
                    elif n == 2:
                        score = struct.unpack("<f", v)[0]
                    elif n == 3:
                        kind = v
                self.pieces.append(piece)
                self.kinds.append(kind)
                if kind == NORMAL:
                    self.score[piece] = score
                    self.ids[piece] = len(self.pieces) - 1
            elif number == 2:
                trainer = dict(_fields(value))
            elif number == 3:
                normalizer = dict(_fields(value))
        if trainer.get(3, 1) != MERGE_MODEL:
            raise ValueError("only merge-type vocabularies")
        if normalizer.get(2) or normalizer.get(4, 1) or not normalizer.get(3, 1) or not normalizer.get(5, 1):
            raise ValueError("only identity normalisation with a dummy prefix and escaped spaces")
        if {USER_DEFINED, UNUSED} & set(self.kinds):
            raise ValueError("user-defined and unused pieces are not supported")
        self.unknown = self.kinds.index(UNKNOWN)
        self.byte_id = {int(p[3:5], 16): i for i, (p, k) in enumerate(zip(self.pieces, self.kinds, strict=True)) if k == BYTE}
        self.byte_of = {i: b for b, i in self.byte_id.items()}
        self.digits = [str(i) for i in range(len(self.pieces))]
        self.plain = [p.replace(SPACE, " ") if k == NORMAL else " ⁇ " if k == UNKNOWN else "" for p, k in zip(self.pieces, self.kinds, strict=True)]
        merged = [p for p in self.ids if len(p) > 1]
        inside = any(SPACE in p.lstrip(SPACE) for p in merged)
        lonely = not any("\n" in p for p in merged)
        # a chunk ends where no piece can cross: before a space mark, and around line ends
        self.chunks = re.compile(r"(?s).+" if inside else f"{SPACE}*[^{SPACE}\n]+|{SPACE}+|\n" if lonely else f"{SPACE}*[^{SPACE}]+|{SPACE}+").findall

    def encode_chunk(self, chunk: str) -> list[int]:
        parts: list = list(chunk)
        n = len(parts)
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        score = self.score.get
        agenda = []
        for i in range(n - 1):
            s = score(both := parts[i] + parts[i + 1])
            if s is not None:
                agenda.append((-s, i, both))
        heapq.heapify(agenda)
        while agenda:
            _, i, both = heapq.heappop(agenda)
            if parts[i] is None or (j := after[i]) >= n or len(parts[i]) + len(parts[j]) != len(both) or parts[i] + parts[j] != both:
                continue
            parts[i], parts[j] = both, None
            after[i] = k = after[j]
            if k < n:
                before[k] = i
                s = score(new := both + parts[k])
                if s is not None:
                    heapq.heappush(agenda, (-s, i, new))
            if (h := before[i]) >= 0:
                s = score(new := parts[h] + both)
                if s is not None:
                    heapq.heappush(agenda, (-s, h, new))
        out: list[int] = []
        for p in parts:
            if p is not None:
                i = self.ids.get(p)
                if i is not None:
                    out.append(i)
                elif self.byte_id:
                    out += [self.byte_id[b] for b in p.encode("utf-8")]
                else:
                    out.append(self.unknown)
        return out

    def split(self, text: str) -> list[str]:
        return self.chunks(SPACE + text.replace(" ", SPACE)) if text else []

    def encode(self, text: str) -> list[int]:
        return [i for c in self.split(text) for i in self.encode_chunk(c)]

    def decode_raw(self, ids: list[int]) -> str:
        """The pieces' text with spaces, before the dummy prefix is taken off."""
        if self.byte_of.keys().isdisjoint(ids):
            return "".join([self.plain[i] for i in ids])
        out, pending = [], bytearray()
        for i in ids:
            if i in self.byte_of:
                pending.append(self.byte_of[i])
                continue
            if pending:
                out.append(pending.decode("utf-8", "replace"))
                pending = bytearray()
            out.append(self.plain[i])
        if pending:
            out.append(pending.decode("utf-8", "replace"))
        return "".join(out)

    def decode(self, ids: list[int]) -> str:
        return self.decode_raw(ids).removeprefix(" ")


class _Table(dict):
    """chunk -> (number of ids, ids joined by commas, decoded text), filled on demand and emptied when full."""

    def __init__(self, model: PieceModel, limit: int):
        self.model, self.limit, self.fresh = model, limit, []

    def __missing__(self, chunk: str):
        ids = self.model.encode_chunk(chunk)
        value = (len(ids), ",".join([self.model.digits[i] for i in ids]), self.model.decode_raw(ids))
        self[chunk] = value
        self.fresh.append(chunk)
        return value


_loaded: dict = {}


def _worker(batches, text: str, path: str, limit: int, check: str):
    import pyarrow as pa
    import sentencepiece

    if path not in _loaded:
        with open(path, "rb") as f:
            data = f.read()
        _loaded[path] = _Table(PieceModel(data), limit), sentencepiece.SentencePieceProcessor(model_proto=data)
    known, library = _loaded[path]
    model = known.model
    for batch in batches:
        counts, joined, decoded = [], [], []
        texts = [t or "" for t in batch.column(batch.schema.get_field_index(text)).to_pylist()]
        for t in texts:
            values = [known[c] for c in model.split(t)]
            counts.append(sum([v[0] for v in values]))
            joined.append(",".join([v[1] for v in values]))
            decoded.append("".join([v[2] for v in values]).removeprefix(" "))
            if len(known) > limit:
                _verify_chunks(known, library, check)
                known.clear()
        _verify_chunks(known, library, check)
        if check == "texts":
            for t, ids, back in zip(texts, joined, decoded, strict=True):
                want = library.encode(t, num_threads=1)
                if ",".join(map(str, want)) != ids or library.decode(want) != back:
                    raise ValueError(f"differs from the library on {t[:80]!r}")
        keep = [i for i, name in enumerate(batch.schema.names) if name != text]
        yield pa.RecordBatch.from_arrays(
            [*(batch.column(i) for i in keep), pa.array(counts, pa.int64()), pa.array(joined, pa.string()), pa.array(decoded, pa.string())],
            names=[*(batch.schema.names[i] for i in keep), "n_tokens", "ids_text", "decoded"],
        )


def _verify_chunks(known: _Table, library, check: str) -> None:
    fresh, known.fresh = known.fresh, []
    if check == "none":
        return
    # no piece crosses a chunk's ends, so each is compared behind a line end, which lets it start with any character
    before = library.encode("\n")
    begun = library.decode(before)
    found = library.encode(["\n" + c.replace(SPACE, " ") for c in fresh], num_threads=1)
    for c, ids, back in zip(fresh, found, library.decode(found, num_threads=1) if fresh else (), strict=True):
        if ids[: len(before)] != before or known[c][1] != ",".join(map(str, ids[len(before) :])) or begun + known[c][2] != back:
            raise ValueError(f"differs from the library on {c!r}")


def encode_pieces(df: DataFrame, path: str, id_column: str = "doc_id", text_column: str = "text", table_limit: int = 500_000, check: str = "chunks") -> DataFrame:
    """id, n_tokens, ids_text (decimal ids joined by commas) and decoded (the text made from those ids) of each row.

    ``check``: "chunks" compares each newly merged chunk and its decoding with the library in its Arrow batch,
    "texts" also each whole text and its decoding, "none" nothing. ``table_limit`` bounds a worker's table of chunks.
    """
    rows = df.select(F.col(id_column).alias("doc_id"), F.col(text_column).alias("text"))
    kind = rows.schema["doc_id"].dataType.simpleString()
    run = common.on_workers(__name__, "_worker", text="text", path=path, limit=table_limit, check=check)
    return rows.mapInArrow(run, f"doc_id {kind}, n_tokens long, ids_text string, decoded string")


def op1_sentencepiece(spark, sf_dir: str) -> DataFrame:
    from nearset import _tokenizer_assets

    out = encode_pieces(common.table(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"))
    return out.select("doc_id", "n_tokens", F.sha2("ids_text", 256).alias("ids_sha256"), F.sha2("decoded", 256).alias("decoded_sha256"))
