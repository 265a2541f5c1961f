"""Bounded-space online best-fit packing of token sequences.

Every partition packs its own stream with a fixed number of open bins, kept in a bitset keyed
by free space; a piece goes where least space stays free, and if it fits nowhere while
all bins are open, the fullest one closes. What is still open at the end of a partition is
packed again, whole bins as items, so the partitions' last bins don't stay half empty.
"""

from __future__ import annotations

import json
import os
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bounded_batches, settle

#: Open bins of a partition.
OPEN_BINS = 256
#: Pieces that are put in order of size, largest first, before they are placed: a look-ahead within which small ones fill what large ones leave.
WINDOW = 2 * OPEN_BINS
#: Open bins when the bins that the first round left open are packed together.
OPEN_AGAIN = 8192
#: Leftover bins that one task packs in the second round.
LEFTOVERS = 50_000
#: Up to so many leftover bins are broadcast.
BROADCAST_BINS = 500_000
#: Chunks of a worker's memo before it starts anew.
MEMO = 200_000


def byte_alphabet() -> dict[str, int]:
    """Byte-level vocabularies print bytes as visible characters: visible Latin-1 as itself, the rest from U+0100 on."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in plain]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


class ByteLevelIds(dict):
    """Token ids of whole texts as little-endian 32-bit bytes; equal to the tokenizers library's.

    A text is cut at single spaces, which byte-level pre-splitting never crosses backwards;
    each chunk with its leading space is encoded once and remembered. Texts in which white space
    runs on around a space, or that may hold special tokens, go to the library whole.
    """

    def __init__(self, path: str):
        super().__init__()
        import tiktoken

        model = json.load(open(path, encoding="utf-8"))
        alphabet = byte_alphabet()
        special = {t["content"]: t["id"] for t in model["added_tokens"]}
        ranks = {bytes(alphabet[c] for c in piece): i for piece, i in model["model"]["vocab"].items() if piece not in special}
        # the pre-splitting pattern of byte-level vocabularies: a fixed value
        pattern = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
        self._chunk = tiktoken.Encoding("chunks", pat_str=pattern, mergeable_ranks=ranks, special_tokens={}).encode_ordinary
        self._path, self._whole = path, None

    def _bytes(self, ids: list[int]) -> bytes:
        return b"".join(i.to_bytes(4, "little") for i in ids)

    def __missing__(self, chunk: str) -> bytes:
        if len(self) > MEMO:
            self.clear()
        self[chunk] = found = self._bytes(self._chunk(" " + chunk))
        return found

    def whole(self, text: str) -> bytes:
        if self._whole is None:
            from tokenizers import Tokenizer

            self._whole = Tokenizer.from_file(self._path)
            self._whole.no_truncation()
            self._whole.no_padding()
        return self._bytes(self._whole.encode(text, add_special_tokens=False).ids)

    def encode(self, text: str | None) -> bytes:
        if not text:
            return b""
        if "  " in text or text[-1] == " " or "<|" in text:
            return self.whole(text)
        first, _, rest = text.partition(" ")
        out = self._bytes(self._chunk(first))
        return out + b"".join(map(self.__getitem__, rest.split(" "))) if _ else out


_loaded: dict[str, ByteLevelIds] = {}


def ids_of(path: str) -> ByteLevelIds:
    if path not in _loaded:
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        _loaded[path] = ByteLevelIds(path)
    return _loaded[path]


class BestFit:
    """Places sizes up to ``room`` into bins; returns (bin, offset)."""

    def __init__(self, room: int, most_open: int):
        self.room, self.most_open = room, most_open
        self.free: list[list[int]] = [[] for _ in range(room + 1)]
        self.bits, self.opened, self.open = 0, 0, 0

    def place(self, size: int) -> tuple[int, int]:
        fits = self.bits >> size
        if fits:
            space = size + (fits & -fits).bit_length() - 1
            bin_ = self._take(space)
        else:
            if self.open >= self.most_open:
                self._take((self.bits & -self.bits).bit_length() - 1)
            bin_, space = self.opened, self.room
            self.opened += 1
        if space > size:
            self.free[space - size].append(bin_)
            self.bits |= 1 << (space - size)
            self.open += 1
        return bin_, self.room - space

    def _take(self, space: int) -> int:
        bin_ = self.free[space].pop()
        if not self.free[space]:
            self.bits &= ~(1 << space)
        self.open -= 1
        return bin_

    def still_open(self) -> Iterator[tuple[int, int]]:
        for space, bins in enumerate(self.free):
            for bin_ in bins:
                yield bin_, self.room - space


def cut(length: int, room: int) -> list[tuple[int, int]]:
    """(start, length) of a document's pieces; only longer ones are cut, and the first piece takes the rest."""
    head = length % room or room
    return [(0, min(head, length)), *((s, room) for s in range(head, length, room))]


_FIRST = "doc_id long, piece int, start long, length long, ids_crc32 long, bin long, offset long, left_over boolean"


def _first_round(path: str, end_id: int, room: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([("doc_id", pa.int64()), ("piece", pa.int32()), ("start", pa.int64()), ("length", pa.int64()), ("ids_crc32", pa.int64()), ("bin", pa.int64()), ("offset", pa.int64()), ("left_over", pa.bool_())])
        ids, end = ids_of(path), end_id.to_bytes(4, "little")
        fit, part = BestFit(room, OPEN_BINS), TaskContext.get().partitionId() << 32
        for batch in batches:
            rows = []
            for doc, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                data = ids.encode(text) + end
                for k, (start, length) in enumerate(cut(len(data) // 4, room)):
                    rows.append((-length, doc, k, start, zlib.crc32(data[4 * start : 4 * (start + length)])))
            rows = [r for at in range(0, len(rows), WINDOW) for r in sorted(rows[at : at + WINDOW], key=lambda r: r[0])]
            out = [(doc, k, start, -neg, crc, part + at[0], at[1], False) for neg, doc, k, start, crc in rows for at in (fit.place(-neg),)]
            yield pa.RecordBatch.from_arrays([pa.array(x, f.type) for x, f in zip(zip(*out), schema)] if out else [pa.array([], f.type) for f in schema], schema=schema)
        left = [(None, None, None, fill, None, part + b, None, True) for b, fill in fit.still_open()]
        yield pa.RecordBatch.from_arrays([pa.array(x, f.type) for x, f in zip(zip(*left), schema)] if left else [pa.array([], f.type) for f in schema], schema=schema)

    return run


def _second_round(room: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fit, part = BestFit(room, OPEN_AGAIN), (1 << 62) + (TaskContext.get().partitionId() << 32)
        for batch in batches:
            rows = sorted(zip(batch.column(1).to_pylist(), batch.column(0).to_pylist()), reverse=True)
            placed = [(b, *fit.place(fill)) for fill, b in rows]
            yield pa.RecordBatch.from_arrays([pa.array([p[0] for p in placed], pa.int64()), pa.array([part + p[1] for p in placed], pa.int64()), pa.array([p[2] for p in placed], pa.int64())], ["bin", "joined", "base"])

    return run


def pack(docs: DataFrame, tokenizer: str, room: int = 1024, end_id: int = 2) -> DataFrame:
    """Per piece: doc_id, piece, start, length, ids_crc32, sequence_id, offset.

    Every document ends with ``end_id``, so null and empty texts are pieces of one token. Repeated rows
    are packed as often as they occur; rows without doc_id are packed, too. Extra columns are
    ignored; an empty table gives no piece. A sequence is gapless from offset 0.
    """
    docs = bounded_batches(docs).select(F.col("doc_id").cast("long"), "text")
    first = settle(docs.mapInArrow(_first_round(tokenizer, end_id, room), _FIRST), "packed")
    left = first.filter("left_over").select("bin", "length")
    tasks = max(1, -(-left.count() // LEFTOVERS))
    again = settle(left.repartition(tasks, "bin").mapInArrow(_second_round(room), "bin long, joined long, base long"), "repacked")
    pieces = first.filter("not left_over")
    few = tasks * LEFTOVERS <= BROADCAST_BINS
    out = pieces.join(F.broadcast(again) if few else again, "bin", "left")
    return out.select("doc_id", "piece", "start", "length", "ids_crc32", F.coalesce("joined", "bin").alias("sequence_id"), (F.col("offset") + F.coalesce("base", F.lit(0))).alias("offset"))
