"""Best-fit packing of token sequences with bounded space.

Documents are tokenized and cut into pieces of at most CAPACITY tokens (the first piece takes the remainder).
Only the lengths are packed. A packing task keeps a fixed number of open bins in a bitset keyed by free space:
a piece goes to the open bin with the least room that holds it, and when too many bins are open the fullest one
closes. What a task leaves open is not yet final: those bins, each a unit of its total length, are packed once
more among themselves, so that the number of tasks costs almost no sequences.

Defined cases: a null text is an empty document, which is the one end token; repeated documents are packed each.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from routed_sketch import _tokenizer_assets
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import pieces, written

CAPACITY = 2048
OPEN_BINS = 256
PIECES_A_TASK = 40_000
END = 0  # id after each document
SPECIAL = "<|endoftext|>"
VOCABULARY = "byte_bpe_50k"


class Tokenizer:
    """Ids as the tokenizers library gives them for the vocabulary file.

    Texts go through the faster encoder of the same vocabulary (ranks file); texts with the special token's string,
    which the two treat differently, go through the library itself.
    """

    def __init__(self, name: str = VOCABULARY):
        import base64

        import tiktoken
        import tokenizers

        self.exact = tokenizers.Tokenizer.from_file(_tokenizer_assets.path(f"{name}.json"))
        with open(_tokenizer_assets.path(f"{name}.tiktoken"), "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        self.fast = tiktoken.Encoding(name, pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})

    def ids(self, text: str) -> np.ndarray:
        got = self.exact.encode(text, add_special_tokens=False).ids if SPECIAL in text else self.fast.encode_ordinary(text)
        return np.append(np.array(got, "<u4"), np.uint32(END)).astype("<u4")


def cut(n: int, capacity: int = CAPACITY) -> list[tuple[int, int]]:
    """(start, length) of the pieces of n tokens: all full but the first."""
    first = n % capacity or capacity
    return [(0, first)] + [(s, capacity) for s in range(first, n, capacity)]


def tokenized(docs: DataFrame, capacity: int = CAPACITY, with_ids: bool = False) -> DataFrame:
    """Per piece: doc_id, piece, start, length, ids_crc32 [, ids]."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tok = Tokenizer()
        for part in pieces(batches):
            out = {k: [] for k in ("doc_id", "piece", "start", "length", "ids_crc32", "ids")}
            for doc_id, text in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), strict=True):
                ids = tok.ids(text or "")
                for k, (s, n) in enumerate(cut(len(ids), capacity)):
                    own = ids[s : s + n]
                    for name, x in (("doc_id", doc_id), ("piece", k), ("start", s), ("length", n), ("ids_crc32", zlib.crc32(own.tobytes()))):
                        out[name].append(x)
                    if with_ids:
                        out["ids"].append(own)
            types = {"doc_id": pa.int64(), "piece": pa.int32(), "start": pa.int64(), "length": pa.int64(), "ids_crc32": pa.int64(), "ids": pa.list_(pa.int64())}
            names = [k for k in out if k != "ids" or with_ids]
            yield pa.RecordBatch.from_arrays([pa.array(out[k], types[k]) for k in names], names=names)

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, piece int, start long, length long, ids_crc32 long" + ", ids array<long>" * with_ids)


class OpenBins:
    """Open bins by free space; bit i of `mask` is set while some open bin has i tokens free."""

    def __init__(self, capacity: int, most: int):
        self.capacity, self.most, self.open, self.mask = capacity, most, 0, 0
        self.free: list[list] = [[] for _ in range(capacity + 1)]

    def take(self, need: int):
        """The open bin with the least room for `need`, or None; it leaves the structure."""
        fitting = self.mask >> need
        if not fitting:
            return None
        room = need + (fitting & -fitting).bit_length() - 1
        return room, self._pop(room)

    def _pop(self, room: int):
        found = self.free[room].pop()
        if not self.free[room]:
            self.mask &= ~(1 << room)
        self.open -= 1
        return found

    def put(self, room: int, item) -> list:
        """Open (or open again) a bin; returns the bins that close by it."""
        if room == 0:
            return [(0, item)]
        self.free[room].append(item)
        self.mask |= 1 << room
        self.open += 1
        if self.open <= self.most:
            return []
        fullest = (self.mask & -self.mask).bit_length() - 1
        return [(fullest, self._pop(fullest))]

    def rest(self) -> list:
        return [(room, item) for room, items in enumerate(self.free) for item in items]


def best_fit(lengths: list[int], capacity: int = CAPACITY, most: int = OPEN_BINS) -> tuple[list[int], list[int], list[tuple[int, int]]]:
    """Online packing: (bin of each length, its offset there, [(bin, free space) of the bins still open at the end])."""
    bins, offsets, made = [0] * len(lengths), [0] * len(lengths), 0
    books = OpenBins(capacity, most)
    for i, need in enumerate(lengths):
        got = books.take(need)
        if got is None:
            room, number, made = capacity, made, made + 1
        else:
            room, number = got
        bins[i], offsets[i] = number, capacity - room
        books.put(room - need, number)
    return bins, offsets, [(number, room) for room, number in books.rest()]


def _placer(most: int, capacity: int):
    """mapInArrow function: packs the pieces of its task."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part = TaskContext.get().partitionId()
        tables = [pa.Table.from_batches([b]) for b in batches if b.num_rows]
        if not tables:
            return
        t = pa.concat_tables(tables)
        bins, offsets, still = best_fit(t.column("length").to_pylist(), capacity, most)
        room = dict(still)
        cols = {
            "bin": pa.array([(part << 32) + b for b in bins], pa.int64()),
            "offset": pa.array(offsets, pa.int64()),
            "open": pa.array([b in room for b in bins], pa.bool_()),
            "used": pa.array([capacity - room.get(b, 0) for b in bins], pa.int64()),
        }
        for k, v in cols.items():
            t = t.append_column(k, v)
        yield from t.to_batches(max_chunksize=10_000)

    return run


def pack(units: DataFrame, most: int = OPEN_BINS, capacity: int = CAPACITY, a_task: int = PIECES_A_TASK) -> DataFrame:
    """Adds sequence_id and offset to rows (doc_id, piece, start, length, ids_crc32)."""
    units = written(units, "pieces")
    n = units.count()
    tasks = max(1, -(-n // a_task))
    placed = (
        units.repartition(tasks)
        .sortWithinPartitions("doc_id", "piece", "ids_crc32")
        .mapInArrow(_placer(most, capacity), "doc_id long, piece int, start long, length long, ids_crc32 long, bin long, offset long, open boolean, used long")
    )
    if tasks == 1:
        return placed.select("doc_id", "piece", "start", "length", "ids_crc32", F.col("bin").alias("sequence_id"), "offset")
    placed = written(placed, "placed")
    left = placed.where("open").groupBy("bin").agg(F.first("used").alias("used"))
    moved = written(_again(left, max(1, -(-tasks * most // a_task)), most, capacity), "moved")
    return (
        placed.join(moved, "bin", "left")
        .select("doc_id", "piece", "start", "length", "ids_crc32", F.coalesce("new_bin", "bin").alias("sequence_id"), (F.col("offset") + F.coalesce("shift", F.lit(0))).alias("offset"))
    )


def _again(left: DataFrame, tasks: int, most: int, capacity: int) -> DataFrame:
    """Packs the bins left open: bin, new_bin, shift."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part = TaskContext.get().partitionId()
        tables = [pa.Table.from_batches([b]) for b in batches if b.num_rows]
        if not tables:
            return
        t = pa.concat_tables(tables)
        bins, offsets, _ = best_fit(t.column("used").to_pylist(), capacity, most)
        yield from pa.table({"bin": t.column("bin"), "new_bin": pa.array([-1 - (part << 32) - b for b in bins], pa.int64()), "shift": pa.array(offsets, pa.int64())}).to_batches()

    return left.repartition(tasks).sortWithinPartitions(F.desc("used"), "bin").mapInArrow(run, "bin long, new_bin long, shift long")


def pack_documents(docs: DataFrame) -> DataFrame:
    """The op4 contract: doc_id, piece, start, length, ids_crc32, sequence_id, offset."""
    return pack(tokenized(docs))
