"""Packing of tokenised documents into windows of near-equal load by multiway differencing.

A document's ids end with one closing id. Every full window of a long document is a sequence of its own;
what remains of each document is an item. Items are gathered into blocks of some hundred windows, closed
where their sum almost fills whole windows. In a block the differencing method keeps partial partitions,
each a list of k loads of which only those above 0 are kept, and again and again merges the two whose loads differ most, the heaviest
loads of one with the lightest of the other. So a block needs memory for its items, not for items times windows; a block of very many short
items is closed after fewer windows. If a load exceeds the capacity, k rises and the block is done again.
Only lengths are needed for this, so ids are hashed where they are made and never shuffled.

Defined results: a null text is empty and gives the closing id alone; repeated rows are packed each; an
empty table gives no rows; a text of any length is cut whole into pieces. Sequence ids are unique; they
number the sequences of each input partition from ``partition << 32``.
"""

from __future__ import annotations

import base64
import heapq
import math
import re
import zlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import give_back

FIELDS = ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"]
SCHEMA = ", ".join(f"{x} long" for x in FIELDS)
#: Texts of these characters alone go to the faster library; classes of all others may differ between Unicode versions.
PLAIN = re.compile("[^\t\n\r\x20-\x7e¡-¬®-ſ]|<\\|")


#: Items of a block, after which it is closed like one of enough windows.
ITEMS = 65_536


class Encoder:
    """Ids of a byte-level vocabulary; ``fast_path`` names the same vocabulary as ranks and may be None."""

    held: dict[tuple, Encoder] = {}

    def __init__(self, path: str, fast_path: str | None, pattern: str | None) -> None:
        self.path, self.whole, self.fast = path, None, None
        if fast_path:
            import tiktoken

            with open(fast_path, "rb") as f:
                ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
            self.fast = tiktoken.Encoding("ranks", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})

    @classmethod
    def of(cls, *key: str | None) -> Encoder:
        if key not in cls.held:
            cls.held[key] = cls(*key)
        return cls.held[key]

    def ids(self, text: str) -> np.ndarray:
        if self.fast is not None and not PLAIN.search(text):
            return np.asarray(self.fast.encode_to_numpy(text, disallowed_special=()), dtype="<u4")
        if self.whole is None:  # most corpora's workers never need it
            from tokenizers import Tokenizer

            self.whole = Tokenizer.from_file(self.path)
        return np.asarray(self.whole.encode(text, add_special_tokens=False).ids, dtype="<u4")


def balance(lengths: np.ndarray, k: int) -> tuple[int, list[list[int]]]:
    """The largest load and the items of each of ``k`` windows, by multiway differencing.

    >>> balance(np.array([8, 7, 6, 5, 4]), 2)
    (16, [[1, 3, 4], [0, 2]])
    """
    n = len(lengths)
    left, right = np.full(2 * n, -1), np.full(2 * n, -1)
    used = n
    # (-difference of the largest and least load, order made, loads above 0 from the largest down, their nodes)
    heap = [(-int(lengths[i]) if k > 1 else 0, at, lengths[i : i + 1].astype(np.int64), np.array([i])) for at, i in enumerate(np.argsort(-lengths, kind="stable"))]
    heapq.heapify(heap)
    made = n
    while len(heap) > 1:
        _, _, a, at = heapq.heappop(heap)
        _, _, b, bt = heapq.heappop(heap)
        p, q = len(a), len(b)
        both = max(0, p + q - k)  # so many of the last loads of each share a window
        loads, nodes = np.concatenate([a, b[::-1][both:]]), np.concatenate([at, bt[::-1][both:]])
        if both:
            loads[p - both : p] += b[::-1][:both]
            fresh = np.arange(used, used + both)
            left[fresh], right[fresh] = at[p - both :], bt[::-1][:both]
            nodes[p - both : p], used = fresh, used + both
        order = np.argsort(-loads, kind="stable")
        loads, nodes = loads[order], nodes[order]
        heapq.heappush(heap, (int((loads[-1] if len(loads) == k else 0) - loads[0]), made, loads, nodes))
        made += 1
    windows = []
    for node in heap[0][3] if heap else []:
        items, todo = [], [int(node)]
        while todo:
            x = todo.pop()
            if x >= n:
                todo += [int(right[x]), int(left[x])]
            elif x >= 0:
                items.append(x)
        windows.append(sorted(items))
    return (int(heap[0][2][0]) if heap else 0), windows


def pack_block(lengths: np.ndarray, capacity: int) -> list[list[int]]:
    """Windows of at most ``capacity``; their number starts at the least possible and rises while a load is too large."""
    k = max(1, math.ceil(int(lengths.sum()) / capacity))
    while True:
        most, windows = balance(lengths, k)
        if most <= capacity:
            return [w for w in windows if w]
        k += max(1, k // 200)


class _Packer:
    def __init__(self, capacity: int, block: int, base: int) -> None:
        self.capacity, self.block, self.next = capacity, block, base
        self.items: list[tuple] = []
        self.load = 0
        self.rows: list[tuple] = []

    def add(self, doc_id: int | None, ids: np.ndarray) -> None:
        n, size = len(ids), self.capacity
        for start in range(0, n, size):
            piece = ids[start : start + size]
            row = (doc_id, start, len(piece), zlib.crc32(piece.tobytes()), n)
            if len(piece) == size:
                self.rows.append((*row, self.next, 0))
                self.next += 1
            else:
                self.items.append(row)
                self.load += len(piece)
        windows = math.ceil(self.load / size)
        much = max(windows / self.block, len(self.items) / ITEMS)
        if much >= 1 and (self.load >= 0.9985 * windows * size or much >= 2):
            self.close()

    def close(self) -> None:
        if self.items:
            for window in pack_block(np.array([x[2] for x in self.items]), self.capacity):
                offset = 0
                for i in window:
                    self.rows.append((*self.items[i], self.next, offset))
                    offset += self.items[i][2]
                self.next += 1
        self.items, self.load = [], 0

    def out(self) -> pa.RecordBatch:
        columns = list(zip(*self.rows, strict=True)) or [[] for _ in FIELDS]
        self.rows = []
        return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], FIELDS)


def pack(docs: DataFrame, path: str, fast_path: str | None = None, pattern: str | None = None, capacity: int = 2048, closing: int = 1, block: int = 192) -> DataFrame:
    """Per piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset."""

    def packed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = Encoder.of(path, fast_path, pattern)
        packer = _Packer(capacity, block, TaskContext.get().partitionId() << 32)
        end = np.array([closing], "<u4")
        for batch in batches:
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                packer.add(doc_id, np.concatenate([encoder.ids(text.as_py()), end]))
            yield packer.out()
        packer.close()
        yield packer.out()
        give_back()

    return docs.select(F.col("doc_id").cast("long"), F.coalesce("text", F.lit("")).alias("text")).mapInArrow(packed, SCHEMA)


def sequences(pieces: DataFrame, docs: DataFrame, path: str, fast_path: str | None = None, pattern: str | None = None, closing: int = 1) -> DataFrame:
    """The windows themselves (sequence_id, ids): pieces are cut out of their documents again and put together, at most one window each.

    Document ids must be unique and not null here.
    """
    wanted = pieces.groupBy("doc_id").agg(F.collect_list(F.struct("sequence_id", "offset", "start", "length")).alias("cuts"))
    cut: Callable = _cutter(path, fast_path, pattern, closing)
    parts = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).join(wanted, "doc_id").select("text", "cuts").mapInArrow(cut, "sequence_id long, offset long, ids array<long>")
    return parts.groupBy("sequence_id").agg(F.flatten(F.transform(F.sort_array(F.collect_list(F.struct("offset", "ids"))), lambda x: x["ids"])).alias("ids"))


def _cutter(path: str, fast_path: str | None, pattern: str | None, closing: int) -> Callable:
    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = Encoder.of(path, fast_path, pattern)
        for batch in batches:
            rows = []
            for text, cuts in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                ids = [*encoder.ids(text).tolist(), closing]
                rows += [(c["sequence_id"], c["offset"], ids[c["start"] : c["start"] + c["length"]]) for c in cuts]
            columns = list(zip(*rows, strict=True)) or [[], [], []]
            yield pa.RecordBatch.from_arrays([pa.array(columns[0], pa.int64()), pa.array(columns[1], pa.int64()), pa.array(columns[2], pa.list_(pa.int64()))], ["sequence_id", "offset", "ids"])

    return cut
