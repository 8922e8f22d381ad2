"""Packing into sequences by Karmarkar-Karp multiway differencing.

Every task packs the documents of its own partition, so no text moves. Documents longer than a window fill
windows of their own and leave a rest; rests are gathered into groups whose total is a whole number of windows (the
last rest of a group is cut there). Differencing merges partial partitions of a group so that their imbalances
oppose, which gives near-equal windows, and the window count rises until none exceeds its capacity. Since pieces may
be cut freely, the lightest of the additional windows are then cut up to fill the room of the others.
What is left at the end of a task is laid out in sequences whose lengths are powers of two, so nothing is padded.

Sequence ids are (partition << 40) + number, so they are unique, and the same when a task is run again on the
same partition.

Cases: a null or empty text is its end token alone; repeated rows are packed each; an empty table gives no pieces.
"""

from __future__ import annotations

import heapq
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .wordtable import default_vocabulary, table_for
from .words import slices

WINDOW = 4096
END_ID = 2
GROUP_WINDOWS = 24  # windows per differencing group

Piece = tuple[int, int, int]  # document's number in the task, start, length


def differencing(sizes: list[int], k: int) -> list[list[int]]:
    """Indices of ``sizes`` in ``k`` near-equal parts.

    A heap holds partial partitions as k loads in falling order with their members, keyed by spread. The two with
    the largest spreads are merged, the heaviest part of one onto the lightest of the other.
    """
    if not sizes:
        return [[] for _ in range(k)]
    heap = [(-s, i, [(s, (i,))] + [(0, ())] * (k - 1)) for i, s in enumerate(sizes)]
    heapq.heapify(heap)
    number = len(sizes)
    while len(heap) > 1:
        _, _, a = heapq.heappop(heap)
        _, _, b = heapq.heappop(heap)
        merged = sorted(((x[0] + y[0], (x[1], y[1])) for x, y in zip(a, reversed(b), strict=True)), key=lambda p: -p[0])
        heapq.heappush(heap, (merged[-1][0] - merged[0][0], number, merged))
        number += 1

    def members(tree) -> list[int]:
        out, todo = [], [tree]
        while todo:
            for x in todo.pop():
                todo.append(x) if isinstance(x, tuple) else out.append(x)
        return out

    return [members(tree) for _, tree in heap[0][2]]


def pack_whole(sizes: list[int], capacity: int) -> list[list[int]]:
    """Parts of sizes (none over ``capacity``) without cutting: the window count rises whenever one is exceeded."""
    k = max(1, -(-sum(sizes) // capacity))
    while True:
        parts = differencing(sizes, k)
        if all(sum(sizes[i] for i in p) <= capacity for p in parts):
            return [p for p in parts if p]
        k += 1


def pack_cut(pieces: list[Piece], capacity: int) -> list[list[Piece]]:
    """Full windows from pieces whose total is a whole number of windows.

    Whole pieces are packed first, in as many windows as that takes. The heaviest windows, as many as the total fills,
    stay; the pieces of the others are what is left, and are cut to fill their room.
    """
    parts = [[pieces[i] for i in p] for p in pack_whole([p[2] for p in pieces], capacity)]
    parts.sort(key=lambda part: -sum(p[2] for p in part))
    full = sum(p[2] for p in pieces) // capacity
    spare = [p for part in parts[full:] for p in part]
    parts = parts[:full] + [[] for _ in range(full - len(parts))]
    for part in parts:
        room = capacity - sum(p[2] for p in part)
        while room > 0:
            doc, start, length = spare.pop()
            part.append((doc, start, min(length, room)))
            if length > room:
                spare.append((doc, start + room, length - room))
            room -= min(length, room)
    return parts


class Packer:
    """Takes documents' lengths in turn and gives finished sequences as lists of pieces."""

    def __init__(self, window: int = WINDOW, group_windows: int = GROUP_WINDOWS):
        self.window, self.goal = window, window * group_windows
        self.open: list[Piece] = []
        self.total = 0

    def add(self, doc: int, length: int) -> Iterator[list[Piece]]:
        start = 0
        while length - start >= self.window:
            yield [(doc, start, self.window)]
            start += self.window
        if length > start:
            self.open.append((doc, start, length - start))
            self.total += length - start
        if self.total >= self.goal:
            yield from self._close(self.goal)

    def _close(self, goal: int) -> Iterator[list[Piece]]:
        over = self.total - goal
        rest: list[Piece] = []
        if over:
            doc, start, length = self.open.pop()
            self.open.append((doc, start, length - over))
            rest = [(doc, start + length - over, over)]
        yield from pack_cut(self.open, self.window)
        self.open, self.total = rest, over

    def finish(self) -> Iterator[list[Piece]]:
        if whole := self.total // self.window * self.window:
            rest, left = [], self.total - whole
            while left:
                doc, start, length = self.open.pop()
                take = min(left, length)
                rest.append((doc, start + length - take, take))
                if length > take:
                    self.open.append((doc, start, length - take))
                left -= take
            yield from pack_cut(self.open, self.window)
            self.open, self.total = rest[::-1], sum(p[2] for p in rest)
        while self.total:  # what remains, in falling powers of two
            size, part = 1 << (self.total.bit_length() - 1), []
            self.total -= size
            while size:
                doc, start, length = self.open.pop(0)
                take = min(size, length)
                part.append((doc, start, take))
                if length > take:
                    self.open.insert(0, (doc, start + take, length - take))
                size -= take
            yield part
        self.open = []


COLUMNS = ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"]


def pack(docs: DataFrame, vocabulary: str | None = None, window: int = WINDOW, end_id: int = END_ID) -> DataFrame:
    """One row per piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset."""
    where = vocabulary or default_vocabulary()
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table, packer = table_for(where), Packer(window)
        sequence, number = TaskContext.get().partitionId() << 40, 0
        held: dict[int, list] = {}  # documents with tokens not yet placed: doc_id, ids, tokens left
        id_type = None
        out: list[list] = [[] for _ in COLUMNS]

        def place(part: list[Piece]) -> None:
            nonlocal sequence
            offset = 0
            for doc, start, length in part:
                one = held[doc]
                crc = zlib.crc32(one[1][start : start + length].astype("<u4").tobytes())
                for col, x in zip(out, (one[0], start, length, crc, len(one[1]), sequence, offset), strict=True):
                    col.append(x)
                offset += length
                one[2] -= length
                if not one[2]:
                    del held[doc]
            sequence += 1

        def flush() -> pa.RecordBatch:
            batch = pa.RecordBatch.from_arrays([pa.array(out[0], id_type), *[pa.array(c, pa.int64()) for c in out[1:]]], COLUMNS)
            for c in out:
                c.clear()
            return batch

        end = np.array([end_id], dtype=np.uint32)
        for part in slices(batches, keep=where):
            id_type = part.schema.field("doc_id").type
            all_ids, starts = table.encode_column(part.column("raw"))
            for doc_id, first, last in zip(part.column("doc_id").to_pylist(), starts[:-1].tolist(), starts[1:].tolist(), strict=True):
                ids = np.concatenate([all_ids[first:last], end])
                held[number] = [doc_id, ids, len(ids)]
                for done in packer.add(number, len(ids)):
                    place(done)
                number += 1
            if len(out[0]) > 4096:
                yield flush()
        for done in packer.finish():
            place(done)
        if out[0]:
            yield flush()

    schema = f"doc_id {kind}, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"
    return docs.select("doc_id", F.col("text").cast("binary").alias("raw")).mapInArrow(run, schema)
