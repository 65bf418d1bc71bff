"""Packing of tokenised documents into training sequences by best-fit decreasing.

A document's ids, ended by the id END, are first cut into full windows; what remains of it, shorter than a
window, is packed with other remainders: longest first, each into the open window with the least room that still
holds it. A segment tree over the room left (a power of two of leaves) finds that window in log steps.

Each task packs what its split of the input holds, a block of remainders at a time, so texts are not shuffled and
memory does not depend on the input. Blocks end with windows that have room; they are taken as pieces again with
the next block, and at the split's end the emptiest windows are cut into the gaps of the others, which leaves
one window with padding a task. These last windows, which alone keep their ids, are packed again, those of MERGED
tasks together, so that small splits cost no padding either. Sequence ids are the task's number and a counter.

Defined results: a null or empty text is the single id END; repeated rows are packed each; no documents give no
rows. Other columns are not read.
"""

from __future__ import annotations

import zlib
from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, lean
from .tokens import Encoder

#: Ids in a sequence, and the id that ends each document.
WINDOW, END = 2048, 1
#: Remainders that are packed together.
BLOCK = 16_384
#: Tasks whose last windows are packed together: some megabytes of ids.
MERGED = 1024
#: Bits of a sequence id below the task's number; the highest of them marks what was packed again.
COUNTER = 40

SCHEMA = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"
OPEN = f"{SCHEMA}, ids binary"


class Rooms:
    """Open windows by the room left in them: leaf r of the tree counts the windows with room r."""

    def __init__(self, window: int = WINDOW) -> None:
        self.leaves = 1 << (window).bit_length()
        self.tree = [0] * (2 * self.leaves)
        self.held: dict[int, list[int]] = defaultdict(list)

    def add(self, room: int, which: int) -> None:
        self.held[room].append(which)
        self._count(room, 1)

    def _count(self, room: int, by: int) -> None:
        i, tree = room + self.leaves, self.tree
        while i:
            tree[i] += by
            i >>= 1

    def tightest(self, need: int) -> tuple[int, int] | None:
        """(room, window) of the least room that is at least need; the window is taken out."""
        tree, i = self.tree, need + self.leaves
        while not tree[i]:
            while i & 1:  # a right child: nothing further right below this parent
                i >>= 1
            if not i:
                return None
            i += 1
            if i & (i - 1) == 0:  # wrapped to the next level: all leaves from need on are empty
                return None
        while i < self.leaves:
            i = 2 * i if tree[2 * i] else 2 * i + 1
        room = i - self.leaves
        which = self.held[room].pop()
        self._count(room, -1)
        return room, which


def best_fit(lengths: list[int], window: int = WINDOW) -> list[list[int]]:
    """Indexes of lengths in each window. Longest first; equal lengths in their order."""
    rooms, windows = Rooms(window), []
    for i in sorted(range(len(lengths)), key=lambda i: -lengths[i]):
        found = rooms.tightest(lengths[i])
        if found is None:
            windows.append([])
            found = window, len(windows) - 1
        room, which = found
        windows[which].append(i)
        if room > lengths[i]:
            rooms.add(room - lengths[i], which)
    return windows


class Piece:
    __slots__ = ("doc", "start", "ids", "total")

    def __init__(self, doc, start: int, ids: np.ndarray, total: int) -> None:
        self.doc, self.start, self.ids, self.total = doc, start, ids, total

    def split(self, at: int) -> tuple[Piece, Piece]:
        return Piece(self.doc, self.start, self.ids[:at], self.total), Piece(self.doc, self.start + at, self.ids[at:], self.total)


def fill_gaps(windows: list[list[Piece]], window: int) -> list[list[Piece]]:
    """Cuts the emptiest windows into the gaps of the fuller ones."""
    filled = sorted(((sum(len(p.ids) for p in w), w) for w in windows), key=lambda x: -x[0])
    out, i, j = [], 0, len(filled) - 1
    used = [u for u, _ in filled]
    while i <= j:
        own = filled[i][1]
        while used[i] < window and j > i:
            piece = filled[j][1].pop()
            used[j] -= len(piece.ids)
            if len(piece.ids) > window - used[i]:
                piece, rest = piece.split(window - used[i])
                filled[j][1].append(rest)
                used[j] += len(rest.ids)
            own.append(piece)
            used[i] += len(piece.ids)
            if not filled[j][1]:
                j -= 1
        if own:
            out.append(own)
        i += 1
    return out


def pack_stream(texts: Iterator[tuple[object, str]], window: int = WINDOW, block: int = BLOCK, end: int = END) -> Iterator[list[Piece]]:
    """Sequences, as lists of pieces, of (doc_id, text) in their order."""
    encoder, held = Encoder.own(), []
    for doc, text in texts:
        ids = encoder.whole(text)
        ids.append(end)
        array = np.asarray(ids, dtype="<u4")
        full = len(array) // window * window
        for at in range(0, full, window):
            yield [Piece(doc, at, array[at : at + window], len(array))]
        if full < len(array):
            held.append(Piece(doc, full, array[full:].copy() if full else array, len(array)))
        if len(held) >= block:
            again = []
            for w in best_fit([len(p.ids) for p in held], window):
                pieces = [held[i] for i in w]
                if sum(len(p.ids) for p in pieces) == window:
                    yield pieces
                else:
                    again.append(pieces)
            held = []
            if sum(map(len, again)) >= block // 2:  # too many windows with room are no help to the next block
                yield from fill_gaps(again, window)
            else:
                held = [p for w in again for p in w]
    yield from fill_gaps([[held[i] for i in w] for w in best_fit([len(p.ids) for p in held], window)], window)


def rows_of(pieces: list[Piece], sequence: int) -> Iterator[tuple]:
    offset = 0
    for p in pieces:
        yield p.doc, p.start, len(p.ids), zlib.crc32(p.ids.tobytes()), p.total, sequence, offset
        offset += len(p.ids)


def pack_batches(window: int, block: int, end: int):
    """Pieces of a task's split; those of windows with room keep their ids."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def texts():
            for batch in batches:
                for doc, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                    yield doc, text.as_py() or ""

        base, rows = TaskContext.get().partitionId() << COUNTER, []
        for n, pieces in enumerate(pack_stream(texts(), window, block, end)):
            full = sum(len(p.ids) for p in pieces) == window
            rows += [(*row, None if full else p.ids.tobytes()) for row, p in zip(rows_of(pieces, base + n), pieces, strict=True)]
            if len(rows) >= 8192:
                yield as_batch(rows, OPEN)
                rows = []
        if rows:
            yield as_batch(rows, OPEN)

    return run


def pack_open(window: int):
    """Packs the pieces of some tasks' windows with room again."""
    def run(table: pa.Table) -> pa.Table:
        rows = table.sort_by([("sequence_id", "ascending"), ("offset", "ascending")]).to_pylist()
        held = [Piece(r["doc_id"], r["start"], np.frombuffer(r["ids"], "<u4"), r["doc_tokens"]) for r in rows]
        first = rows[0]["sequence_id"] >> COUNTER << COUNTER | 1 << COUNTER - 1
        windows = fill_gaps([[held[i] for i in w] for w in best_fit([len(p.ids) for p in held], window)], window)
        return pa.Table.from_batches([as_batch([row for k, pieces in enumerate(windows) for row in rows_of(pieces, first + k)], SCHEMA)])

    return run


def as_batch(rows: list[tuple], schema: str) -> pa.RecordBatch:
    fields = [x.split() for x in schema.split(", ")]
    kinds = [pa.binary() if kind == "binary" else pa.int64() for _, kind in fields]
    return pa.RecordBatch.from_arrays([pa.array(c, kind) for c, kind in zip(zip(*rows, strict=True), kinds, strict=True)], names=[name for name, _ in fields])


def pack(docs: DataFrame, window: int = WINDOW, block: int = BLOCK, end: int = END) -> DataFrame:
    """One row a piece, as SCHEMA."""
    packed = cut(docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(lean(pack_batches(window, block, end)), OPEN))
    tasks = F.floor(F.shiftright("sequence_id", COUNTER) / MERGED)
    again = packed.where("ids is not null").groupBy(tasks).applyInArrow(pack_open(window), SCHEMA)
    return packed.where("ids is null").drop("ids").unionByName(again)
