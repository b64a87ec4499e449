"""Bounded-space online packing of token ids into sequences of fixed length.

Each partition streams its documents through a fixed number of open windows. A document goes whole to the open window
that it fills best; when it fits none, the fullest window is emitted and a new one opened. Documents longer than a
window are cut: full windows go out at once, the rest is placed like any other. At the end of a partition the windows
still open are its leftovers; leftovers of many partitions are merged, by the same rule, in a second step that sees
them alone.

To pad little, an emitted window is topped up by cutting what comes next wherever its gap is worth it, and the last
window of all is cut into pieces whose lengths are powers of two, which need no padding.

Results don't depend on task attempts: a partition's content and order are those of its input split. Nulls: a null text
counts as empty and is one end token. Rows with equal ids are packed each for itself. An empty table gives no rows.
Other columns of the input are ignored.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from semisort_engine.llm.common import text_rows, written
from semisort_engine.llm.tokens import encoder, groups, public_file

LENGTH, OPEN, END = 1024, 16, 0
#: A window emitted with a gap of at most so many ids isn't topped up by a cut.
SMALL_GAP = 0
#: Partitions whose leftovers one task merges.
MERGED = 64

PIECE = pa.schema([("doc_id", pa.int64()), ("start", pa.int64()), ("length", pa.int64()), ("ids", pa.binary()), ("doc_tokens", pa.int64()), ("sequence_id", pa.int64()), ("offset", pa.int64()), ("open", pa.bool_())])
PIECE_SQL = "doc_id bigint, start bigint, length bigint, ids binary, doc_tokens bigint, sequence_id bigint, offset bigint, open boolean"

#: (doc_id, start, ids, doc_tokens)
Piece = tuple[int | None, int, bytes, int]


def is_full(used: int, length: int) -> bool:
    """No padding is due: the sequence is full or as long as a power of two."""
    return used == length or used & (used - 1) == 0


class Windows:
    """Open windows of one partition. Emits ``(pieces, open)`` lists."""

    def __init__(self, length: int = LENGTH, most: int = OPEN) -> None:
        self.length, self.most = length, most
        self.open: list[tuple[int, list[Piece]]] = []

    def place(self, piece: Piece) -> Iterator[list[Piece]]:
        """Best fit of ``piece`` (at most a window long); emits the fullest window when none fits."""
        size = len(piece[2]) // 4
        fits = [i for i, (used, _) in enumerate(self.open) if used + size <= self.length]
        if fits:
            best = max(fits, key=lambda i: self.open[i][0])
            used, pieces = self.open[best]
            pieces.append(piece)
            self.open[best] = (used + size, pieces)
            if used + size == self.length:
                yield self.open.pop(best)[1]
            return
        if len(self.open) < self.most:
            self.open.append((size, [piece]))
            return
        # None fits: the fullest goes out, topped up by the head of this piece, which is cut there.
        fullest = max(range(len(self.open)), key=lambda i: self.open[i][0])
        used, pieces = self.open.pop(fullest)
        gap = self.length - used
        if gap > SMALL_GAP and not is_full(used, self.length):
            doc, start, ids, total = piece
            pieces.append((doc, start, ids[: 4 * gap], total))
            piece = (doc, start + gap, ids[4 * gap :], total)
        yield pieces
        yield from self.place(piece)

    def add(self, doc: int | None, ids: bytes, start: int = 0, total: int | None = None) -> Iterator[list[Piece]]:
        n = len(ids) // 4
        total = n if total is None else total
        whole = n - n % self.length
        for at in range(0, whole, self.length):
            yield [(doc, start + at, ids[4 * at : 4 * (at + self.length)], total)]
        if n > whole:
            yield from self.place((doc, start + whole, ids[4 * whole :], total))

    def rest(self) -> list[list[Piece]]:
        out, self.open = [p for _, p in sorted(self.open, key=lambda x: -x[0])], []
        return out


def power_pieces(pieces: list[Piece], length: int = LENGTH) -> Iterator[list[Piece]]:
    """Cuts the ids of ``pieces`` into sequences as long as powers of two, largest first."""
    left, todo = sum(len(p[2]) // 4 for p in pieces), list(reversed(pieces))
    while left:
        room = min(length, 1 << (left.bit_length() - 1))
        left -= room
        out: list[Piece] = []
        while room:
            doc, start, ids, total = todo.pop()
            n = len(ids) // 4
            out.append((doc, start, ids[: 4 * room], total))
            if n > room:
                todo.append((doc, start + room, ids[4 * room :], total))
            room -= min(n, room)
        yield out


class Rows:
    """Sequences to record batches, with ids of their own: the task's number above, a running number below."""

    def __init__(self, task: int, base: int) -> None:
        self.next, self.cols, self.bytes = base + (task << 32), [[] for _ in PIECE], 0

    def add(self, pieces: list[Piece], is_open: bool = False) -> None:
        at = 0
        for doc, start, ids, total in pieces:
            n = len(ids) // 4
            for col, v in zip(self.cols, (doc, start, n, ids, total, self.next, at, is_open)):
                col.append(v)
            at += n
            self.bytes += len(ids)
        self.next += 1

    def batch(self, least: int = 1 << 22) -> Iterator[pa.RecordBatch]:
        if self.cols[0] and self.bytes >= least:
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(self.cols, PIECE)], schema=PIECE)
            self.cols, self.bytes = [[] for _ in PIECE], 0


def _pack_task(vocabulary: str, length: int, most: int, end: int, release: bool):
    tail = np.array([end], "<u4").tobytes()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc, windows, rows = encoder(public_file(vocabulary)), Windows(length, most), Rows(TaskContext.get().partitionId(), 0)
        for b in batches:
            docs = b.column(0).to_pylist()
            for at, texts in groups(b.column(1).to_pylist()):
                for doc, ids in zip(docs[at:], enc.many(texts)):
                    for pieces in windows.add(doc, ids + tail):
                        rows.add(pieces)
                yield from rows.batch()
        for pieces in windows.rest():
            rows.add(pieces, is_open=True)
        if release:
            enc.words.clear()
        yield from rows.batch(1)

    return run


def _merge_task(length: int, most: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        windows, rows = Windows(length, most), Rows(TaskContext.get().partitionId(), 1 << 62)
        for b in batches:
            for doc, start, ids, total in zip(*(b.column(i).to_pylist() for i in (0, 1, 3, 4))):
                for pieces in windows.add(doc, ids, start, total):
                    rows.add(pieces)
            yield from rows.batch()
        for pieces in windows.rest():
            used = sum(len(p[2]) // 4 for p in pieces)
            for cut in [pieces] if is_full(used, length) else power_pieces(pieces, length):
                rows.add(cut)
        yield from rows.batch(1)

    return run


def pack(df: DataFrame, vocabulary: str = "byte_bpe_50k.json", length: int = LENGTH, windows: int = OPEN, end: int = END, release: bool = False) -> DataFrame:
    """Pieces ``doc_id, start, length, ids (binary, little-endian u32), doc_tokens, sequence_id, offset``.

    ``release``: a worker drops its kept words after each task, for jobs whose other stages need the memory.
    """
    packed = written(text_rows(df).mapInArrow(_pack_task(vocabulary, length, windows, end, release), PIECE_SQL), "packed")
    # Only leftovers move: at most ``windows`` sequences of each partition.
    task = F.shiftright("sequence_id", 32)
    left = packed.filter("open").repartition(F.floor(task / MERGED)).sortWithinPartitions("sequence_id", "offset")
    merged = left.mapInArrow(_merge_task(length, windows), PIECE_SQL)
    return packed.filter("not open").union(merged).drop("open")


def packed_pieces(df: DataFrame) -> DataFrame:
    """Rows of the query: pieces with the crc32 of their ids."""
    return pack(df).select("doc_id", "start", "length", F.crc32("ids").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset")


def crc32(ids: bytes) -> int:
    return zlib.crc32(ids) & 0xFFFFFFFF
