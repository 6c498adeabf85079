"""Packing documents into sequences of a fixed length, online and in bounded space.

Each partition keeps a fixed number of open windows. A document's ids are cut off in whole windows
first; what is left goes to the open window with the least room that still holds it. If none does
and no further window may be opened, the fullest window is topped up with the front of the piece and
emitted full, and the rest of the piece is placed anew. At the end of a partition its windows are
merged, which leaves less than one window; these leftovers of all partitions are merged in a second
step in the same way, in tasks that each take many of them, and the last ids of such a task become
sequences of power-of-two lengths, which need no padding.

A task holds the open windows and the ids of one block of documents; of the first step the driver
knows the leftovers' number only. The pieces of the first step are written to the shared folder,
so that both steps see one and the same placement even if tasks are run again.

Defined cases: a null or empty text is a document of the one closing id. Null or repeated ``doc_id``s
are kept as they are: every row is packed. An empty table gives no pieces. Extra columns are not
looked at.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subspace.llm.arrow_rows import RowBuffer
from subspace.llm.bpe_rounds import default_path, encode_batches, read_vocabulary
from subspace.runtime import ship, stage

LENGTH, OPEN_WINDOWS = 1024, 16
#: Leftovers that one task of the second step takes.
MERGED = 4096
CLOSING = np.zeros(1, "<u4").tobytes()

SCHEMA = pa.schema(
    [("doc_id", pa.int64()), ("start", pa.int64()), ("length", pa.int64()), ("ids_crc32", pa.int64()), ("doc_tokens", pa.int64()), ("sequence_id", pa.int64()), ("offset", pa.int64()), ("ids", pa.binary())]
)
DDL = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long, ids binary"


@dataclass
class Piece:
    doc_id: int | None
    start: int
    ids: bytes  # little-endian 32-bit
    doc_tokens: int

    def __len__(self) -> int:
        return len(self.ids) // 4

    def cut(self, at: int) -> tuple[Piece, Piece]:
        return Piece(self.doc_id, self.start, self.ids[: 4 * at], self.doc_tokens), Piece(self.doc_id, self.start + at, self.ids[4 * at :], self.doc_tokens)


@dataclass
class Window:
    pieces: list[Piece] = field(default_factory=list)
    used: int = 0

    def add(self, piece: Piece) -> None:
        self.pieces.append(piece)
        self.used += len(piece)


class Packer:
    """Full windows come out through ``emit``, a function that takes a window."""

    def __init__(self, emit, length: int = LENGTH, windows: int = OPEN_WINDOWS):
        self.emit, self.length, self.most = emit, length, windows
        self.open: list[Window] = []

    def place(self, piece: Piece) -> None:
        while len(piece) >= self.length:
            head, piece = piece.cut(self.length)
            self.emit(Window([head], self.length))
        while len(piece):
            size = len(piece)
            fitting = [w for w in self.open if self.length - w.used >= size]
            if fitting:
                chosen, rest = max(fitting, key=lambda w: w.used), None
                chosen.add(piece)
            elif len(self.open) < self.most:
                self.open.append(Window([piece], size))
                return
            else:
                chosen = max(self.open, key=lambda w: w.used)
                head, rest = piece.cut(self.length - chosen.used)
                chosen.add(head)
            if chosen.used == self.length:
                self.open.remove(chosen)
                self.emit(chosen)
            if rest is None:
                return
            piece = rest

    def merge(self) -> Window:
        """Fill windows up with each other's pieces; returns what doesn't fill one."""
        rest, self.open = sorted(self.open, key=lambda w: -w.used), []
        last = Window()
        for piece in (p for w in rest for p in w.pieces):
            while len(piece) >= self.length - last.used:
                head, piece = piece.cut(self.length - last.used)
                last.add(head)
                self.emit(last)
                last = Window()
            if len(piece):
                last.add(piece)
        return last


def power_of_two_windows(last: Window) -> Iterator[Window]:
    """The leftover cut into windows whose lengths are powers of two, the largest first."""
    left, pieces = last.used, list(last.pieces)
    while left:
        size = 1 << (left.bit_length() - 1)
        window = Window()
        while window.used < size:
            piece = pieces.pop(0)
            if len(piece) > size - window.used:
                piece, rest = piece.cut(size - window.used)
                pieces.insert(0, rest)
            window.add(piece)
        yield window
        left -= size


class _Rows:
    """Emitted windows as rows. Sequence ids are unique over the tasks of a step, and the two steps
    have ranges of their own."""

    def __init__(self, step: int):
        self.next = (step << 62) | (TaskContext.get().partitionId() << 36)
        self.out = RowBuffer(SCHEMA)

    def emit(self, window: Window, closed: bool = True) -> None:
        offset = 0
        for p in window.pieces:
            row = (p.doc_id, p.start, len(p), zlib.crc32(p.ids), p.doc_tokens, self.next if closed else None, offset, None if closed else p.ids)
            self.out.add(row, 96 + (0 if closed else len(p.ids)))
            offset += len(p)
        self.next += 1


def pack_documents(docs: DataFrame, path: str, *, length: int = LENGTH, windows: int = OPEN_WINDOWS) -> DataFrame:
    """Pieces of all rows of ``doc_id, text``: where each lies in its document and in its sequence."""
    ship(docs.sparkSession)
    raw = read_vocabulary(path)

    def first(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = _Rows(0)
        packer = Packer(rows.emit, length, windows)
        for keys, encoded, _ in encode_batches(batches, raw):
            for key, ids in zip(keys, encoded, strict=True):
                packer.place(Piece(key, 0, ids + CLOSING, len(ids) // 4 + 1))
                if rows.out.full:
                    yield rows.out.take()
        rows.emit(packer.merge(), closed=False)
        if rows.out.bytes:
            yield rows.out.take()

    def second(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = _Rows(1)
        packer = Packer(rows.emit, length, windows)
        for batch in batches:
            for row in batch.to_pylist():
                packer.place(Piece(row["doc_id"], row["start"], row["ids"], row["doc_tokens"]))
                if rows.out.full:
                    yield rows.out.take()
        for window in power_of_two_windows(packer.merge()):
            rows.emit(window)
        if rows.out.bytes:
            yield rows.out.take()

    placed = stage(docs.select("doc_id", "text").mapInArrow(first, DDL), "packed-pieces")
    leftover = placed.where("sequence_id is null")
    tasks = max(1, -(-leftover.where("offset = 0").count() // MERGED))
    merged = leftover.repartition(tasks, "doc_id", "start").mapInArrow(second, DDL)
    return placed.where("sequence_id is not null").unionByName(merged).drop("ids")


def padding(pieces: DataFrame, length: int = LENGTH) -> DataFrame:
    """One row: sequences, tokens, and the ids of padding up to ``length`` (none at a power of two)."""
    used = pieces.groupBy("sequence_id").agg(F.sum("length").alias("used"))
    pads = F.when((F.col("used").bitwiseAND(F.col("used") - 1)) == 0, 0).otherwise(F.lit(length) - F.col("used"))
    return used.agg(F.count("*").alias("sequences"), F.sum("used").alias("tokens"), F.sum(pads).alias("padding"))


def op10_online_packing(spark, sf_dir: str) -> DataFrame:
    """All of ``documents`` packed into sequences of 1024 ids."""
    return pack_documents(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"), default_path())
