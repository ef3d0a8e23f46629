"""Packing token sequences: bounded-space online best fit.

Each packing task keeps a fixed number of open bins. Free sizes that some open bin has are the set
bits of one integer, so the tightest bin that still takes a piece is the lowest set bit at or above the
piece's length. If none fits and all bins are open, the fullest (the lowest set bit of all) closes first.
Pieces come in an order hashed from their ids, which no source or length decides, and a piece is
placed for good when it comes; a task holds the open bins only.

Documents longer than a sequence are cut into full pieces and a rest; no other document is cut.
Null texts are empty documents (their end id only). Repeated and null ids are packed as separate documents.
Empty input gives no pieces. Other columns of the documents, whatever their names, are not read.
"""

from __future__ import annotations

import math
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import written
from .tokenize import encoder

_PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"


class OpenBins:
    """Best fit over at most `limit` open bins of `capacity`."""

    def __init__(self, capacity: int, limit: int):
        self.capacity, self.limit = capacity, limit
        self.free: dict[int, list[int]] = {}  # free size -> open bins that have it
        self.mask = self.open = self.made = 0

    def _take(self, size: int) -> int:
        bins = self.free[size]
        number = bins.pop()
        if not bins:
            self.mask &= ~(1 << size)
        self.open -= 1
        return number

    def place(self, length: int) -> tuple[int, int]:
        """The bin and the place in it for a piece of that length."""
        if not 0 < length <= self.capacity:
            raise ValueError(f"a piece has 1 to {self.capacity} tokens, not {length}")
        if fits := self.mask >> length:
            size = length + (fits & -fits).bit_length() - 1
            number = self._take(size)
        else:
            if self.open >= self.limit:
                self._take((self.mask & -self.mask).bit_length() - 1)
            number, size = self.made, self.capacity
            self.made += 1
        if left := size - length:
            self.free.setdefault(left, []).append(number)
            self.mask |= 1 << left
            self.open += 1
        return number, self.capacity - size


def token_pieces(docs: DataFrame, tokenizer: str, capacity: int = 2048, end_id: int = 0) -> DataFrame:
    """A row for each piece of each document, without its ids but with their checksum."""

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids_of = encoder(tokenizer)
        end = np.array([end_id], dtype=ids_of.dtype).tobytes()
        for batch in batches:
            rows: list[tuple] = []
            for name, found in zip(batch.column(0).to_pylist(), ids_of(t.as_py() for t in batch.column(1)), strict=True):
                ids = np.frombuffer(found + end, dtype=ids_of.dtype)
                for k, at in enumerate(range(0, len(ids), capacity)):
                    piece = ids[at : at + capacity]
                    rows.append((name, k, at, len(piece), zlib.crc32(piece.astype("<u4").tobytes())))
            yield pa.RecordBatch.from_arrays(
                [pa.array(c, t) for c, t in zip(
                    zip(*rows, strict=True) if rows else [()] * 5,
                    (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()),
                    strict=True,
                )],
                names=["doc_id", "piece", "start", "length", "ids_crc32"],
            )

    return docs.select(F.col("doc_id").cast("long"), F.col("text")).mapInArrow(encode, _PIECES)


def pack(pieces: DataFrame, capacity: int = 2048, open_bins: int = 1024, sequences_a_task: int = 4096) -> DataFrame:
    """Adds sequence_id and offset to rows with doc_id, piece and length.

    The number of tasks follows the number of tokens, so that each fills `sequences_a_task` sequences or so
    and its last open bins weigh little.
    """
    total = pieces.agg(F.sum("length")).first()[0] or 0
    tasks = max(1, math.ceil(total / (capacity * sequences_a_task)))
    columns = pieces.columns
    at = columns.index("length")

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bins, first = OpenBins(capacity, open_bins), TaskContext.get().partitionId() << 40
        for batch in batches:
            placed = [bins.place(x) for x in batch.column(at).to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [*batch.columns, pa.array([first + b for b, _ in placed], pa.int64()), pa.array([o for _, o in placed], pa.int64())],
                names=[*columns, "sequence_id", "offset"],
            )

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in pieces.schema)
    order = F.xxhash64("tl_row", *columns)  # the row's number spreads repeated ids and pieces
    mixed = pieces.withColumn("tl_row", F.monotonically_increasing_id()).withColumn("tl_at", order).repartition(tasks, "tl_at").sortWithinPartitions("tl_at")
    return mixed.drop("tl_row", "tl_at").mapInArrow(place, f"{schema}, sequence_id long, offset long")


def pack_documents(docs: DataFrame, tokenizer: str, capacity: int = 2048, end_id: int = 0, open_bins: int = 1024) -> DataFrame:
    """Encodes, cuts and packs documents. The pieces are stored once, so that no text is encoded twice."""
    return pack(written(token_pieces(docs, tokenizer, capacity, end_id), "pieces"), capacity, open_bins)
