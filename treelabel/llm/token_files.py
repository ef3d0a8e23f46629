"""Token ids as flat binary files with 64-bit document offsets, memory-mapped when read.

A folder holds, for each part k of a range partition of the documents by id:

* ``part-k.ids``  the ids of its documents one after another, unsigned 16 bit where the vocabulary
  allows and else 32 bit, little-endian, each document followed by the end id;
* ``part-k.idx``  n + 1 unsigned 64-bit offsets into it, counted in ids;
* ``part-k.doc``  n signed 64-bit document ids;

and ``index.json`` with the parts in order. A part's base, the number of ids before it, is a prefix sum
over the parts' totals, so that only one number per part ever reaches the driver. Executors write
under names of their own attempt; a part counts only once the index names it, so a task that is
run again after a lost executor leaves at most an unnamed file behind.

Null texts are empty documents (end id only). A null document id sorts first and is stored as the
smallest signed number. Repeated document ids stay separate documents, ordered by their text's hash.
Empty input gives an index without parts.
"""

from __future__ import annotations

import json
import mmap
import os
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import filesystem
from .tokenize import encoder

NULL_ID = -(1 << 63)
_PARTS = "part long, stem string, docs long, ids long"
_ROWS = "doc_id long, start long, n_tokens long, ids_crc32 long, ids binary"


def write_token_files(docs: DataFrame, out: str, tokenizer: str, end_id: int = 0, id_col: str = "doc_id", text_col: str = "text") -> dict:
    """Encodes documents in ascending order of id into `out`; returns the index that it also stores there."""

    def part(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        number, encode = TaskContext.get().partitionId(), encoder(tokenizer)
        end = np.array([end_id], dtype=encode.dtype).tobytes()
        stem = f"part-{number:06d}-{uuid.uuid4().hex[:12]}"
        store, folder = filesystem(out)
        names, lengths, stream = [], [], None
        for batch in batches:
            if stream is None and batch.num_rows:
                store.create_dir(folder, recursive=True)
                stream = store.open_output_stream(f"{folder}/{stem}.ids")
            names += [NULL_ID if x is None else x for x in batch.column(0).to_pylist()]
            for ids in encode(t.as_py() for t in batch.column(1)):
                lengths.append(len(ids) // encode.dtype.itemsize + 1)
                stream.write(ids + end)
        if stream is None:
            return
        stream.close()
        offsets = np.concatenate([[0], np.cumsum(lengths, dtype="<u8")]).astype("<u8")
        for suffix, array in (("idx", offsets), ("doc", np.array(names, dtype="<i8"))):
            with store.open_output_stream(f"{folder}/{stem}.{suffix}") as f:
                f.write(array.tobytes())
        yield pa.RecordBatch.from_pydict({"part": [number], "stem": [stem], "docs": [len(names)], "ids": [int(offsets[-1])]})

    tie = F.xxhash64(F.coalesce(F.col(text_col), F.lit("")))
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"), tie.alias("tie"))
    rows = rows.repartitionByRange("doc_id", "tie").sortWithinPartitions("doc_id", "tie", "text").select("doc_id", "text")
    parts, base = [], 0
    for row in sorted(rows.mapInArrow(part, _PARTS).collect()):  # a row for each part
        parts.append({"stem": row.stem, "docs": row.docs, "ids": row.ids, "base": base})
        base += row.ids
    index = {"dtype": encoder(tokenizer).dtype.str, "end_id": end_id, "ids": base, "parts": parts}
    store, folder = filesystem(out)
    store.create_dir(folder, recursive=True)
    with store.open_output_stream(f"{folder}/index.json") as f:
        f.write(json.dumps(index).encode())
    return index


class _Array:
    """A file of numbers: mapped into memory if it is local, else read in the stretches that are asked for."""

    def __init__(self, store, path: str, dtype: str):
        self.dtype, self.mapped, self.file = np.dtype(dtype), None, None
        if os.path.exists(path):
            with open(path, "rb") as f:
                self.mapped = np.frombuffer(mmap.mmap(f.fileno(), 0, access=mmap.ACCESS_READ), dtype=dtype)
        else:
            self.file = store.open_input_file(path)

    def __len__(self) -> int:
        return len(self.mapped) if self.file is None else self.file.size() // self.dtype.itemsize

    def __getitem__(self, cut: slice) -> np.ndarray:
        if self.file is None:
            return self.mapped[cut]
        a, b, _ = cut.indices(len(self))
        return np.frombuffer(self.file.read_at(max(0, b - a) * self.dtype.itemsize, a * self.dtype.itemsize), dtype=self.dtype)


def read_token_files(spark: SparkSession, out: str, with_ids: bool = False, batch: int = 4096) -> DataFrame:
    """Documents read back from the files: id, number of ids before it, its ids' number and checksum, and the ids as little-endian unsigned 32-bit integers if asked for."""
    store, folder = filesystem(out)
    with store.open_input_file(f"{folder}/index.json") as f:
        index = json.loads(f.read())
    dtype, n = index["dtype"], len(index["parts"])

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, folder = filesystem(out)
        for given in batches:
            for stem, base in zip(*(given.column(i).to_pylist() for i in (0, 1)), strict=True):
                ids, offsets, names = (_Array(store, f"{folder}/{stem}.{s}", t) for s, t in (("ids", dtype), ("idx", "<u8"), ("doc", "<i8")))
                for at in range(0, len(names), batch):
                    cut = offsets[at : at + batch + 1].astype(np.int64)
                    held = ids[int(cut[0]) : int(cut[-1])]
                    data = [held[a:b].astype("<u4").tobytes() for a, b in zip(cut[:-1] - cut[0], cut[1:] - cut[0], strict=True)]
                    yield pa.RecordBatch.from_arrays([
                        pa.array(
                            [None if x == NULL_ID else x for x in names[at : at + batch].tolist()],
                            pa.int64(),
                        ), pa.array(base + cut[:-1], pa.int64()), pa.array(np.diff(cut), pa.int64()),
                        pa.array([zlib.crc32(x) for x in data], pa.int64()), pa.array(data if with_ids else [None] * len(data), pa.binary()),
                    ], names=["doc_id", "start", "n_tokens", "ids_crc32", "ids"])

    parts = spark.createDataFrame([(p["stem"], p["base"]) for p in index["parts"]], "stem string, base long")
    rows = parts.repartition(max(1, n)).mapInArrow(read, _ROWS)
    return rows if with_ids else rows.drop("ids")
