"""Best-fit-decreasing packing of token sequences, with a segment tree over the remaining capacities."""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .byte_codec import codec, vocabulary
from .common import Scratch, fit_columns, table

#: Pieces that are packed together: enough that the one or few unfilled bins of a group weigh nothing.
GROUP_ROWS = 100_000


class CapacityTree:
    """Which remaining capacities have an open bin: a complete binary tree of flags over 0..size."""

    def __init__(self, size: int):
        self.leaves = 1
        while self.leaves <= size:
            self.leaves *= 2
        self.any = bytearray(2 * self.leaves)
        self.bins: list[list[int]] = [[] for _ in range(size + 1)]

    def add(self, capacity: int, bin_id: int) -> None:
        self.bins[capacity].append(bin_id)
        at = self.leaves + capacity
        while at and not self.any[at]:
            self.any[at] = 1
            at //= 2

    def take_tightest(self, need: int) -> tuple[int, int] | None:
        """The open bin with the least capacity that is at least `need`; it leaves the tree."""
        flags, at = self.any, self.leaves + need
        while not flags[at]:  # climb to the first subtree on the right that has a bin, then go down its left side
            while at & 1:
                at //= 2
            if at == 0:
                return None
            at += 1
        while at < self.leaves:
            at = 2 * at if flags[2 * at] else 2 * at + 1
        capacity = at - self.leaves
        bin_id = self.bins[capacity].pop()
        if not self.bins[capacity]:
            flags[at] = 0
            while at > 1 and not flags[at ^ 1]:
                at //= 2
                flags[at] = 0
        return capacity, bin_id


def best_fit_decreasing(lengths: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Bin and offset of each length (1..size), given in descending order."""
    tree = CapacityTree(size)
    where, offset = np.empty(len(lengths), np.int64), np.empty(len(lengths), np.int64)
    opened = 0
    for i, need in enumerate(lengths.tolist()):
        found = tree.take_tightest(need) if need < size else None
        if found is None:
            capacity, bin_id = size, opened
            opened += 1
        else:
            capacity, bin_id = found
        where[i], offset[i] = bin_id, size - capacity
        if capacity > need:
            tree.add(capacity - need, bin_id)
    return where, offset


def cut_batches(content: str, size: int, end_id: int):
    def run(batches):
        encoder = codec(content)
        for batch in batches:
            cols: list[list] = [[], [], [], [], []]
            for doc_id, text in zip(batch.column("doc_id").to_pylist(), batch.column("text")):
                ids = np.append(encoder.encode(text.as_py()), np.uint32(end_id)).astype("<u4")
                first = len(ids) % size or size
                for k, stop in enumerate(range(first, len(ids) + 1, size)):
                    start = max(0, stop - size) if k else 0
                    for col, value in zip(cols, (doc_id, k, start, stop - start, zlib.crc32(ids[start:stop].tobytes()))):
                        col.append(value)
            kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64())
            yield pa.RecordBatch.from_arrays(
                [pa.array(c, t) for c, t in zip(cols, kinds)], names=["doc_id", "piece", "start", "length", "ids_crc32"]
            )

    return run


def pack_batches(size: int):
    def run(batches):
        group = [b for b in batches if b.num_rows]
        if not group:
            return
        rows = pa.Table.from_batches(group).sort_by([("length", "descending"), ("doc_id", "ascending"), ("piece", "ascending"), ("ids_crc32", "ascending")])
        where, offset = best_fit_decreasing(rows.column("length").to_numpy(), size)
        base = TaskContext.get().partitionId() << 32
        out = rows.append_column("sequence_id", pa.array(where + base)).append_column("offset", pa.array(offset))
        yield from out.to_batches(max_chunksize=10_000)

    return run


def pack_documents(docs: DataFrame, size: int = 2048, end_id: int = 0, tokenizer: str | None = None) -> DataFrame:
    """Place every document's ids (with `end_id` behind them) in sequences of at most `size` ids.

    A row per piece: doc_id, piece, start, length, ids_crc32, sequence_id, offset.  Only documents longer than
    `size` are cut; their first piece takes the remainder.  Null texts count as empty, so they are one id long.
    Repeated rows, and rows with a null doc_id, are packed like any others; an empty table gives an empty result.
    Pieces are dealt round-robin to groups of about GROUP_ROWS, and each group is packed by one task, so the memory
    of a task is bounded and no key decides where a row goes.
    """
    scratch = Scratch(docs.sparkSession, "packing")
    docs = fit_columns(docs, {"doc_id": "long", "text": "string"})
    schema = "doc_id long, piece int, start long, length long, ids_crc32 long"
    pieces = scratch.save(docs.mapInArrow(cut_batches(vocabulary(tokenizer), size, end_id), schema), "pieces")
    groups = max(1, -(-pieces.count() // GROUP_ROWS))
    return pieces.repartition(groups).mapInArrow(pack_batches(size), schema + ", sequence_id long, offset long")


def op4_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack_documents(table(spark, sf_dir, "documents"))


QUERIES = {"op4_packing": op4_packing}
