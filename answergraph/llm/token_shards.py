"""Training-order token shards: a keyed permutation gives every sequence a global slot; slots fill fixed-stride files.

Documents are encoded and laid end to end (an end id behind each) within each input partition, and cut into
sequences of a fixed number of ids.  Sequences are numbered densely: partitions one after another, each in its own
order.  A Feistel network over the smallest even-bit domain that holds all numbers, walked until it lands inside,
permutes the numbers to slots.  Shard s holds slots [s * per_shard, (s + 1) * per_shard); record r of a shard
starts at byte r * stride, so a reader resumes anywhere by seeking.

A record is a 32-byte header (number in its partition, first document that has ids here, number of such documents,
ids used, CRC-32, flag for a null first document: little-endian 8, 8, 4, 4, 4, 4 bytes), the ids (16 bits each if the vocabulary allows, else 32), zero
padding after the last id, and one line feed.  Spark's own text writer commits the files, so lost tasks are redone.
"""

from __future__ import annotations

import hashlib
import struct
import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .byte_codec import ByteCodec, codec, vocabulary
from .common import Scratch, fit_columns, parts, table

HEADER = "<qqIIII"
HEADER_BYTES = struct.calcsize(HEADER)


class KeyedPermutation:
    """A bijection of 0..n-1 chosen by a key: balanced Feistel rounds, cycle-walking back into the range."""

    ROUNDS = 6

    def __init__(self, n: int, key: str):
        self.n = n
        self.half = max(1, (max(n - 1, 1).bit_length() + 1) // 2)
        self.mask = np.uint64((1 << self.half) - 1)
        digest = hashlib.blake2b(key.encode(), digest_size=8 * self.ROUNDS).digest()
        self.keys = [np.uint64(k | 1) for k in struct.unpack(f"<{self.ROUNDS}Q", digest)]

    def _round(self, x: np.ndarray, key: np.uint64) -> np.ndarray:
        x = (x + key) * np.uint64(0x9E3779B97F4A7C15)
        x = (x ^ (x >> np.uint64(29))) * (key | np.uint64(1))
        return (x ^ (x >> np.uint64(32))) & self.mask

    def _once(self, x: np.ndarray, back: bool) -> np.ndarray:
        left, right = x >> np.uint64(self.half), x & self.mask
        if back:
            for key in reversed(self.keys):
                left, right = right ^ self._round(left, key), left
        else:
            for key in self.keys:
                left, right = right, left ^ self._round(right, key)
        return (left << np.uint64(self.half)) | right

    def apply(self, numbers: np.ndarray, back: bool = False) -> np.ndarray:
        x = self._once(np.asarray(numbers).astype(np.uint64), back)
        while (out := x >= np.uint64(self.n)).any():
            x[out] = self._once(x[out], back)
        return x.astype(np.int64)


def sequence_batches(content: str, size: int, end_id: int):
    def run(batches):
        encoder = codec(content)
        kind = np.dtype("<u2" if encoder.size <= 65536 else "<u4")
        part, number = TaskContext.get().partitionId(), 0
        held: list[np.ndarray] = []
        held_n, held_docs = 0, []

        def record() -> bytes:
            nonlocal held, held_n, held_docs
            ids = np.concatenate(held)
            own, rest = ids[:size], ids[size:]
            body = own.astype(kind).tobytes()
            begun = [d for d in held_docs if d[1] < size]
            first = begun[0][0]
            head = struct.pack(HEADER, number, 0 if first is None else first, len(begun), len(own), zlib.crc32(body), first is None)
            held, held_n = [rest] if len(rest) else [], len(rest)
            held_docs = [(d, max(0, at - size), end - size) for d, at, end in held_docs if end > size]
            return head + body.ljust(size * kind.itemsize, b"\0")

        out: list[tuple[int, bytes]] = []

        def batch_of() -> pa.RecordBatch:
            cols = [pa.array([part] * len(out), pa.int32()), pa.array([n for n, _ in out], pa.int64()), pa.array([r for _, r in out], pa.binary())]
            return pa.RecordBatch.from_arrays(cols, names=["part", "number", "record"])

        for batch in batches:
            for doc_id, text in zip(batch.column("doc_id").to_pylist(), batch.column("text")):
                ids = np.append(encoder.encode(text.as_py()), np.uint32(end_id))
                for at in range(0, len(ids), size):  # a long document goes in by sequences, never as one run
                    step = ids[at:at + size]
                    held_docs.append((doc_id, held_n, held_n + len(step)))
                    held.append(step)
                    held_n += len(step)
                    if held_n >= size:
                        out.append((number, record()))
                        number += 1
                if len(out) >= 512:
                    yield batch_of()
                    out = []
        if held_n:
            out.append((number, record()))
        if out:
            yield batch_of()

    return run


def parse_batches(size: int, width: int):
    stride = HEADER_BYTES + size * width + 1
    kind = np.dtype("<u2" if width == 2 else "<u4")

    def run(batches):
        for batch in batches:
            for shard, content in zip(batch.column("shard").to_pylist(), batch.column("content")):
                data = memoryview(content.as_buffer())
                rows = []
                for at in range(0, len(data), stride):
                    sequence, doc_id, n_docs, n_ids, crc, no_id = struct.unpack_from(HEADER, data, at)
                    ids = data[at + HEADER_BYTES:at + HEADER_BYTES + n_ids * width]
                    if zlib.crc32(ids) != crc or data[at + stride - 1] != 10:
                        raise ValueError(f"shard {shard}: the record at byte {at} is damaged")
                    wide = np.frombuffer(ids, dtype=kind).astype("<u4")
                    rows.append((shard, at // stride, None if no_id else doc_id, n_docs, n_ids, zlib.crc32(wide.tobytes())))
                cols = list(zip(*rows)) or [()] * 6
                kinds = (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int64())
                yield pa.RecordBatch.from_arrays(
                    [pa.array(c, k) for c, k in zip(cols, kinds)], names=["shard", "record", "doc_id", "n_docs", "n_ids", "ids_crc32"]
                )

    return run


class TokenShards:
    """Written shards: where they are, how long they are and how slots map back to sequences."""

    def __init__(self, spark, path, count, size, width, per_shard, key):
        self.spark, self.path, self.count = spark, path, count
        self.size, self.width, self.per_shard, self.key = size, width, per_shard, key
        self.stride = HEADER_BYTES + size * width + 1

    def locate(self, slot: int) -> tuple[int, int]:
        """Shard and byte offset of a slot."""
        return slot // self.per_shard, slot % self.per_shard * self.stride

    def files(self) -> DataFrame:
        if not self.count:
            return self.spark.createDataFrame([], "shard long, content binary")
        found = self.spark.read.format("binaryFile").option("recursiveFileLookup", "true").option("pathGlobFilter", "part-*").load(self.path)
        return found.select(F.regexp_extract("path", r"shard=(\d+)", 1).cast("long").alias("shard"), "content")

    def records(self) -> DataFrame:
        """What the files hold: slot, shard, record, sequence, doc_id (of the first document), n_docs, n_ids, ids_crc32."""
        read = self.files().mapInArrow(
            parse_batches(self.size, self.width), "shard long, record long, doc_id long, n_docs long, n_ids long, ids_crc32 long"
        )
        per, n, key = self.per_shard, self.count, self.key

        def back(batches):
            walk = KeyedPermutation(n, key) if n else None
            for batch in batches:
                slots = batch.column("shard").to_numpy() * per + batch.column("record").to_numpy()
                cols = {c: batch.column(c) for c in batch.schema.names} | {"slot": pa.array(slots), "sequence": pa.array(walk.apply(slots, back=True))}
                order = ["slot", "shard", "record", "sequence", "doc_id", "n_docs", "n_ids", "ids_crc32"]
                yield pa.RecordBatch.from_arrays([cols[c] for c in order], names=order)

        return read.mapInArrow(back, "slot long, shard long, record long, sequence long, doc_id long, n_docs long, n_ids long, ids_crc32 long")


def write_shards(
    docs: DataFrame, size: int = 2048, end_id: int = 0, key: str = "order", per_shard: int = 1024, waves: int = 4,
    path: str | None = None, tokenizer: str | None = None,
) -> TokenShards:
    """Encode, number, permute and write.

    Shards are written in `waves`, each over its own range of slots, so the shuffle on disk is a fraction of the
    ids.  Null texts are empty documents (an end id alone), a null doc_id is flagged in the header, repeated rows are
    separate documents, very long texts span sequences, and an empty table writes nothing.
    """
    spark = docs.sparkSession
    scratch = Scratch(spark, "shards")
    content = vocabulary(tokenizer)
    docs = fit_columns(docs, {"doc_id": "long", "text": "string"})
    staged = scratch.save(docs.mapInArrow(sequence_batches(content, size, end_id), "part int, number long, record binary"), "sequences")
    width = 2 if ByteCodec(content).size <= 65536 else 4
    sizes = staged.groupBy("part").agg(F.count("*").alias("n")).orderBy("part").collect()  # a number for each input partition
    count = sum(r.n for r in sizes)
    path = path or scratch.path("records")
    if count:
        bases, at = [], 0
        for r in sizes:
            bases.append((r.part, at))
            at += r.n
        base = F.broadcast(spark.createDataFrame(bases, "part int, base long"))
        shards = -(-count // per_shard)

        @F.arrow_udf(T.LongType())
        def slot_of(numbers: pa.Array) -> pa.Array:
            return pa.array(KeyedPermutation(count, key).apply(numbers.to_numpy(zero_copy_only=False)))

        # taken as nondeterministic, so that the filter of a wave reads the slot and does not compute it once more
        placed = staged.join(base, "part").withColumn("slot", slot_of.asNondeterministic()(F.col("base") + F.col("number")))
        placed = placed.withColumn("shard", F.expr(f"slot div {per_shard}"))
        waves = max(1, min(waves, shards))
        for w in range(waves):
            low, high = shards * w // waves, shards * (w + 1) // waves
            tasks = max(1, min(parts(spark), high - low))
            wave = placed.where((F.col("shard") >= low) & (F.col("shard") < high))
            # ranges of shards go to tasks by number: exact, and without a sampling pass
            wave = wave.repartitionById(tasks, F.expr(f"cast((shard - {low}) * {tasks} div {high - low} as int)"))
            wave.sortWithinPartitions("shard", "slot").select("shard", F.col("record").cast("string").alias("value")).write.partitionBy(
                "shard"
            ).mode("append").option("lineSep", "\n").text(path)
            scratch.tidy()
    scratch.drop(staged)
    return TokenShards(spark, path, count, size, width, per_shard, key)


def op1_token_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    return write_shards(table(spark, sf_dir, "documents")).records()


QUERIES = {"op1_token_shards": op1_token_shards}
