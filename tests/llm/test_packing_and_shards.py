import random
import struct
import zlib

import numpy as np
from answergraph import _tokenizer_assets
from answergraph.llm.packing import CapacityTree, best_fit_decreasing, pack_documents
from answergraph.llm.token_shards import HEADER, HEADER_BYTES, KeyedPermutation, write_shards
from tokenizers import Tokenizer

SLOW = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))


def ids_of(text):
    return [*SLOW.encode(text or "", add_special_tokens=False).ids, 0]


def naive(lengths, size):
    room, out = [], []
    for need in lengths:
        fits = [r for r in room if r[0] >= need]
        if fits:
            low = min(r[0] for r in fits)
            best = next(r for r in fits if r[0] == low)
        else:
            best = [size]
            room.append(best)
        best[0] -= need
        out.append(best[0])
    return len(room)


def test_best_fit_decreasing():
    rng = random.Random(1)
    for size in (1, 7, 64, 100):
        lengths = sorted((rng.randint(1, size) for _ in range(300)), reverse=True)
        where, offset = best_fit_decreasing(np.array(lengths), size)
        fill = {}
        for n, b, o in zip(lengths, where.tolist(), offset.tolist()):
            assert fill.get(b, 0) == o
            fill[b] = o + n
        assert max(fill.values()) <= size and len(fill) == naive(lengths, size)
    tree = CapacityTree(10)
    assert tree.take_tightest(1) is None
    tree.add(4, 0)
    tree.add(9, 1)
    assert tree.take_tightest(5) == (9, 1) and tree.take_tightest(5) is None and tree.take_tightest(4) == (4, 0)


ROWS = [(1, "the cat sat"), (2, ""), (3, None), (None, "no id <|endoftext|> here"), (4, "word and more " * 300), (4, "word and more " * 300)]


def test_packing(spark):
    got = pack_documents(spark.createDataFrame(ROWS, "doc_id long, text string"), size=64).collect()
    want = {}
    for doc_id, text in ROWS:
        ids = ids_of(text)
        first = len(ids) % 64 or 64
        cuts = [0, *range(first, len(ids) + 1, 64)]
        for k, (a, b) in enumerate(zip(cuts, cuts[1:])):
            key = (doc_id, k, a, b - a, zlib.crc32(np.array(ids[a:b], dtype="<u4").tobytes()))
            want[key] = want.get(key, 0) + 1
    seen = {}
    for r in got:
        key = (r.doc_id, r.piece, r.start, r.length, r.ids_crc32)
        seen[key] = seen.get(key, 0) + 1
    assert seen == want
    for s in {r.sequence_id for r in got}:
        at = 0
        for r in sorted((r for r in got if r.sequence_id == s), key=lambda r: r.offset):
            assert r.offset == at
            at += r.length
        assert at <= 64
    assert pack_documents(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_permutation():
    for n in (1, 2, 3, 100, 4096, 5000):
        p = KeyedPermutation(n, "k")
        image = p.apply(np.arange(n))
        assert sorted(image.tolist()) == list(range(n)) and np.array_equal(p.apply(image, back=True), np.arange(n))
    assert not np.array_equal(KeyedPermutation(100, "a").apply(np.arange(100)), KeyedPermutation(100, "b").apply(np.arange(100)))


def test_shards_round_trip(spark):
    shards = write_shards(spark.createDataFrame(ROWS, "doc_id long, text string").coalesce(1), size=32, per_shard=5, waves=3)
    files = {r.shard: bytes(r.content) for r in shards.files().collect()}
    walk, stream = KeyedPermutation(shards.count, "order"), []
    for sequence in range(shards.count):
        shard, at = shards.locate(int(walk.apply(np.array([sequence]))[0]))
        record = files[shard][at:at + shards.stride]
        number, _, _, n, crc, _ = struct.unpack_from(HEADER, record)
        body = record[HEADER_BYTES:HEADER_BYTES + 2 * n]
        assert number == sequence and zlib.crc32(body) == crc and record[-1:] == b"\n"
        stream += np.frombuffer(body, dtype="<u2").tolist()
    assert stream == [i for _, text in ROWS for i in ids_of(text)]
    rows = shards.records().collect()
    assert sorted(r.slot for r in rows) == list(range(shards.count)) and sorted(r.sequence for r in rows) == list(range(shards.count))
    assert write_shards(spark.createDataFrame([], "doc_id long, text string")).records().count() == 0
