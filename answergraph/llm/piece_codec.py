"""SentencePiece encoding and decoding by suffix-array matching.

The words of a batch that were not met before are laid end to end and indexed by a suffix array (over as many
characters as the longest piece has).  Every piece of the vocabulary is looked up by binary search, which gives the
range of its occurrences; the occurrences are edges, sorted by position.  The edges are then relaxed: for BPE models the
best-scored edge that joins two neighbouring symbols is taken until none is left, in all words at once; for unigram
models the best path from left to right is.  No piece of a model spans a word (a run of spaces and what follows it),
which is checked when the model is read.
"""

from __future__ import annotations

import heapq
import re
import struct
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from .common import fit_columns, table, worker_cache

SPACE = "▁"
#: Characters that are indexed at once, words that a worker remembers, and the longest word relaxed in step with others.
BATCH_CHARS, REMEMBERED, LONG_WORD = 1_000_000, 600_000, 64
NORMAL, UNKNOWN, CONTROL, USER, BYTE, UNUSED = 1, 2, 3, 4, 6, 5


def read_fields(data: bytes):
    """(field number, value) of a protocol buffer message: integers, raw 4- or 8-byte values, or bytes."""
    at = 0

    def varint():
        nonlocal at
        value = shift = 0
        while True:
            b = data[at]
            at += 1
            value |= (b & 127) << shift
            shift += 7
            if b < 128:
                return value

    while at < len(data):
        tag = varint()
        kind = tag & 7
        if kind == 0:
            yield tag >> 3, varint()
        else:
            size = {1: 8, 5: 4}.get(kind) or varint()
            yield tag >> 3, data[at:at + size]
            at += size


class PieceModel:
    """A SentencePiece model file: pieces, scores and kinds, and how text is prepared."""

    def __init__(self, content: bytes):
        self.pieces, self.scores, self.kinds = [], [], []
        self.bpe, self.dummy_prefix, self.squeeze, escape, charsmap = False, True, True, True, b""
        for field, value in read_fields(content):
            if field == 1:
                own = dict(read_fields(value))
                self.pieces.append(own.get(1, b"").decode())
                self.scores.append(struct.unpack("<f", own[2])[0] if 2 in own else 0.0)
                self.kinds.append(own.get(3, NORMAL))
            elif field == 2:
                self.bpe = dict(read_fields(value)).get(3, 1) == 2
            elif field == 3:
                own = dict(read_fields(value))
                charsmap, self.dummy_prefix = own.get(2, b""), bool(own.get(3, 1))
                self.squeeze, escape = bool(own.get(4, 1)), bool(own.get(5, 1))
        usable = [i for i, k in enumerate(self.kinds) if k in (NORMAL, USER)]
        if charsmap or not escape or USER in self.kinds or UNUSED in self.kinds or any(SPACE in self.pieces[i].lstrip(SPACE) for i in usable):
            raise ValueError("the model normalises characters, has reserved pieces or has pieces that span words")
        self.unknown = self.kinds.index(UNKNOWN)
        self.bytes = {int(p[1:-1], 16): i for i, p in enumerate(self.pieces) if self.kinds[i] == BYTE}
        self.longest = max(len(self.pieces[i]) for i in usable)
        if self.longest >= SPAN or len(self.pieces) >= 1 << 25:
            raise ValueError(f"a piece has {self.longest} characters or the model {len(self.pieces)} pieces: more than edges have room for")
        letters = sorted({c for i in usable for c in self.pieces[i]})
        # ranks of characters: 0 ends a word, the highest is any character that no piece has
        self.codes = np.array([ord(c) for c in letters], dtype=np.uint32)
        self.other = len(letters) + 1
        self.width = -(-self.longest // 4)
        ranks = self.ranks("".join(self.pieces[i] for i in usable))
        sizes = np.array([len(self.pieces[i]) for i in usable])
        starts = np.cumsum(sizes) - sizes
        grid = np.zeros((len(usable), 4 * self.width), dtype=">u2")
        for k in range(self.longest):
            has = sizes > k
            grid[has, k] = ranks[starts[has] + k]
        high = np.where(np.arange(4 * self.width)[None] < sizes[:, None], grid, 0xFFFF).astype(">u2")
        kind = f"S{8 * self.width}"
        self.low_keys, self.high_keys = grid.view(kind)[:, 0], np.ascontiguousarray(high).view(kind)[:, 0]
        self.ids, self.sizes = np.array(usable), sizes
        # edges are compared by rank: higher is better, equal scores are equal
        score = np.array(self.scores)
        self.rank = np.unique(score, return_inverse=True)[1]
        self.score = score
        self.single = {self.pieces[i]: i for i in usable if len(self.pieces[i]) == 1}
        self.raw = [bytes([int(p[1:-1], 16)]) if k == BYTE else b"" if k == CONTROL else b" \xe2\x81\x87 " if k == UNKNOWN else p.replace(SPACE, " ").encode() for p, k in zip(self.pieces, self.kinds)]

    def ranks(self, text: str) -> np.ndarray:
        points = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), dtype="<u4")
        at = np.minimum(np.searchsorted(self.codes, points), len(self.codes) - 1)
        return np.where(points == 0, 0, np.where(self.codes[at] == points, at + 1, self.other)).astype(np.uint16)

    def prepare(self, text: str) -> str:
        if self.squeeze:
            text = re.sub(" +", " ", text.strip(" "))
        if not text:
            return ""
        return ((" " if self.dummy_prefix else "") + text).replace(" ", SPACE)

    def fallback(self, char: str) -> list[int]:
        return [self.bytes[b] for b in char.encode("utf-8", "surrogatepass")] if self.bytes else [self.unknown]


def find_edges(model: PieceModel, ranks: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start, length and piece of every occurrence of every piece, sorted by start and length."""
    padded = np.concatenate([ranks, np.zeros(4 * model.width, dtype=np.uint16)])
    keys = np.zeros((model.width, len(ranks)), dtype=np.uint64)
    done = np.zeros(len(ranks), dtype=bool)
    for k in range(4 * model.width):
        step = padded[k:k + len(ranks)]
        done |= step == 0  # a suffix ends with its word
        keys[k // 4] |= np.where(done, 0, step).astype(np.uint64) << np.uint64(16 * (3 - k % 4))
    order = np.lexsort(keys[::-1])
    table_ = np.ascontiguousarray(keys[:, order].T.astype(">u8")).view(f"S{8 * model.width}")[:, 0]
    low, high = np.searchsorted(table_, model.low_keys, "left"), np.searchsorted(table_, model.high_keys, "right")
    count = high - low
    at = np.repeat(low - (np.cumsum(count) - count), count) + np.arange(count.sum())
    # start, length and piece in one number, which sorts several times faster than an index does
    packed = order[at] << 32 | np.repeat((model.sizes << 25 | model.ids), count)
    packed.sort()
    return packed >> 32, packed >> 25 & 127, packed & (1 << 25) - 1


#: Spans are kept as start * SPAN + size, in one number.
SPAN = 128


class Edges:
    def __init__(self, start, size, piece):
        self.key, self.piece = start * SPAN + size, piece

    def at(self, start: np.ndarray, size: np.ndarray) -> np.ndarray:
        """The piece on each span, -1 where there is none."""
        if not len(self.key):
            return np.full(len(start), -1)
        key = start * SPAN + size
        i = np.minimum(np.searchsorted(self.key, key), len(self.key) - 1)
        return np.where((self.key[i] == key) & (size < SPAN), self.piece[i], -1)


def relax_merges(model: PieceModel, edges: Edges, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """BPE in all words in step: each round, every word joins the leftmost of its best pairs.  Gives the symbol starts."""
    total = int(ends[-1]) if len(ends) else 0
    inside = np.zeros(total + 1, dtype=bool)
    for_word = np.zeros(total + 1, dtype=np.int64)
    sizes = ends - starts
    positions = np.repeat(starts - (np.cumsum(sizes) - sizes), sizes) + np.arange(sizes.sum())
    inside[positions] = True
    for_word[positions] = np.repeat(np.arange(len(starts)), sizes)
    left = positions
    word = for_word[left]
    live = np.ones(len(starts), dtype=bool)
    done: list[np.ndarray] = []
    stop = np.empty_like(left)
    # the candidate piece of each symbol with the one after it, kept between rounds and renewed where something changed
    while len(left):
        stop = np.append(left[1:], -1)
        last = np.append(word[1:] != word[:-1], True)
        stop[last] = ends[word[last]]
        pair_end = np.append(stop[1:], -1)
        piece = np.full(len(left), -1)
        open_ = ~last
        piece[open_] = edges.at(left[open_], pair_end[open_] - left[open_])
        rank = np.where(piece >= 0, model.rank[piece], -1)
        first = np.flatnonzero(np.append(True, word[1:] != word[:-1]))
        best = np.maximum.reduceat(rank, first)
        per = np.repeat(best, np.diff(np.append(first, len(left))))
        live = per >= 0
        done.append(left[~live])
        hit = np.flatnonzero((rank == per) & live)
        hit = hit[np.append(True, word[hit][1:] != word[hit][:-1])] if len(hit) else hit
        keep = live.copy()
        keep[hit + 1] = False  # the symbol behind a joined pair's first is gone
        left, word = left[keep], word[keep]
    return np.sort(np.concatenate(done)) if done else np.empty(0, dtype=np.int64)


def relax_long(model: PieceModel, edges: Edges, start: int, end: int) -> list[int]:
    """The same in one long word, with a heap."""
    span = edges.key[np.searchsorted(edges.key, start * SPAN):np.searchsorted(edges.key, end * SPAN)]
    own = edges.piece[np.searchsorted(edges.key, start * SPAN):np.searchsorted(edges.key, end * SPAN)]
    rank = dict(zip(span.tolist(), model.rank[own].tolist()))
    after = {i: i + 1 for i in range(start, end)}
    before = {i + 1: i for i in range(start, end)}
    heap: list = []

    def offer(i):
        j = after.get(i)
        k = after.get(j)
        if k is not None and k - i < SPAN and (r := rank.get(i * SPAN + k - i)) is not None:
            heapq.heappush(heap, (-r, i, j, k))

    for i in range(start, end):
        offer(i)
    while heap:
        _, i, j, k = heapq.heappop(heap)
        if after.get(i) != j or after.get(j) != k:
            continue
        after[i], before[k] = k, i
        del after[j], before[j]
        offer(i)
        if i in before:
            offer(before[i])
    return sorted(after)


def relax_path(model: PieceModel, edges: Edges, start: int, end: int) -> list[int]:
    """Unigram: the best-scored path of edges through a word; a character without a piece costs more than any edge."""
    lo, hi = np.searchsorted(edges.key, (start * SPAN, end * SPAN))
    by_start: dict[int, list] = {}
    for key, piece in zip(edges.key[lo:hi].tolist(), edges.piece[lo:hi].tolist()):
        by_start.setdefault(key // SPAN, []).append((key % SPAN, model.score[piece]))
    worst = min(model.score[k] for k in model.ids) - 10
    best, came = {start: 0.0}, {}
    for i in range(start, end):
        steps = by_start.get(i, [])
        for size, score in steps if any(s == 1 for s, _ in steps) else [*steps, (1, worst)]:
            if i + size <= end and best[i] + score > best.get(i + size, -np.inf):
                best[i + size], came[i + size] = best[i] + score, i
    out, at = [], end
    while at > start:
        at = came[at]
        out.append(at)
    return out[::-1]


def encode_words(model: PieceModel, words: list[str]) -> list[bytes]:
    """Ids (32-bit little-endian) of each prepared word."""
    text = "\0".join(words) + "\0"
    sizes = np.array([len(w) for w in words])
    starts = np.cumsum(sizes + 1) - sizes - 1
    ends = starts + sizes
    edges = Edges(*find_edges(model, model.ranks(text)))
    if model.bpe:
        short = sizes <= LONG_WORD
        cuts = [relax_merges(model, edges, starts[short], ends[short])] if short.any() else []
        cuts += [relax_long(model, edges, int(s), int(e)) for s, e in zip(starts[~short], ends[~short])]
    else:
        cuts = [relax_path(model, edges, int(s), int(e)) for s, e in zip(starts, ends)]
    cuts = np.sort(np.concatenate([np.asarray(c, dtype=np.int64) for c in cuts]))
    word = np.searchsorted(starts, cuts, "right") - 1
    stop = np.append(cuts[1:], 0)
    last = np.append(word[1:] != word[:-1], True)
    stop[last] = ends[word[last]]
    piece = edges.at(cuts, stop - cuts)
    ids = piece.astype("<u4").tobytes()
    bounds = (4 * np.searchsorted(word, np.arange(len(words) + 1))).tolist()
    out = [ids[a:b] for a, b in zip(bounds, bounds[1:])]
    odd = np.unique(word[piece < 0])  # words with characters that have no piece are put together singly
    for w, a, b in zip(odd.tolist(), np.searchsorted(word, odd).tolist(), np.searchsorted(word, odd, "right").tolist()):
        own = [i for p, c in zip(piece[a:b].tolist(), cuts[a:b].tolist()) for i in ((p,) if p >= 0 else model.fallback(text[c]))]
        out[w] = np.array(own, dtype="<u4").tobytes()
    return out


WORD = re.compile(f"{SPACE}*[^{SPACE}]+|{SPACE}+")


class PieceCodec:
    """encode() gives the ids of the library's own encoder, decode() its text."""

    def __init__(self, content: bytes):
        self.model, self.known = PieceModel(content), {}

    def encode_batch(self, texts: list[str | None]) -> list[bytes]:
        # a NUL ends an indexed word, so it is looked at as a word of its own
        split = [WORD.findall(self.model.prepare(t)) if t else [] for t in texts]
        if len(self.known) > REMEMBERED:
            self.known.clear()
        new = list(set().union(*split).difference(self.known))
        at = 0
        while at < len(new):
            chars, end = 0, at
            while end < len(new) and (end == at or chars + len(new[end]) < BATCH_CHARS):
                chars += len(new[end]) + 1
                end += 1
            part = new[at:end]
            plain = [w for w in part if "\0" not in w]
            if plain:
                self.known.update(zip(plain, encode_words(self.model, plain)))
            for w in part:
                if "\0" in w:
                    runs = [r for r in re.split("(\0)", w) if r]
                    ids = [np.array(self.model.fallback("\0"), dtype="<u4").tobytes() if r == "\0" else encode_words(self.model, [r])[0] for r in runs]
                    self.known[w] = b"".join(ids)
            at = end
        known = self.known
        return [b"".join([known[w] for w in words]) for words in split]

    def decode(self, ids: list[int]) -> str:
        raw = self.model.raw
        text = b"".join([raw[i] for i in ids]).decode("utf-8", "replace")
        return text[1:] if self.model.dummy_prefix and text.startswith(" ") else text


def code_batches(content: bytes):
    def run(batches):
        coder = worker_cache(f"piece-codec-{zlib.crc32(content)}", lambda: PieceCodec(content))
        for batch in batches:
            column, at = batch.column("text"), 0
            while at < batch.num_rows:
                texts, chars, start = [], 0, at
                while at < batch.num_rows and chars < 2 * BATCH_CHARS:
                    texts.append(column[at].as_py())
                    chars += len(texts[-1] or "")
                    at += 1
                ids = coder.encode_batch(texts)
                decoded = [coder.decode(np.frombuffer(i, dtype="<u4").tolist()) for i in ids]
                lists = pa.array([np.frombuffer(i, dtype="<u4").astype(np.int32) for i in ids], pa.list_(pa.int32()))
                yield pa.RecordBatch.from_arrays(
                    [batch.column("doc_id")[start:at], lists, pa.array([zlib.crc32(i) for i in ids], pa.int64()), pa.array(decoded, pa.string())],
                    names=["doc_id", "ids", "ids_crc32", "decoded"],
                )

    return run


def piece_ids(docs: DataFrame, model_path: str | None = None) -> DataFrame:
    """doc_id, ids, ids_crc32 and decoded of every row.

    Null and empty texts have no ids and decode to an empty text; any characters are allowed (those without a piece go
    by bytes); repeated rows are coded alike, other columns are ignored, an empty table gives an empty result.
    """
    if model_path is None:
        from answergraph import _tokenizer_assets

        model_path = _tokenizer_assets.path("piece_bpe_32k.model")
    with open(model_path, "rb") as f:
        content = f.read()
    docs = fit_columns(docs, {"doc_id": "long", "text": "string"})
    return docs.mapInArrow(code_batches(content), "doc_id long, ids array<int>, ids_crc32 long, decoded string")


def op9_pieces(spark: SparkSession, sf_dir: str) -> DataFrame:
    from pyspark.sql import functions as F

    coded = piece_ids(table(spark, sf_dir, "documents"))
    return coded.select("doc_id", F.size("ids").alias("n_pieces"), "ids_crc32", F.length("decoded").alias("n_chars"), F.crc32("decoded").alias("decoded_crc32"))


QUERIES = {"op9_pieces": op9_pieces}
