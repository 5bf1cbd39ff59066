"""Toxic text: a convolutional classifier trained here in numpy.

A word is the sum of hashed embeddings (the whole word and its 4-, 5- and 6-byte heads, so that inflected forms
of a known stem are recognised).  Filters of width 1, 2 and 3 slide over the words, each filter keeps its maximum
over the whole text, and a logistic layer turns the maxima into a score.  Training takes a bounded sample of
labelled rows; scores are shifted so that 0.5 is the best cut on held-back training rows, and a threshold for each
language is calibrated on the same rows.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import Scratch, fit_columns, table
from .words import WordHasher, mix, not_letters

BUCKETS, DIM, FILTERS, WIDTHS = 1 << 18, 8, 12, (1, 2, 3)
HEADS = (4, 5, 6)
#: At most so many labelled rows of each class, and bytes of text in all, are learnt from: the documented bound of the
#: training sample.
SAMPLE_TOXIC, SAMPLE_CLEAN, SAMPLE_BYTES = 3000, 7000, 64 << 20
EPOCHS, BATCH = 8, 32
FOLDS, HELD_OUT, CALIBRATION = 5, 0, 4


class Featurizer:
    def __init__(self):
        self.hasher = WordHasher(not_letters())

    def __call__(self, text: str | None) -> np.ndarray:
        """Embedding rows of each word: (words, 4) of int32."""
        data = np.frombuffer((text or "").lower().encode("utf-8", "surrogatepass"), dtype=np.uint8)
        starts, ends = self.hasher.spans(data)
        if not len(starts):
            return np.zeros((0, 1 + len(HEADS)), dtype=np.int32)
        cols = []
        for salt, limit in enumerate((None, *HEADS)):
            stop = ends if limit is None else np.minimum(ends, starts + limit)
            h = self.hasher.hashes(data, starts, stop)
            cols.append((mix(h + np.uint64(salt * 7919)) >> np.uint64(40)).astype(np.int32) & (BUCKETS - 1))
        return np.stack(cols, axis=1)


class ConvText:
    """Parameters and passes of the network; plain arrays, so that it pickles small."""

    def __init__(self, seed: int = 7):
        rng = np.random.default_rng(seed)
        self.table = rng.normal(0, 0.05, (BUCKETS, DIM)).astype(np.float32)
        self.conv = [rng.normal(0, 0.5 / np.sqrt(k), (k, DIM, FILTERS)).astype(np.float32) for k in WIDTHS]
        self.bias = [np.zeros(FILTERS, np.float32) for _ in WIDTHS]
        self.out = rng.normal(0, 0.3, len(WIDTHS) * FILTERS).astype(np.float32)
        self.const = np.float32(-1)
        self.shift = 0.0
        self.thresholds: dict[str, float] = {}

    @staticmethod
    def pack(rows: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
        """All texts' word rows behind one another, each followed by blanks as wide as the widest filter reaches."""
        gap = np.full((max(WIDTHS), 1 + len(HEADS)), -1, dtype=np.int32)
        starts = np.cumsum([0] + [len(r) + len(gap) for r in rows[:-1]])
        return np.concatenate([x for r in rows for x in (r, gap)]), starts

    def embed(self, rows: np.ndarray) -> np.ndarray:
        x = self.table[rows[:, 0]]
        for k in range(1, rows.shape[1]):
            x += self.table[rows[:, k]]
        x[rows[:, 0] < 0] = 0
        return x

    def maps(self, x: np.ndarray, ends: np.ndarray) -> list[np.ndarray]:
        """Responses of each filter at each word; -inf where its window would reach beyond a text's own blanks."""
        out = []
        for k, w, b in zip(WIDTHS, self.conv, self.bias):
            z = x @ w[0]
            for j in range(1, k):
                z[:-j] += x[j:] @ w[j]
            z += b
            for j in range(1, k):
                z[ends - j] = -np.inf
            out.append(z)
        return out

    def logits(self, rows: list[np.ndarray]) -> np.ndarray:
        """In double precision, so that a text's value does not depend on the texts around it."""
        packed, starts = self.pack(rows)
        maps = self.maps(self.embed(packed).astype(np.float64), np.append(starts[1:], len(packed)))
        pooled = [np.maximum(np.maximum.reduceat(z, starts, axis=0), 0) for z in maps]
        return np.concatenate(pooled, axis=1) @ self.out + float(self.const)

    def scores(self, rows: list[np.ndarray]) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.logits(rows) - self.shift, -500, 500)))

    def fit(self, rows: list[np.ndarray], labels: np.ndarray, seed: int = 11) -> None:
        rng = np.random.default_rng(seed)
        state = [np.full_like(a, 1e-3) for a in (*self.conv, *self.bias, self.out)]
        seen = np.full(BUCKETS, 1e-3, np.float32)
        const_seen, rate = 1e-3, 0.08
        for _ in range(EPOCHS):
            order = rng.permutation(len(rows))
            for at in range(0, len(order), BATCH):
                pick = order[at:at + BATCH]
                packed, starts = self.pack([rows[i] for i in pick])
                x = self.embed(packed)
                ends = np.append(starts[1:], len(packed))
                maps = self.maps(x, ends)
                where = [np.stack([s + z[s:e].argmax(axis=0) for s, e in zip(starts, ends)]) for z in maps]
                tops = [np.take_along_axis(z, w, axis=0) for z, w in zip(maps, where)]
                pooled = np.concatenate([np.maximum(t, 0) for t in tops], axis=1)
                p = 1 / (1 + np.exp(-np.clip(pooled @ self.out + self.const, -30, 30)))
                err = ((p - labels[pick]) / len(pick)).astype(np.float32)
                back = np.outer(err, self.out) * (pooled > 0)
                grads, touched, pulls = [], [], []
                for i, k in enumerate(WIDTHS):
                    g = back[:, i * FILTERS:(i + 1) * FILTERS]
                    gw = np.zeros_like(self.conv[i])
                    for j in range(k):
                        at_word = np.minimum(where[i] + j, len(packed) - 1)
                        gw[j] = np.einsum("bfd,bf->df", x[at_word], g)
                        pull = g[..., None] * self.conv[i][j].T[None]
                        touched.append(packed[at_word].reshape(-1, packed.shape[1]))
                        pulls.append(pull.reshape(-1, DIM))
                    grads.append((self.conv[i], gw))
                grads += [(b, back[:, i * FILTERS:(i + 1) * FILTERS].sum(0)) for i, b in enumerate(self.bias)]
                grads.append((self.out, pooled.T @ err))
                for (param, g), s in zip(grads, state):
                    s += g * g
                    param -= rate * g / np.sqrt(s)
                const_seen += float(err.sum()) ** 2
                self.const -= np.float32(rate * err.sum() / np.sqrt(const_seen))
                idx, pull = np.concatenate(touched), np.concatenate(pulls)
                live = (idx[:, 0] >= 0) & np.any(pull != 0, axis=1)
                idx, pull = idx[live], pull[live]
                if not len(idx):
                    continue
                flat, inverse = np.unique(idx.reshape(-1), return_inverse=True)
                total = np.zeros((len(flat), DIM), np.float32)
                np.add.at(total, inverse, np.repeat(pull, idx.shape[1], axis=0))
                seen[flat] += (total * total).mean(axis=1)
                self.table[flat] -= rate * total / np.sqrt(seen[flat])[:, None]

    def calibrate(self, rows: list[np.ndarray], labels: np.ndarray, langs: list[str | None]) -> None:
        if not len(rows) or labels.min() == labels.max():
            return
        raw = np.concatenate([self.logits(rows[i:i + 256]) for i in range(0, len(rows), 256)])
        self.shift = best_cut(raw, labels)
        for lang in sorted({x for x in langs if x}):
            own = np.array([x == lang for x in langs])
            if labels[own].min() != labels[own].max():
                self.thresholds[lang] = float(1 / (1 + np.exp(-(best_cut(raw[own], labels[own]) - self.shift))))


def best_cut(raw: np.ndarray, labels: np.ndarray) -> float:
    """The midpoint of the widest gap among the cuts with the best F1."""
    order = np.argsort(-raw)
    hits = np.cumsum(labels[order])
    f1 = 2 * hits / (np.arange(1, len(raw) + 1) + labels.sum())
    low = np.append(raw[order][1:], raw.min() - 2)
    gap = np.where(f1 >= f1.max() - 1e-9, raw[order] - low, -1)
    at = int(gap.argmax())
    return float((raw[order][at] + low[at]) / 2)


def train(docs: DataFrame, labels: DataFrame, label: str = "toxic", sample_bytes: int = SAMPLE_BYTES) -> ConvText:
    """Fit on labelled rows outside the held-out fold.  Without labels of both classes the prior decides alone."""
    ids = fit_columns(labels, {"doc_id": "long", label: "int"}).where(
        (F.crc32(F.col("doc_id").cast("string")) % FOLDS != HELD_OUT) & F.col(label).isin(0, 1)
    ).groupBy("doc_id").agg(F.max(label).alias("label"))
    ranked = [
        ids.where(F.col("label") == v).orderBy(F.xxhash64("doc_id"), "doc_id").limit(n)
        for v, n in ((1, SAMPLE_TOXIC), (0, SAMPLE_CLEAN))
    ]
    chosen = F.broadcast(ranked[0].unionByName(ranked[1]))  # at most SAMPLE_TOXIC + SAMPLE_CLEAN rows of two numbers
    rows = fit_columns(docs, {"doc_id": "long", "text": "string", "lang": "string"}).join(chosen, "doc_id")
    sample = rows.groupBy("doc_id").agg(F.min_by(F.struct("text", "lang", "label"), F.struct("text", "lang")).alias("r")).select("doc_id", "r.*")
    scratch = Scratch(docs.sparkSession, "toxicity")
    sample = scratch.save(sample, "sample")
    upto = F.sum(F.octet_length(F.coalesce("text", F.lit("")))).over(W.orderBy(F.xxhash64("doc_id"), "doc_id"))  # a number for each sampled row
    within = sample.select("doc_id", upto.alias("upto")).where(F.col("upto") <= sample_bytes).select("doc_id")
    sample = sample.join(F.broadcast(within), "doc_id").toArrow().sort_by("doc_id")
    net, featurize = ConvText(), Featurizer()
    y = np.array(sample.column("label").to_pylist(), dtype=np.float32)
    if not len(y) or y.min() == y.max():
        net.const = np.float32(5 if len(y) and y[0] else -5)
        net.out[:] = 0
        return net
    fold = np.array([zlib.crc32(str(i).encode()) % FOLDS for i in sample.column("doc_id").to_pylist()])
    rows = [featurize(t) for t in sample.column("text").to_pylist()]
    langs = sample.column("lang").to_pylist()
    fit_on, check_on = np.flatnonzero(fold != CALIBRATION), np.flatnonzero(fold == CALIBRATION)
    net.fit([rows[i] for i in fit_on], y[fit_on])
    net.calibrate([rows[i] for i in check_on], y[check_on], [langs[i] for i in check_on])
    return net


def score_batches(shared):
    def run(batches):
        net, featurize = ConvText.__new__(ConvText), Featurizer()
        net.__dict__.update(shared.value)
        for batch in batches:
            scores, pending, words = [], [], 0
            texts = batch.column("text").to_pylist()
            for i, text in enumerate(texts):
                pending.append(featurize(text))
                words += len(pending[-1]) + 3
                if words > 60_000 or i == len(texts) - 1:
                    scores.append(net.scores(pending))
                    pending, words = [], 0
            score = np.concatenate(scores) if scores else np.empty(0)
            cut = np.array([net.thresholds.get(x, 0.5) for x in batch.column("lang").to_pylist()], dtype=np.float64)
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id"), pa.array(score, pa.float64()), pa.array((score >= 0.5).astype(np.int32)),
                 pa.array(cut, pa.float64()), pa.array(score >= cut, pa.bool_())],
                names=["doc_id", "score", "predicted", "threshold", "flagged"],
            )

    return run


def score_toxicity(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, held_out, score, predicted (score >= 0.5), threshold of the row's language and flagged (score >= it).

    Whole texts are scored.  Null and empty texts get the score of a text without evidence.  Labels, language,
    source and id never enter a score; the language only picks the threshold, 0.5 where none was calibrated.
    Repeated rows are scored alike; a null doc_id is not held out; an empty table gives an empty result.
    """
    spark = docs.sparkSession
    shared = spark.sparkContext.broadcast(train(docs, labels).__dict__)  # 8 MB, however much is read
    scored = fit_columns(docs, {"doc_id": "long", "text": "string", "lang": "string"}).mapInArrow(
        score_batches(shared), "doc_id long, score double, predicted int, threshold double, flagged boolean"
    )
    held = F.coalesce(F.crc32(F.col("doc_id").cast("string")) % FOLDS == HELD_OUT, F.lit(False))
    return scored.select("doc_id", held.alias("held_out"), "score", "predicted", "threshold", "flagged")


def op2_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score_toxicity(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


QUERIES = {"op2_toxicity": op2_toxicity}
