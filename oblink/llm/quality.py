"""Quality by random-indexing word vectors, pooled per document, and a two-layer network.

Words and runs of marks are hashed to BUCKETS, so many that few words share one; each bucket has a sparse ternary index vector. A bucket's word vector is
its own index vector beside the normed sum of the index vectors around its occurrences, summed over all documents: the
sums are integers, so neither order nor retries change them, and each task hands on a table of fixed size. A document is
the mean of its words' vectors. The network is fitted on a bounded sample (PER_CLASS rows, FIT_CHARS characters of each
from places all over the text) of rows that may be learned from; a part of it tells when to stop, and the temperature is
fitted on another part that neither has seen. Scoring reads whole texts and nothing but texts.

Defined results: null and empty texts have the zero vector; without labels of both kinds every score is the share of
label 1 (0 without labels); rows are scored one by one, so repeated rows and null ids stay; other columns are ignored.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from oblink.llm.labelled import picked, sample, sigmoid
from oblink.llm.shared import width
from oblink.llm.words import Words, mix, slices, split_words

PER_CLASS, FIT_CHARS = (5000, 8000), 12_288
BUCKETS, DIMS, NONZERO, REACH, PARTS = 1 << 17, 32, 3, 2, 16
POOL_BYTES = 1 << 18  # of text whose word vectors are in memory at a time
HIDDEN, EPOCHS, RATE, DECAY = 32, 60, 3e-3, 1e-4


def index_vectors() -> tuple[np.ndarray, np.ndarray]:
    """Places and signs of each bucket's nonzero entries."""
    h = mix(np.arange(BUCKETS * NONZERO, dtype=np.uint64) + np.uint64(0x51ED27)).reshape(BUCKETS, NONZERO)
    return (h % np.uint64(DIMS)).astype(np.int64), np.where((h >> np.uint64(40)) & np.uint64(1), 1.0, -1.0)


def dense(places: np.ndarray, signs: np.ndarray) -> np.ndarray:
    out = np.zeros((BUCKETS, DIMS), np.float32)
    np.add.at(out, (np.arange(BUCKETS)[:, None], places), signs)
    return out


def buckets(w: Words) -> np.ndarray:
    return (w.hash % np.uint64(BUCKETS)).astype(np.int64)


def context_sums(docs: DataFrame, text_col: str = "text") -> tuple[np.ndarray, np.ndarray]:
    """Sum of the index vectors around each bucket's occurrences, and its count, over all documents."""

    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        places, signs = index_vectors()
        total = np.zeros((BUCKETS, DIMS + 1), np.int64)
        flat, sign = total.reshape(-1), signs.astype(np.int64)
        for batch in batches:
            for _, _, data, bounds in slices(batch.column(0)):
                w = split_words(data, bounds, "marks", False)
                b, text = buckets(w), w.text_of()
                np.add.at(flat, b * (DIMS + 1) + DIMS, 1)
                for o in range(1, REACH + 1):
                    near = text[o:] == text[:-o]
                    for own, other in ((b[o:][near], b[:-o][near]), (b[:-o][near], b[o:][near])):
                        np.add.at(flat, (own[:, None] * (DIMS + 1) + places[other]).reshape(-1), sign[other].reshape(-1))
        if total.any():
            blocks = [zlib.compress(x.astype("<i8").tobytes(), 1) for x in np.split(total, PARTS)]
            del total, flat
            yield pa.RecordBatch.from_arrays([pa.array(range(PARTS), pa.int32()), pa.array(blocks, pa.binary())], names=["part", "block"])

    def added(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, np.ndarray] = {}  # a part's table, however many tasks handed one on
        for batch in batches:
            for part, block in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                x = np.frombuffer(zlib.decompress(block), "<i8")
                sums[part] = sums[part] + x if part in sums else x
        if sums:
            yield pa.RecordBatch.from_arrays([pa.array(list(sums), pa.int32()), pa.array([zlib.compress(x.tobytes(), 1) for x in sums.values()], pa.binary())], names=["part", "block"])

    shape = "part int, block binary"
    got = docs.select(F.col(text_col).cast("string")).mapInArrow(counted, shape).repartition(min(PARTS, width(docs.sparkSession)), "part").mapInArrow(added, shape)
    total = np.zeros((BUCKETS, DIMS + 1))
    for part, block in got.collect():  # PARTS rows of a fixed size, packed: the driver's JVM and Python both hold all of them
        total[part * (BUCKETS // PARTS) : (part + 1) * (BUCKETS // PARTS)] = np.frombuffer(zlib.decompress(block), "<i8").reshape(-1, DIMS + 1)
    return total[:, :DIMS], total[:, DIMS]


def word_vectors(sums: np.ndarray, counts: np.ndarray) -> np.ndarray:
    common = sums.sum(axis=0) / max(1.0, counts.sum())
    out = np.empty((BUCKETS, 2 * DIMS), np.float32)
    out[:, :DIMS] = dense(*index_vectors()) / np.sqrt(NONZERO)
    for k in range(0, BUCKETS, 1 << 14):  # not all of it twice in double precision
        part = slice(k, k + (1 << 14))
        around = sums[part] - counts[part, None] * common
        out[part, DIMS:] = around / (np.linalg.norm(around, axis=1, keepdims=True) + np.sqrt(counts[part])[:, None] + 1e-9)
    return out


def pooled(data: np.ndarray, bounds: np.ndarray, vectors: np.ndarray) -> np.ndarray:
    w = split_words(data, bounds, "marks", False)
    n = w.counts()
    out = np.zeros((len(n), vectors.shape[1]))
    full = np.flatnonzero(n)
    if len(full):
        out[full] = np.add.reduceat(vectors[buckets(w)], w.first[full], axis=0, dtype=np.float64) / n[full, None]
    return out


@dataclass
class Network:
    mean: np.ndarray
    scale: np.ndarray
    w1: np.ndarray
    b1: np.ndarray
    w2: np.ndarray
    b2: float
    temperature: float = 1.0

    def logit(self, x: np.ndarray) -> np.ndarray:
        return np.tanh(((x - self.mean) / self.scale) @ self.w1 + self.b1) @ self.w2 + self.b2

    def probability(self, x: np.ndarray) -> np.ndarray:
        return sigmoid(self.logit(x) / self.temperature)


def train(x: np.ndarray, y: np.ndarray, part: np.ndarray, seed: int = 8) -> Network:
    """Adam on the rows of part 2 and above, keeping the weights that do best on part 0, then the temperature fitted on part 1."""
    rng = np.random.default_rng(seed)
    fit = np.flatnonzero(part >= 2)
    net = Network(x[fit].mean(axis=0), x[fit].std(axis=0) + 1e-6, rng.normal(0, 1 / np.sqrt(x.shape[1]), (x.shape[1], HIDDEN)), np.zeros(HIDDEN), rng.normal(0, 1 / np.sqrt(HIDDEN), HIDDEN), 0.0)
    state = [np.zeros_like(np.asarray(p, float)) for p in (net.w1, net.b1, net.w2, net.b2)]
    square = [s.copy() for s in state]
    z = np.clip((x - net.mean) / net.scale, -8, 8)
    best, kept, step = np.inf, None, 0

    def loss(rows: np.ndarray, temperature: float = 1.0) -> float:
        t = net.logit(x[rows]) / temperature
        return float(np.mean(np.logaddexp(0, t) - y[rows] * t)) if len(rows) else 0.0

    check, warm = (own if len(own := np.flatnonzero(part == k)) else fit for k in (0, 1))
    for _ in range(EPOCHS):
        order = rng.permutation(fit)
        for i in range(0, len(order), 128):
            rows = order[i : i + 128]
            h = np.tanh(z[rows] @ net.w1 + net.b1)
            g = (sigmoid(h @ net.w2 + net.b2) - y[rows]) / len(rows)
            back = np.outer(g, net.w2) * (1 - h * h)
            grads = [z[rows].T @ back + DECAY * net.w1, back.sum(axis=0), h.T @ g + DECAY * net.w2, g.sum()]
            step += 1
            new = []
            for k, (p, d) in enumerate(zip((net.w1, net.b1, net.w2, net.b2), grads, strict=True)):
                state[k] = 0.9 * state[k] + 0.1 * d
                square[k] = 0.999 * square[k] + 0.001 * d * d
                new.append(p - RATE * (state[k] / (1 - 0.9**step)) / (np.sqrt(square[k] / (1 - 0.999**step)) + 1e-8))
            net.w1, net.b1, net.w2, net.b2 = new
        if (now := loss(check)) < best:
            best, kept = now, (net.w1, net.b1, net.w2, net.b2)
    net.w1, net.b1, net.w2, net.b2 = kept
    net.temperature = float(min(np.geomspace(0.25, 8, 61), key=lambda t: loss(warm, t)))
    return net


@dataclass
class Model:
    vectors: np.ndarray
    network: Network | None
    share: float


def fit(docs: DataFrame, labels: DataFrame, per_class: tuple[int, int] = PER_CLASS, fit_chars: int = FIT_CHARS) -> Model:
    vectors = word_vectors(*context_sums(docs))
    texts, y = sample(picked(docs, labels, "quality", per_class, 8), fit_chars, 8)
    share = float(y.mean()) if len(y) else 0.0
    if not 0 < share < 1:
        return Model(vectors, None, share)
    x = np.concatenate([pooled(data, bounds, vectors) for _, _, data, bounds in slices(pa.array(texts, pa.binary()), POOL_BYTES)])
    return Model(vectors, train(x, y.astype(float), np.arange(len(y)) % 8), share)


def score(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text", threshold: float = 0.5) -> DataFrame:
    """(doc_id, held_out, score, predicted) for each row."""
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def scored(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m: Model = sent.value
        for batch in batches:
            for i, j, data, bounds in slices(batch.column(1), POOL_BYTES):
                p = np.full(j - i, m.share) if m.network is None else m.network.probability(pooled(data, bounds, m.vectors))
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(i, j - i), pa.array(p)], names=["doc_id", "score"])

    got = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(scored, "doc_id long, score double")
    held_out = F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 3 == 1, F.lit(False))
    return got.select("doc_id", held_out.alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))
