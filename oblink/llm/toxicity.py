"""Toxicity by compression distance: zstandard dictionaries trained on toxic and on ordinary text.

The ordinary dictionary is trained on pieces of ordinary text. The toxic one is trained on the stretches of toxic text that
set it apart: those covered by byte n-grams whose share of toxic documents is many times, and by many standard errors,
above their share of ordinary ones (most of a toxic document is ordinary text, and a dictionary of all of it is an
ordinary one). Each text is cut into overlapping windows of bytes; a window's distance is how many bytes shorter it gets
with the toxic dictionary at hand beside the ordinary one than with the ordinary one alone. The largest, the mean of the
three largest and the mean of all windows are calibrated by logistic regression on labelled documents that neither
dictionary has seen.

Dictionaries are fitted on a bounded sample (PER_CLASS rows, FIT_CHARS characters of each from places all over the text,
PIECES pieces of ordinary text) of rows that may be learned from; calibration and scoring read whole texts and nothing but
texts. The sizes were chosen by cross-validation inside those rows. Defined results: null and empty texts get the score of
one empty window; without labels of both kinds every score is the share of label 1 (0 without labels); rows are scored one
by one, so repeated rows and null ids stay; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from oblink.llm.labelled import logistic, picked, sample, sigmoid
from oblink.llm.shared import stored
from oblink.llm.words import slices

PER_CLASS, FIT_CHARS = (8000, 3000), 12_288
GRAM, STANDING_OUT, TIMES = 8, 0.2, 8
PIECE, PIECES, ORDINARY_BYTES, TOXIC_BYTES = 256, 12_000, 32_768, 4096
WINDOW, STEP, LEVEL = 72, 56, 12


@dataclass
class Model:
    ordinary: bytes
    toxic: bytes
    weights: np.ndarray | None
    scale: np.ndarray | None
    share: float


def grams(raw: bytes, n: int = GRAM) -> np.ndarray:
    a = np.frombuffer(raw, np.uint8).astype(np.uint64)
    out = np.zeros(max(0, len(a) - n + 1), np.uint64)
    for j in range(n):
        out = (out << np.uint64(8)) | a[j : j + len(out)]
    return out


def contrast(toxic: list[bytes], ordinary: list[bytes]) -> np.ndarray:
    """n-grams that stand out in toxic documents, by the ratio of the shares and the normal deviate of their difference."""
    keys, n1 = np.unique(np.concatenate([np.unique(grams(t)) for t in toxic]), return_counts=True)
    keys, n1 = keys[n1 >= 3], n1[n1 >= 3]
    if not len(keys):
        return keys
    c0 = np.zeros(len(keys), np.int64)
    for t in ordinary:  # one at a time: only grams of toxic texts are counted
        g = np.unique(grams(t))
        at = np.minimum(np.searchsorted(keys, g), len(keys) - 1)
        c0[at[keys[at] == g]] += 1
    p1, p0, p = n1 / len(toxic), c0 / len(ordinary), (n1 + c0) / (len(toxic) + len(ordinary))
    z = (p1 - p0) / np.sqrt(p * (1 - p) * (1 / len(toxic) + 1 / len(ordinary)) + 1e-12)
    return keys[(z > STANDING_OUT * z.max()) & (z > 2.5) & (p1 >= TIMES * (c0 + 0.5) / len(ordinary))]


def stretches(toxic: list[bytes], keys: np.ndarray) -> list[bytes]:
    """Stretches of toxic texts that those n-grams cover."""
    found: list[bytes] = []
    for raw in toxic if len(keys) else []:
        g = grams(raw)
        hit = np.flatnonzero(keys[np.minimum(np.searchsorted(keys, g), len(keys) - 1)] == g)
        inside = np.zeros(len(raw) + 2, np.int8)
        for j in range(GRAM):
            inside[hit + j + 1] = 1
        found += [raw[a:b] for a, b in np.flatnonzero(np.diff(inside)).reshape(-1, 2)]
    return found


def trained(samples: list[bytes], size: int, k: int) -> bytes:
    try:
        return zstandard.train_dictionary(size, samples, d=6, k=k, level=3).as_bytes()
    except (zstandard.ZstdError, ValueError):  # too few samples to train on
        return b"".join(samples)[-size:]


def ordinary_dictionary(texts: list[bytes], size: int = ORDINARY_BYTES) -> bytes:
    pieces = [x for t in texts for i in range(0, len(t), PIECE) if len(x := t[i : i + PIECE]) >= 16]
    return trained(pieces[:: -(-len(pieces) // PIECES) or 1], size, 24)


def toxic_dictionary(toxic: list[bytes], ordinary: list[bytes], size: int = TOXIC_BYTES) -> bytes:
    apart = stretches(toxic, contrast(toxic, ordinary))
    total = sum(map(len, apart))
    return trained(apart * (-(-4 * size // total) if 0 < total < 4 * size else 1), size, 16)  # the trainer wants some multiple of the size


def compressor(content: bytes) -> zstandard.ZstdCompressor:
    own = zstandard.ZstdCompressionDict(content, dict_type=zstandard.DICT_TYPE_RAWCONTENT) if len(content) >= 8 else None
    if own:
        own.precompute_compress(level=LEVEL)
    return zstandard.ZstdCompressor(level=LEVEL, dict_data=own, write_content_size=False, write_checksum=False, write_dict_id=False)


class Distances:
    def __init__(self, model: Model):
        self.ordinary, self.toxic = compressor(model.ordinary).compress, compressor(model.toxic).compress

    def __call__(self, raw: bytes) -> tuple[float, float, float]:
        ordinary, toxic = self.ordinary, self.toxic
        d = [len(ordinary(x)) - len(toxic(x)) for x in (raw[i : i + WINDOW] for i in range(0, max(1, len(raw) - (WINDOW - STEP)), STEP))]
        top = sorted(d, reverse=True)[:3]
        return top[0], sum(top) / len(top), sum(d) / len(d)


def fit(docs: DataFrame, labels: DataFrame, per_class: tuple[int, int] = PER_CLASS, fit_chars: int = FIT_CHARS) -> Model:
    rows = stored(picked(docs, labels, "toxic", per_class, 6), "picked")
    learn = F.col("share") % 3 != 0
    raw, y = sample(rows.where(learn), fit_chars, 6)
    toxic, clean = ([raw[i] for i in np.flatnonzero(y == k)] for k in (1, 0))
    if not toxic or not clean:
        n = rows.groupBy("y").count().collect()  # two rows
        return Model(b"", b"", None, None, sum(r["y"] * r["count"] for r in n) / max(1, sum(r["count"] for r in n)))
    base = ordinary_dictionary(clean)
    model = Model(base, toxic_dictionary(toxic, clean) + base, None, None, float(y.mean()))
    del raw, toxic, clean
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def measured(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        distances = Distances(sent.value)
        for batch in batches:
            got = [distances((x or "").encode()) for x in batch.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), *(pa.array([g[k] for g in got], pa.float64()) for k in range(3))], names=["doc_id", "y", "a", "b", "c"])

    far = sorted(map(tuple, rows.where(~learn).select("doc_id", "y", "text").mapInArrow(measured, "doc_id long, y int, a double, b double, c double").collect()))  # at most about per_class rows
    if not {r[1] for r in far} >= {0, 1}:
        return model
    x, held = np.array([r[2:] for r in far]), np.array([r[1] for r in far], float)
    model.scale = np.stack([x.mean(axis=0), x.std(axis=0) + 1e-9])
    weight = np.append(np.clip((x - model.scale[0]) / model.scale[1], -4, 8), np.ones((len(x), 1)), axis=1)
    model.weights = logistic(weight, held)
    return model


def probabilities(texts: pa.Array, m: Model, distances: Distances) -> np.ndarray:
    out = []
    for i, j, data, bounds in slices(texts):
        if m.weights is None:
            out.append(np.full(j - i, m.share))
        else:
            raw = data.tobytes()
            x = np.array([distances(raw[a:b]) for a, b in zip(bounds, bounds[1:], strict=False)])
            out.append(sigmoid(np.clip((x - m.scale[0]) / m.scale[1], -4, 8) @ m.weights[:-1] + m.weights[-1]))
    return np.concatenate(out) if out else np.zeros(0)


def score(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text", threshold: float = 0.7) -> DataFrame:
    """(doc_id, held_out, score, predicted) for each row."""
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def scored(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m: Model = sent.value
        distances = Distances(m)
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(probabilities(batch.column(1), m, distances))], names=["doc_id", "score"])

    got = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(scored, "doc_id long, score double")
    held_out = F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 3 == 1, F.lit(False))
    return got.select("doc_id", held_out.alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def accepted(docs: DataFrame, model: Model, text_col: str = "text", threshold: float = 0.7) -> DataFrame:
    """The rows of docs, with all their columns, whose score is below the threshold."""
    sent = docs.sparkSession.sparkContext.broadcast(model)
    at = docs.columns.index(text_col)

    def below(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        distances = Distances(sent.value)
        for batch in batches:
            yield batch.filter(pa.array(probabilities(batch.column(at), sent.value, distances) < threshold))

    return docs.mapInArrow(below, docs.schema)
