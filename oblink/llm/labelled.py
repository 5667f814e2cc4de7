"""A bounded sample of labelled documents for fitting, and what the two classifiers share."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from oblink.llm.shared import for_training


#: Places of a long text that a sample of it is taken from.
PLACES = 4


def picked(docs: DataFrame, labels: DataFrame, label: str, per_class: tuple[int, int], seed: int) -> DataFrame:
    """(doc_id, text, y, share) of at most about per_class[0] rows labelled 0 and per_class[1] rows labelled 1, picked by a hash
    of their id among the rows that may be learned from. Rows whose label is null or contradicted, for their id or by an
    equal text, are left out; of equal texts the one with the smallest id stays. share: a hash of the id below a million."""
    marked = labels.where(F.col("doc_id").isNotNull() & F.col(label).isNotNull() & for_training()).groupBy("doc_id").agg(F.min(label).alias("y"), F.max(label).alias("y2")).where("y = y2").select("doc_id", F.col("y").cast("int").alias("y"))
    n = {r["y"]: r["count"] for r in marked.groupBy("y").count().collect()}  # two rows
    share = F.pmod(F.xxhash64("doc_id", F.lit(seed)), F.lit(1_000_000))
    rate = [min(1_000_000, int(1_000_000 * per_class[k] / max(1, n.get(k, 0))) + 1) for k in (0, 1)]
    some = marked.where(share < F.when(F.col("y") == 1, rate[1]).otherwise(rate[0]))
    # The picked rows are bounded by per_class, so they can be sent to every task.
    rows = docs.select("doc_id", F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text")).join(F.broadcast(some), "doc_id")
    named = rows.withColumn("same", F.sha2("text", 256))
    once = named.groupBy("same").agg(F.min("y").alias("y"), F.max("y").alias("y2"), F.min("doc_id").alias("doc_id")).where("y = y2").select("same", "doc_id")
    return named.join(once, ["same", "doc_id"]).dropDuplicates(["same"]).select("doc_id", "text", "y", F.pmod(F.xxhash64("doc_id", F.lit(seed + 1)), F.lit(1_000_000)).alias("share"))


def sample(rows: DataFrame, most_chars: int, seed: int) -> tuple[list[bytes], np.ndarray]:
    """Texts and labels of rows of picked(), in an order that a seed fixes. Of a text longer than most_chars that many
    characters are used, in PLACES pieces spread over all of it."""
    part = most_chars // PLACES
    step = (F.length("text") - part) / (PLACES - 1)
    spread = F.concat_ws("\n", *[F.col("text").substr((F.floor(step * k) + 1).cast("int"), F.lit(part)) for k in range(PLACES)])
    short = rows.select("doc_id", F.encode(F.when(F.length("text") <= most_chars, F.col("text")).otherwise(spread), "utf-8").alias("text"), "y")
    got = sorted((r["doc_id"], bytes(r["text"]), r["y"]) for r in short.toLocalIterator())
    order = np.random.default_rng(seed).permutation(len(got))
    return [got[i][1] for i in order], np.array([got[i][2] for i in order], np.int64)


def logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1e-3, rounds: int = 50) -> np.ndarray:
    """Weights of a logistic regression by Newton steps; the last column of x is the constant."""
    w = np.zeros(x.shape[1])
    for _ in range(rounds):
        p = sigmoid(x @ w)
        h = (x * (p * (1 - p))[:, None]).T @ x / len(x) + ridge * np.eye(len(w))
        step = np.linalg.solve(h, x.T @ (p - y) / len(x) + ridge * w)
        w -= step
        if np.abs(step).max() < 1e-8:
            break
    return w


def sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -60, 60)))
