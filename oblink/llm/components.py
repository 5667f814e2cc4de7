"""Connected components of a distributed edge list.

Each partition first reduces its own edges to a forest. A forest of at most AT_ONCE edges, a checked bound, is merged by
one task; a larger one is hooked and contracted in rounds, which grow with the logarithm of the longest chain. The driver
sees counts only.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from oblink.llm.shared import drop_stored, stored

AT_ONCE = 500_000


def forest(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(node, least node of its component) for all nodes but those least ones."""
    nodes, place = np.unique(np.concatenate([u, v]), return_inverse=True)
    a, b = place[: len(u)], place[len(u) :]
    label = np.arange(len(nodes))
    while len(a):
        least = label.copy()
        np.minimum.at(least, a, b)
        np.minimum.at(least, b, a)
        while (least[least] != least).any():
            least = least[least]
        label = least[label]
        a, b = least[a], least[b]
        keep = a != b
        a, b = a[keep], b[keep]
    own = np.flatnonzero(label != np.arange(len(nodes)))
    return nodes[own], nodes[label[own]]


def _forests(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    u, v = np.zeros(0, np.int64), np.zeros(0, np.int64)
    for batch in batches:
        u, v = forest(np.concatenate([u, batch.column(0).to_numpy()]), np.concatenate([v, batch.column(1).to_numpy()]))
        if len(u) > AT_ONCE:  # the memory of a task stays bounded; what is handed on is still a set of forests
            yield pa.RecordBatch.from_arrays([pa.array(u), pa.array(v)], names=["u", "v"])
            u, v = u[:0], v[:0]
    if len(u):
        yield pa.RecordBatch.from_arrays([pa.array(u), pa.array(v)], names=["u", "v"])


def _followed(df: DataFrame, col: str, parent: DataFrame) -> DataFrame:
    """df with col replaced by its parent, where it has one. The parents' side has one row per id, so a hot id's rows
    on the other side can be split by adaptive execution."""
    p = parent.select(F.col("id").alias("_id"), F.col("parent").alias("_parent"))
    return df.join(p, F.col(col) == F.col("_id"), "left").withColumn(col, F.coalesce("_parent", col)).drop("_id", "_parent")


def components(edges: DataFrame, at_once: int = AT_ONCE) -> DataFrame:
    """(id, component) for each id of the edges (u, v) between unlike ids: component is the smallest id that links reach."""
    cur = stored(edges.select("u", "v").where("u <> v").mapInArrow(_forests, "u long, v long"), "edges")
    if cur.count() <= at_once:
        merged = stored(cur.repartition(1).mapInArrow(_forests, "u long, v long"), "forest")
        roots = merged.select("v").distinct()
        return merged.select(F.col("u").alias("id"), F.col("v").alias("component")).union(roots.select("v", "v"))
    cur = stored(cur.select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")).distinct(), "edges")
    nodes = cur.select(F.col("u").alias("id")).union(cur.select("v")).distinct()
    labels, first = nodes.withColumn("component", F.col("id")), cur
    while not cur.isEmpty():
        both = cur.select("u", "v").union(cur.select("v", "u"))
        parent = both.groupBy("u").agg(F.min("v").alias("least")).select(F.col("u").alias("id"), F.least("u", "least").alias("parent"))
        parent = stored(_followed(parent, "parent", parent.where("id <> parent")), "parents")
        moved = _followed(_followed(cur, "u", parent), "v", parent)
        after = stored(moved.select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")).where("u < v").distinct(), "edges")
        if cur is not first:
            drop_stored(cur)
        cur, labels = after, _followed(labels, "component", parent)
    return labels
