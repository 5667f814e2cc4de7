"""Sharding by a k-d tree over document metadata, with distributed weighted medians.

A node of the tree that is to become k shards is cut at the weight floor(k/2)/k along its widest dimension. The cut is
found by histograms over all rows of all nodes of a level at once: the first one shows how wide each node is in each
dimension, and the next ones zoom into the bucket that holds the wanted weight. Rows find their node by walking the tree, so
they are written once, whatever its depth; the driver sees buckets, never rows. Dimensions are what all copies of a text
share: its size, its language (the first letters in their order) and its checksum, scaled to 20 bits; below them an order key
holds bits of the text's checksum, then of the id. So equal texts are one block of the order: a cut goes between blocks, and
through one only if its weight is over GROUP of a shard's.

Three laws: `bytes` (the tree; sizes near equal), `rows` (counts at most one apart), `key` (highest random weight of
(doc_id, shard): one more shard takes rows only into itself). Defined results: a null text has 16 bytes and the checksum
of an empty text; null metadata is the lowest value of its dimension; rows without id are placed like others; repeated
rows get slots of their own; an empty table gives an empty result. Other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from oblink.llm.shared import stored

COORD, TIE, ROW_BITS, BUCKETS, GROUP, PER_BIN = 20, 40, 16, 1024, 0.005, 50_000
FINE = 0.001  # of a shard: a bucket so light is not looked into


@dataclass
class Tree:
    """Node n is cut in dimension dim[n] (-1: a leaf): keys below cut[n] go to child[n], others to child[n] + 1. A leaf becomes the
    shards first[n] to first[n] + shards[n] - 1."""

    dim: list[int] = field(default_factory=lambda: [-1])
    cut: list[int] = field(default_factory=lambda: [0])
    child: list[int] = field(default_factory=lambda: [0])
    first: list[int] = field(default_factory=lambda: [0])
    shards: list[int] = field(default_factory=lambda: [1])

    def split(self, n: int, dim: int, cut: int) -> None:
        self.dim[n], self.cut[n], self.child[n] = dim, cut, len(self.dim)
        k = self.shards[n] // 2
        for first, shards in ((self.first[n], k), (self.first[n] + k, self.shards[n] - k)):
            for own, x in ((self.dim, -1), (self.cut, 0), (self.child, 0), (self.first, first), (self.shards, shards)):
                own.append(x)

    def walk(self, keys: list[np.ndarray]) -> np.ndarray:
        """The leaf of each row; keys: one array for each dimension."""
        dim, cut, child = np.array(self.dim), np.array(self.cut), np.array(self.child)
        at = np.zeros(len(keys[0]), np.int64)
        while True:
            inner = np.flatnonzero(dim[at] >= 0)
            if not len(inner):
                return at
            own = dim[at[inner]]
            key = np.choose(own, [k[inner] for k in keys])
            at[inner] = child[at[inner]] + (key >= cut[at[inner]])


def measured(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, size (UTF-8 bytes of the text and 16), text_crc32, and the metadata dimensions of each row."""
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    have = {c.lower() for c in docs.columns}
    letters = F.rpad(F.substring(F.hex(F.encode(F.lower(F.coalesce(F.col("lang").cast("string"), F.lit(""))), "utf-8")), 1, 8), 8, "0") if "lang" in have else F.lit("0")
    lang = F.conv(letters, 16, 10).cast("double")
    size = F.octet_length(text) + F.lit(16)
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), size.cast("long").alias("size"), F.crc32(F.encode(text, "utf-8")).alias("text_crc32"), F.log2(size).alias("m0"), lang.alias("m1"), F.crc32(F.encode(text, "utf-8")).cast("double").alias("m2"), F.monotonically_increasing_id().alias("salt"))


def _keyed(rows: DataFrame, dims: list[str]) -> DataFrame:
    """An order key of 60 bits for each dimension."""
    lim = rows.agg(*[f(c).alias(f"{n}{c}") for c in dims for n, f in (("a", F.min), ("b", F.max))]).first()
    tie = F.shiftleft(F.pmod(F.xxhash64("text_crc32", "size"), F.lit(1 << (TIE - ROW_BITS))), ROW_BITS) + F.pmod(F.xxhash64("doc_id"), F.lit(1 << ROW_BITS))

    def key(c: str) -> Column:
        low, high = lim[f"a{c}"] or 0.0, lim[f"b{c}"] or 0.0
        at = F.least(F.floor((F.coalesce(F.col(c), F.lit(low)) - low) / ((high - low) or 1.0) * ((1 << COORD) - 1)), F.lit((1 << COORD) - 1))
        return F.shiftleft(at.cast("long"), TIE) + tie

    return rows.select("doc_id", "size", "text_crc32", "salt", *[key(c).alias(f"k{d}") for d, c in enumerate(dims)])


def _histograms(rows: DataFrame, dims: int, weight: str, tree: Tree, look: dict[tuple[int, int], tuple[int, int]]) -> dict[tuple[int, int], np.ndarray]:
    """For each leaf and dimension of look, by lowest key and step: the weights of BUCKETS buckets."""
    place = {k: i for i, k in enumerate(look)}
    at, low, step = (np.full((len(tree.dim), dims), x, np.int64) for x in (-1, 0, 1))
    for (n, d), (a, b) in look.items():
        at[n, d], low[n, d], step[n, d] = place[n, d], a, b

    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(len(look) * BUCKETS, np.int64)
        for batch in batches:
            w, *keys = (c.to_numpy() for c in batch.columns)
            leaf = tree.walk(keys)
            for d, key in enumerate(keys):
                bucket = (key - low[leaf, d]) // step[leaf, d]
                ok = (at[leaf, d] >= 0) & (bucket >= 0) & (bucket < BUCKETS)
                np.add.at(total, at[leaf, d][ok] * BUCKETS + bucket[ok], w[ok])
        cell = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(cell), pa.array(total[cell])], names=["cell", "w"])

    got = rows.select(weight, *[f"k{d}" for d in range(dims)]).mapInArrow(counted, "cell long, w long").groupBy("cell").agg(F.sum("w").alias("w")).collect()  # BUCKETS for each look at most
    out = np.zeros(len(look) * BUCKETS, np.int64)
    for r in got:
        out[r["cell"]] = r["w"]
    return {k: out[i * BUCKETS : (i + 1) * BUCKETS] for k, i in place.items()}


def _step(low: int, high: int) -> int:
    block, step = 1 << ROW_BITS, -(-(high - low) // BUCKETS)
    return -(-step // block) * block if high - low > block else step


def _bucket(hist: np.ndarray, want: float) -> tuple[int, float]:
    """The bucket in which the weight `want` is reached, and how much of it is before that bucket."""
    total = np.cumsum(hist)
    at = min(int(np.searchsorted(total, want)), int(np.flatnonzero(hist)[-1]))
    return at, float(total[at] - hist[at])


def tree_shards(rows: DataFrame, shards: int, weight: str = "size", dims: list[str] | None = None) -> DataFrame:
    """rows of measured() with their shard."""
    dims = dims or ["m0", "m1", "m2"]
    keyed = stored(_keyed(rows, dims), "keys")
    tree, block = Tree(shards=[shards]), 1 << ROW_BITS
    spans = {0: [(0, 1 << (COORD + TIE))] * len(dims)}
    while spans:
        look = {(n, d): (a, _step(a, b)) for n, own in spans.items() for d, (a, b) in enumerate(own)}
        hist, after, open_ = _histograms(keyed, len(dims), weight, tree, look), {}, {}
        for n, own in spans.items():
            total = int(hist[n, 0].sum())
            if not total:  # a node without rows ends here
                continue
            seen = [np.flatnonzero(hist[n, d])[[0, -1]] for d in range(len(dims))]
            own = [(look[n, d][0] + int(i) * look[n, d][1], min(b, look[n, d][0] + (int(j) + 1) * look[n, d][1])) for d, ((i, j), (_, b)) in enumerate(zip(seen, own, strict=True))]
            d = max(range(len(dims)), key=lambda d: (((own[d][1] - 1) >> TIE) - (own[d][0] >> TIE), own[d][1] - own[d][0], -d))
            k = tree.shards[n]
            open_[n] = [d, total * (k // 2) / k, total / k, own, look[n, d], hist[n, d]]
        while open_:
            zoom = {}
            for n, (d, want, share, own, (low, step), h) in list(open_.items()):
                at, before = _bucket(h, want)
                want, w, a, b = want - before, h[at], low + at * step, low + (at + 1) * step
                if w > share * FINE and step > 1 and not (step == block and w <= share * GROUP):
                    zoom[n, d], open_[n][1] = (a, _step(a, b)), want
                    continue
                cut = a if want * 2 <= w else b
                tree.split(n, d, cut)
                for child, side in ((tree.child[n], (own[d][0], cut)), (tree.child[n] + 1, (cut, own[d][1]))):
                    if tree.shards[child] > 1:
                        after[child] = [side if i == d else x for i, x in enumerate(own)]
                del open_[n]
            if zoom:
                # Rows walk the tree as it is now: a node that still waits for its cut is a leaf as before.
                for k, h in _histograms(keyed, len(dims), weight, tree, zoom).items():
                    open_[k[0]][4:] = [zoom[k], h]
        spans = after

    def placed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        first = np.array(tree.first, np.int32)
        for batch in batches:
            leaf = tree.walk([batch.column(4 + d).to_numpy() for d in range(len(dims))])
            yield pa.RecordBatch.from_arrays([*batch.columns[:4], pa.array(first[leaf])], names=["doc_id", "size", "text_crc32", "salt", "shard"])

    return keyed.mapInArrow(placed, "doc_id long, size long, text_crc32 long, salt long, shard int")


def key_shard(doc_id: Column, shards: int) -> Column:
    weighed = F.transform(F.sequence(F.lit(0), F.lit(shards - 1)), lambda s: F.struct(F.xxhash64(doc_id, s).alias("w"), (-s).alias("s")))
    return -F.array_max(weighed)["s"]


def with_slots(rows: DataFrame, group: str, slot: str, order: list[str], n: int, salt: str = "salt") -> DataFrame:
    """Gapless numbers from 0 inside each group. Rows of a group are ranked in bins of about PER_BIN rows, and each bin
    starts where the ones before it end, so no task holds a whole group. The bin comes from a number that a written table
    holds for each row, so rows that are equal in all columns are dealt out too."""
    bins = max(1, n // PER_BIN)
    binned = rows.withColumn("_bin", F.pmod(F.xxhash64(salt), F.lit(bins)))
    sizes = binned.groupBy(group, "_bin").count()
    starts = sizes.select(group, "_bin", (F.sum("count").over(Window.partitionBy(group).orderBy("_bin")) - F.col("count")).alias("_start"))
    ranked = binned.withColumn("_rank", F.row_number().over(Window.partitionBy(group, "_bin").orderBy(*order)) - 1)
    return ranked.join(starts, [group, "_bin"]).withColumn(slot, F.col("_start") + F.col("_rank")).drop("_bin", "_rank", "_start")


def shard(docs: DataFrame, shards: int = 40, law: str = "bytes", id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, size, text_crc32, law, shard, slot, grown_shard) for each row, under one law."""
    rows = stored(measured(docs, id_col, text_col), "measured")
    n, grown = rows.count(), F.lit(None).cast("int")
    if law == "bytes":
        placed = tree_shards(rows, shards)
    elif law == "rows":
        everyone = with_slots(rows.withColumn("_all", F.lit(0)), "_all", "_place", ["doc_id", "size", "text_crc32"], n)
        placed = everyone.withColumn("shard", (F.col("_place") % shards).cast("int"))
    elif law == "key":
        placed = rows.withColumn("shard", key_shard(F.col("doc_id"), shards).cast("int"))
        grown = key_shard(F.col("doc_id"), shards + 1).cast("int")
    else:
        raise ValueError(f"no law {law!r}")
    placed = placed.select("doc_id", "size", "text_crc32", "salt", "shard", grown.alias("grown_shard"))
    out = with_slots(placed, "shard", "slot", ["doc_id", "size", "text_crc32"], n // shards)
    return out.select("doc_id", "size", "text_crc32", F.lit(law).alias("law"), "shard", F.col("slot").cast("long").alias("slot"), "grown_shard")
