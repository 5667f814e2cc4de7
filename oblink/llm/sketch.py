"""Tables of fixed size that all tasks add up: counts of hashed keys, and which hashed keys are there.

A task folds its rows into one table and hands it on in PARTS compressed blocks; each block's sum is made by one task
that keeps one block in memory, whatever the number of tasks before. What reaches the driver, and is broadcast, has the
table's size and no other bound.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from oblink.llm.shared import width

PARTS = 16
BLOCKS = "part int, block binary"


def blocks_of(total: np.ndarray) -> Iterator[tuple[int, bytes]]:
    for part, x in enumerate(np.split(total, PARTS)):
        if x.any():
            yield part, zlib.compress(x.astype("<i4").tobytes(), 1)


def added(blocks: DataFrame, size: int) -> np.ndarray:
    """The sum of the tables that rows (part, block) of blocks_of() hold."""

    def sums(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: dict[int, np.ndarray] = {}
        for batch in batches:
            for part, block in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                x = np.frombuffer(zlib.decompress(block), "<i4").astype(np.int64)
                total[part] = total[part] + x if part in total else x
        if total:
            yield pa.RecordBatch.from_arrays([pa.array(list(total), pa.int32()), pa.array([zlib.compress(x.tobytes(), 1) for x in total.values()], pa.binary())], names=["part", "block"])

    out = np.zeros(size, np.int64)
    dealt = blocks.select("part", "block").repartition(min(PARTS, width(blocks.sparkSession)), "part")
    for part, block in dealt.mapInArrow(sums, BLOCKS).collect():  # PARTS rows
        out[part * (size // PARTS) : (part + 1) * (size // PARTS)] = np.frombuffer(zlib.decompress(block), "<i8")
    return out


class Sieve:
    """One bit for each hash value: a key that was put in always passes; others pass the more often the fuller it is. It
    saves moving rows before an exact join, and never decides anything."""

    BITS = 23

    def __init__(self, bits: np.ndarray):
        self.bits = bits

    @staticmethod
    def place(keys: np.ndarray) -> np.ndarray:
        from oblink.llm.words import mix

        return (mix(keys.astype(np.int64).view(np.uint64) + np.uint64(77)) >> np.uint64(64 - Sieve.BITS)).astype(np.int64)

    @classmethod
    def of(cls, keys: DataFrame) -> Sieve:
        """keys: one column of longs."""

        def folded(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            bits = np.zeros(1 << cls.BITS, bool)
            for batch in batches:
                bits[cls.place(batch.column(0).to_numpy(zero_copy_only=False))] = True
            got = [(part, zlib.compress(np.packbits(x).tobytes(), 1)) for part, x in enumerate(np.split(bits, PARTS)) if x.any()]
            if got:
                yield pa.RecordBatch.from_arrays([pa.array([g[0] for g in got], pa.int32()), pa.array([g[1] for g in got], pa.binary())], names=["part", "block"])

        def joined(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            total: dict[int, np.ndarray] = {}
            for batch in batches:
                for part, block in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                    x = np.frombuffer(zlib.decompress(block), np.uint8)
                    total[part] = total[part] | x if part in total else x
            if total:
                yield pa.RecordBatch.from_arrays([pa.array(list(total), pa.int32()), pa.array([x.tobytes() for x in total.values()], pa.binary())], names=["part", "block"])

        out = np.zeros((PARTS, (1 << cls.BITS) // 8 // PARTS), np.uint8)
        dealt = keys.mapInArrow(folded, BLOCKS).repartition(min(PARTS, width(keys.sparkSession)), "part").mapInArrow(joined, BLOCKS)
        for part, block in dealt.collect():  # PARTS rows
            out[part] = np.frombuffer(block, np.uint8)
        return cls(out.reshape(-1))

    def passes(self, keys: np.ndarray) -> np.ndarray:
        at = self.place(keys)
        return (self.bits[at >> 3] >> (7 - (at & 7)).astype(np.uint8)) & 1 == 1


def split_by(docs: DataFrame, key: Column, wanted: DataFrame) -> tuple[DataFrame, DataFrame]:
    """The rows of docs whose key (a long, not null) is certainly not in wanted's one column, and all others."""
    sent = docs.sparkSession.sparkContext.broadcast(Sieve.of(wanted))

    @F.pandas_udf("boolean")
    def passes(keys: pd.Series) -> pd.Series:
        return pd.Series(sent.value.passes(keys.to_numpy()))

    return docs.where(~passes(key)), docs.where(passes(key))


def texts_of(docs: DataFrame, wanted: DataFrame, carry: list[str] | None = None) -> DataFrame:
    """(doc_id, text) of the documents whose id is in wanted (doc_id, not null), with wanted's columns in carry. The
    sieve keeps most of the other texts from being moved."""
    sent = docs.sparkSession.sparkContext.broadcast(Sieve.of(wanted.select("doc_id")))

    def sieved(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keys = batch.column(0).to_numpy(zero_copy_only=False)
            yield batch.filter(pa.array(sent.value.passes(keys)))

    some = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text")).where("doc_id is not null")
    return some.mapInArrow(sieved, "doc_id long, text string").join(wanted.select("doc_id", *(carry or [])).hint("shuffle_hash"), "doc_id")
