"""Locality-sensitive families. Each gives (rid, dup, bin) rows, one for each record and repetition; none shuffles."""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from oblink.functions import grams
from oblink.functions.hashing import phash_int
from oblink.plans.params import LinkParams


def _rows(df: DataFrame, bins: Column, rid: str) -> DataFrame:
    return df.select(F.col(rid).alias("rid"), F.posexplode(bins).alias("dup", "bin"))


def block(df: DataFrame, p: LinkParams, rec: str = "rec", rid: str = "rid", mode: str = "arrow") -> DataFrame:
    """String min-hash blocking, d times. mode: "arrow" hashes in numpy batches, "sql" stays with JVM functions."""
    if mode == "arrow":
        return _rows(df, own(p, rec), rid)
    sig = grams.signatures_sql(F.col(rec), p.n_gram, p.t, p.d, p.seed)
    bins = F.transform(F.array(sig), lambda s: grams.bins_of_signature(s, p.t, p.d, p.l, p.seed))[0]
    return _rows(df, bins, rid)


def own(p: LinkParams, rec: str = "rec") -> Column:
    """A record's bins, by repetition: what block() has as rows."""
    return grams.bins(F.col(rec), p.n_gram, p.t, p.d, p.l, p.seed)


def block_once(df: DataFrame, p: LinkParams, rec: str = "rec") -> DataFrame:
    return block(df, p.but(d=1), rec).select("rid", "bin")


@dataclass(frozen=True)
class MinHashFamily:
    params: LinkParams

    def bins(self, df: DataFrame) -> DataFrame:
        return block(df, self.params)


@dataclass(frozen=True)
class IntervalFamily:
    """Equal intervals of integers in [0, top)."""

    l: int
    top: int = 1 << 16

    def bins(self, df: DataFrame) -> DataFrame:
        return df.select("rid", F.lit(0).alias("dup"), F.floor(F.col("v") * self.l / self.top).cast("int").alias("bin"))


@dataclass(frozen=True)
class BitSampleFamily:
    """Hamming distance of bit strings held in longs: each repetition reads t of the low `width` bits."""

    t: int
    d: int
    width: int = 28
    seed: str = "s"

    def bits(self) -> list[list[int]]:
        return [[phash_int(f"bit|{self.seed}|{r}|{k}") % self.width for k in range(self.t)] for r in range(self.d)]

    def bins(self, df: DataFrame) -> DataFrame:
        of = [sum((F.shiftright(F.col("v"), b).bitwiseAND(F.lit(1)) * (1 << k) for k, b in enumerate(row)), F.lit(0)).cast("int") for row in self.bits()]
        return _rows(df, F.array(*of), "rid")


@dataclass(frozen=True)
class HyperplaneFamily:
    """Angles of vectors: t signs a repetition, against seeded random directions."""

    t: int
    d: int
    dim: int
    seed: str = "s"

    def planes(self) -> np.ndarray:
        start = int(hashlib.md5(f"plane|{self.seed}".encode()).hexdigest()[:8], 16)
        return np.random.default_rng(start).normal(size=(self.d, self.t, self.dim))

    def bins(self, df: DataFrame) -> DataFrame:
        def sign(w: np.ndarray) -> Column:
            return (F.aggregate(F.zip_with("vec", F.array(*[F.lit(float(x)) for x in w]), lambda a, b: a.cast("double") * b), F.lit(0.0), lambda s, x: s + x) > 0).cast("int")

        return _rows(df, F.array(*[sum((sign(w) * (1 << k) for k, w in enumerate(rep)), F.lit(0)) for rep in self.planes()]), "rid")


def bin_sizes(binned: DataFrame) -> DataFrame:
    return binned.groupBy("dup", "bin").agg(F.count("*").alias("cnt"))
