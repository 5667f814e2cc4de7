"""Frequency smoothing: unequal bins become a fixed number of bins of one size, by splitting and padding.

Every random choice is a seeded hash of stable ids. Record payloads are never moved here.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from oblink.functions.hashing import HASH_RANGE, phash
from oblink.operators import scan
from oblink.plans.params import LinkParams

#: Bins that are numbered by one task, and slices of a random order that are.
BLOCK, SLICES = 4096, 64


def capacity(n: int, l: int, rule: str | int = "n_over_l") -> int:
    if isinstance(rule, int):
        return rule
    return max(1, -(-n // l) if rule == "n_over_l" else -(-n // (2 * l)))


def bin_count(l: int, rule: str | int = "n_over_l") -> int:
    """Smoothed bins a repetition. With the smaller capacity, 2 l full bins and l remainders have to fit."""
    return 3 * l if rule == "n_over_2l" else 2 * l


def rank_in_bin(binned: DataFrame, seed: str, method: str = "window", pieces: int = 16) -> DataFrame:
    """Random order inside each bin. "two_level" ranks slices of the order apart and shifts them by the slices before,
    so a bin that holds a third of all records is `pieces` tasks."""
    b = binned.withColumn("_h", phash(F.lit(f"{seed}|rank|"), F.col("dup"), F.lit("|"), F.col("rid")))
    if method == "window":
        return b.withColumn("rank", F.row_number().over(Window.partitionBy("dup", "bin").orderBy("_h", "rid")) - 1).drop("_h")
    b = b.withColumn("_s", F.floor(F.col("_h") * pieces / HASH_RANGE).cast("int"))
    sizes = b.groupBy("dup", "bin", "_s").count()
    starts = sizes.select("dup", "bin", "_s", (F.sum("count").over(Window.partitionBy("dup", "bin").orderBy("_s")) - F.col("count")).alias("_start"))
    ranked = b.withColumn("_r", F.row_number().over(Window.partitionBy("dup", "bin", "_s").orderBy("_h", "rid")) - 1)
    return ranked.join(starts, ["dup", "bin", "_s"]).withColumn("rank", (F.col("_start") + F.col("_r")).cast("int")).drop("_h", "_s", "_start", "_r")


def split(ranked: DataFrame, sigma: int) -> DataFrame:
    return ranked.withColumns({"chunk": F.floor(F.col("rank") / sigma).cast("int"), "slot": (F.col("rank") % sigma).cast("int")})


def assign(sizes: DataFrame, sigma: int) -> DataFrame:
    """(dup, bin, cnt) -> numbered chunks (dup, sbin, tag, chunk, real_cnt); sbin runs from 0 without gaps."""
    chunks = F.ceil(F.col("cnt") / sigma).cast("int")
    numbered = scan.before(sizes.withColumn("chunks", chunks), ["dup"], F.floor(F.col("bin") / BLOCK), ["bin"], F.col("chunks"), "base")
    each = numbered.select("dup", "bin", "cnt", "base", F.explode(F.sequence(F.lit(0), F.col("chunks") - 1)).alias("chunk"))
    return each.select("dup", (F.col("base") + F.col("chunk")).cast("int").alias("sbin"), F.col("bin").cast("long").alias("tag"), "chunk", F.least(F.lit(sigma), F.col("cnt") - F.col("chunk") * sigma).cast("int").alias("real_cnt"))


def complete(chunks: DataFrame, d: int, n_bins: int, sigma: int, party: int, pad_tags: str = "private") -> DataFrame:
    """Exactly n_bins bins a repetition. A bin without records has a tag that only its party uses, or, with shared tags,
    the same trailing tag on both sides."""
    over = chunks.where(F.col("sbin") >= n_bins).limit(1).count()
    if over:
        raise ValueError("more chunks than smoothed bins: the capacity is too small")
    every = chunks.sparkSession.range(d * n_bins).select(F.floor(F.col("id") / n_bins).cast("int").alias("dup"), (F.col("id") % n_bins).cast("int").alias("sbin"))
    own = -(F.col("sbin").cast("long") * 2 + party + 1) if pad_tags == "private" else -(F.col("sbin").cast("long") + 1)
    full = every.join(chunks, ["dup", "sbin"], "left")
    real = F.coalesce("real_cnt", F.lit(0))
    return full.select("dup", "sbin", F.coalesce("tag", own).alias("tag"), "chunk", real.cast("int").alias("real_cnt"), (F.lit(sigma) - real).cast("int").alias("pad_cnt"))


def bins_of(binned: DataFrame, n: int, p: LinkParams, party: int) -> DataFrame:
    """The whole bin table of one party from its (rid, dup, bin) rows: only histograms are moved."""
    sigma = capacity(n, p.l, p.sigma_rule)
    sizes = binned.groupBy("dup", "bin").agg(F.count("*").alias("cnt"))
    return complete(assign(sizes, sigma), p.d, bin_count(p.l, p.sigma_rule), sigma, party, p.pad_tags)


def slots_of(binned: DataFrame, bins: DataFrame, sigma: int, seed: str, method: str = "window") -> DataFrame:
    """(dup, sbin, tag, slot, rid) of all real records."""
    placed = split(rank_in_bin(binned, seed, method), sigma).withColumn("tag", F.col("bin").cast("long"))
    return placed.join(bins.where("chunk is not null").select("dup", "tag", "chunk", "sbin"), ["dup", "tag", "chunk"]).select("dup", "sbin", "tag", "slot", "rid")


def pad(slots: DataFrame, bins: DataFrame, sigma: int) -> DataFrame:
    """Adds the pad rows themselves; only audits need them, costs are computed from counts."""
    pads = bins.where("pad_cnt > 0").select("dup", "sbin", "tag", F.explode(F.sequence(F.col("real_cnt"), F.lit(sigma - 1))).alias("slot"))
    return slots.withColumn("is_pad", F.lit(False)).unionByName(pads.withColumn("is_pad", F.lit(True)), allowMissingColumns=True)


def sentinel(party: int) -> Column:
    """Text of a pad record: in no record's domain, and in no other party's."""
    return F.concat(F.lit(f"\x00pad:{party}:"), F.col("dup").cast("string"), F.lit(":"), F.col("sbin").cast("string"), F.lit(":"), F.col("slot").cast("string"))


def shuffle(slots: DataFrame, seed: str) -> DataFrame:
    """New places inside each bin, for records and pads alike."""
    h = phash(F.lit(f"{seed}|slot|"), F.col("dup"), F.lit("|"), F.col("sbin"), F.lit("|"), F.col("slot"))
    return slots.withColumn("place", F.row_number().over(Window.partitionBy("dup", "sbin").orderBy(h, "slot")) - 1)


def published(bins: DataFrame, seed: str, party: int) -> DataFrame:
    """Numbers under which bins are released: neighbours must not tell that they were split from one bin."""
    h = phash(F.lit(f"{seed}|bin|{party}|"), F.col("dup"), F.lit("|"), F.col("sbin"))
    hashed = bins.withColumn("_h", h)
    return scan.before(hashed, ["dup"], F.floor(F.col("_h") * SLICES / HASH_RANGE), ["_h", "sbin"], F.lit(1).cast("long"), "pub").withColumn("pub", F.col("pub").cast("int")).select(*bins.columns, "pub")
