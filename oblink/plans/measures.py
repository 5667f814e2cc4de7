"""Costs, accuracy, rounds and leakage. Costs come from histograms of bins; no pair is made to be counted."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: The published line of CPU seconds over comparisons.
SLOPE, INTERCEPT = 0.000135, 7.84


def collision_probability(j: Column, t: int, d: int, l: int) -> Column:
    once = F.pow(j, F.lit(t)) + (1 - F.pow(j, F.lit(t))) / l
    return 1 - F.pow(1 - once, F.lit(d))


def joined_bins(bins_a: DataFrame, bins_b: DataFrame) -> DataFrame:
    """(dup, tag, n_a, n_b, real_a, real_b): bins and real records of either party with one tag."""
    a, b = (x.groupBy("dup", "tag").agg(F.count("*").alias(f"n_{c}"), F.sum("real_cnt").alias(f"real_{c}")) for x, c in ((bins_a, "a"), (bins_b, "b")))
    return a.join(b, ["dup", "tag"])


def cost(bins_a: DataFrame, bins_b: DataFrame, sigma_a: int, sigma_b: int) -> DataFrame:
    """One row: c, c_real, c_pad, bin_pairs."""
    j = joined_bins(bins_a, bins_b).agg(F.coalesce(F.sum(F.col("n_a") * F.col("n_b")), F.lit(0)).alias("bin_pairs"), F.coalesce(F.sum(F.col("real_a") * F.col("real_b")), F.lit(0)).alias("c_real"))
    c = (F.col("bin_pairs") * sigma_a * sigma_b).alias("c")
    return j.select(c, F.col("c_real").cast("long"), (c - F.col("c_real")).cast("long").alias("c_pad"), F.col("bin_pairs").cast("long"))


def recall(truth: DataFrame, candidates: DataFrame) -> DataFrame:
    """One row: true pairs, found ones, and their share. candidates: (rid_a, rid_b), repeats allowed."""
    hit = truth.join(candidates.select("rid_a", "rid_b").distinct().withColumn("hit", F.lit(1)), ["rid_a", "rid_b"], "left")
    return hit.agg(F.count("*").alias("n_true"), F.count("hit").alias("n_found")).withColumn("recall", F.round(F.col("n_found") / F.col("n_true"), 6))


def quality(matches: DataFrame, truth: DataFrame, c: int, n_a: int, n_b: int) -> DataFrame:
    both = matches.join(truth, ["rid_a", "rid_b"]).count()
    m, t = matches.count(), truth.count()
    p, r = both / m if m else 0.0, both / t if t else 0.0
    row = [(m, t, both, round(p, 6), round(r, 6), round(2 * p * r / (p + r), 6) if p + r else 0.0, round(1 - c / (n_a * n_b), 6), round(both / c, 6) if c else 0.0)]
    return matches.sparkSession.createDataFrame(row, "n_matches long, n_true long, n_both long, prec double, recall double, f1 double, reduction double, pair_quality double")


def seconds(c: Column) -> Column:
    return c * SLOPE + INTERCEPT


def comparisons_within(secs: float) -> int:
    return max(0, int((secs - INTERCEPT) / SLOPE))


def rounds(n: int, kind: str) -> int:
    """Communication rounds for n rows: a linear or a merging scan, hops of a distribution, a bitonic sort."""
    log = math.ceil(math.log2(n)) if n > 1 else 0
    return {"serial": n, "parallel": log, "hops": log, "sort": log * (log + 1) // 2}[kind]


def padding_overhead(bins: DataFrame) -> DataFrame:
    """(real, pads, slots, factor) over all repetitions."""
    return bins.agg(F.sum("real_cnt").alias("real"), F.sum("pad_cnt").alias("pads")).select("real", "pads", (F.col("real") + F.col("pads")).alias("slots"), F.round((F.col("real") + F.col("pads")) / F.col("real"), 6).alias("factor"))


def entropy(counts: DataFrame, value: str) -> DataFrame:
    """Shannon entropy in bits of the observed values, their mean and deviation, and the entropy of a normal law with it."""
    h = counts.groupBy(value).agg(F.count("*").alias("m"))
    total = h.agg(F.sum("m").alias("total"))
    e = h.join(F.broadcast(total)).agg(F.round(-F.sum(F.col("m") / F.col("total") * F.log2(F.col("m") / F.col("total"))), 6).alias("bits"))
    s = counts.agg(F.round(F.avg(value), 6).alias("mean"), F.round(F.stddev_samp(value), 6).alias("sd"))
    return e.join(s).withColumn("normal_bits", F.round(0.5 * F.log2(2 * math.pi * math.e * F.col("sd") * F.col("sd")), 4))


def bin_percentiles(df: DataFrame, count: str, shares: tuple[float, ...] = (0.5, 0.9, 0.99)) -> DataFrame:
    """(share, size): the exact sizes below which these shares of bins are, interpolated."""
    got = df.agg(F.percentile(F.col(count), F.array(*[F.lit(s) for s in shares])).alias("p"))
    return got.select(F.explode(F.arrays_zip(F.array(*[F.lit(s) for s in shares]).alias("share"), F.col("p").alias("size"))).alias("x")).select(F.col("x.share").alias("share"), F.round("x.size", 6).alias("size"))


def bin_skew(df: DataFrame, count: str) -> DataFrame:
    return df.agg(F.max(count).cast("long").alias("largest"), F.round(F.avg(count), 6).alias("mean"), F.round(F.stddev_pop(count), 6).alias("sd"))


def circuit(c: int, bits: int, rows: int, beta: int) -> dict[str, int]:
    """AND gates and depth of the three stages: equality of `bits` wide records, scans and sort of the tag table."""
    log = math.ceil(math.log2(rows)) if rows > 1 else 0
    return {"compare_gates": c * (bits - 1), "compare_depth": math.ceil(math.log2(bits)), "scan_gates": 3 * rows * max(1, log) * 64, "sort_gates": rows * log * (log + 1) // 4 * 64, "distribute_gates": beta * max(0, (beta - 1).bit_length()) * 64}
