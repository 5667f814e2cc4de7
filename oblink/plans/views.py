"""Security definitions as checks on shapes. The engine computes a functionality, the shapes of what would be released,
and its cost, inside one cluster; it is no protocol between hosts that distrust each other."""

from __future__ import annotations

import math
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from oblink.operators.baselines import noise_scale
from oblink.operators.smoothing import bin_count, capacity
from oblink.plans.params import LinkParams

SHAPE = "stage string, what string, amount long"


def real(bins_other: DataFrame, sigma_own: int, sigma_other: int, bin_pairs: DataFrame, n_matches: int) -> DataFrame:
    """What a party sees of a run, as amounts."""
    got = bins_other.agg(F.count("*").alias("bins"), F.sum(F.col("real_cnt") + F.col("pad_cnt")).alias("slots"), F.countDistinct(F.col("real_cnt") + F.col("pad_cnt")).alias("sizes"))
    rows = got.select(F.explode(F.array(*[F.struct(F.lit("prepare").alias("stage"), F.lit(k).alias("what"), F.col(k).cast("long").alias("amount")) for k in ("bins", "slots", "sizes")])).alias("x")).select("x.*")
    joined = bin_pairs.agg(F.count("*").alias("amount")).select(F.lit("join").alias("stage"), F.lit("bin_pairs").alias("what"), F.col("amount"))
    c = joined.select(F.lit("compare").alias("stage"), F.lit("comparisons").alias("what"), (F.col("amount") * sigma_own * sigma_other).alias("amount"))
    out = bins_other.sparkSession.createDataFrame([("release", "records", n_matches)], SHAPE)
    return rows.union(joined).union(c).union(out)


def simulate(spark, n_own: int, n_other: int, n_matches: int, c: int, p: LinkParams) -> DataFrame:
    """The same amounts from sizes, parameters, the output's size and c alone."""
    s_own, s_other = capacity(n_own, p.l, p.sigma_rule), capacity(n_other, p.l, p.sigma_rule)
    bins = bin_count(p.l, p.sigma_rule) * p.d
    return spark.createDataFrame([("prepare", "bins", bins), ("prepare", "slots", bins * s_other), ("prepare", "sizes", 1), ("join", "bin_pairs", c // (s_own * s_other)), ("compare", "comparisons", c), ("release", "records", n_matches)], SHAPE)


def leaks_only_size(comparisons: Callable[[DataFrame, DataFrame], int], runs: list[tuple[DataFrame, DataFrame]]) -> bool:
    """Whether a scheme makes the same number of comparisons for all these parties, which have the same sizes."""
    sizes = {(a.count(), b.count()) for a, b in runs}
    if len(sizes) != 1:
        raise ValueError(f"the parties have unlike sizes: {sorted(sizes)}")
    return len({comparisons(a, b) for a, b in runs}) == 1


def shape(bins: DataFrame) -> DataFrame:
    """(dup, bins, slots): depends on n, d and l only."""
    return bins.groupBy("dup").agg(F.count("*").alias("bins"), F.sum(F.col("real_cnt") + F.col("pad_cnt")).cast("long").alias("slots"))


def dp_ratio(epsilon: float, delta: float, d: int, top: int = 400) -> float:
    """Largest log ratio of the chances of one padded length when a bin holds one record more, away from the cut."""
    scale, shift = noise_scale(epsilon, delta, d)

    def chance(k: int) -> float:
        def below(x: float) -> float:
            return 0.5 * math.exp((x - shift) / scale) if x < shift else 1 - 0.5 * math.exp(-(x - shift) / scale)

        return below(k) - below(k - 1)

    return max(abs(math.log(chance(k) / chance(k - 1))) for k in range(2, top))


def output_neighbours(party: DataFrame, matches: DataFrame, side: str, rec: str) -> DataFrame:
    """The party with the least record that has no match replaced by another text: the output stays, so the weakened
    definition calls both tables neighbours."""
    free = party.join(matches.select(F.col(f"rid_{side}").alias("rid")), "rid", "left_anti").agg(F.min("rid").alias("free"))
    own = party.crossJoin(F.broadcast(free))  # one row
    return own.withColumn("rec", F.when(F.col("rid") == F.col("free"), F.lit(rec)).otherwise(F.col("rec"))).drop("free")
