"""A small planner above Catalyst: it knows the number of comparisons before a linkage runs."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame

from oblink.operators import families, smoothing
from oblink.plans import measures
from oblink.plans.params import LinkParams

BROADCAST_BYTES, BIN_ROW_BYTES, HOT_BIN = 64 << 20, 24, 100_000


@dataclass(frozen=True)
class Plan:
    scheme: str
    join: str
    rank: str
    comparisons: int
    all_pairs: int
    bin_rows: int
    shuffles: int

    def __str__(self) -> str:
        return f"{self.scheme}: {self.comparisons} comparisons of {self.all_pairs}, {self.bin_rows} bin rows, {self.join} bin join, rank {self.rank}, {self.shuffles} shuffles"


def choose(a: DataFrame, b: DataFrame, p: LinkParams, budget: int | None = None) -> Plan:
    """Blocks both tables, reads c off the histograms, and picks the scheme: all pairs if blocking would compare more, two-
    level ranks if a bin is hot, and a broadcast of the bins only if their size, which is known, allows it."""
    n = [x.count() for x in (a, b)]
    sizes = [families.bin_sizes(families.block(x, p)) for x in (a, b)]
    sigma = [smoothing.capacity(k, p.l, p.sigma_rule) for k in n]
    bins = [smoothing.assign(s, k) for s, k in zip(sizes, sigma, strict=True)]
    c = measures.cost(bins[0], bins[1], *sigma).first()["c"]
    largest = max(s.agg({"cnt": "max"}).first()[0] or 0 for s in sizes)
    rows = 2 * p.d * smoothing.bin_count(p.l, p.sigma_rule)
    if budget is not None and min(c, n[0] * n[1]) > budget:
        raise ValueError(f"{min(c, n[0] * n[1])} comparisons are over the budget of {budget}")
    scheme = "all pairs" if c >= n[0] * n[1] else "smoothed blocking"
    join = "broadcast" if rows * BIN_ROW_BYTES <= BROADCAST_BYTES else "sort-merge"
    return Plan(scheme, join, "two_level" if largest > HOT_BIN else "window", c, n[0] * n[1], rows, 4 if join == "broadcast" else 6)


def explain_link(a: DataFrame, b: DataFrame, p: LinkParams) -> str:
    return str(choose(a, b, p))
